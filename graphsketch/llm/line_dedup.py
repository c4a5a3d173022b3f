"""Line dedup by winnowing over line hashes.

A text is its sequence of lines with words; each line is hashed with its inner
white space made uniform.  A *gram* is the shortest run of lines from a given
line on with at least ``noise_words`` words; a *window* is the shortest run with
at least ``guarantee_words`` words.  Of the grams inside each window the one
with the least hash (the last of equals) is a fingerprint.  So every repeated
run of ``guarantee_words`` words or more shares a fingerprint at the same place
in all its copies, and a shared fingerprint is a repeated run of at least
``noise_words`` words.

Fingerprints that occur more than once are joined, by hash, to their first
position in the order (doc_id, line).  Each later one is extended line by line
both ways against the first, over about a window on either side (beyond, other
fingerprints take over).  Where that stops short, the lines beyond are looked up
among the other later ones: each run of next (or previous) lines behind the same
fingerprint is joined to its own first position, and the longest that has an
earlier one counts.  The run is deleted.  A deleted line therefore always has an
equal line at an earlier position.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import document_columns, encoded, slices
from graphsketch.plans.durable import materialize

NOISE_WORDS = 30
GUARANTEE_WORDS = 50

_PRINTS = "gram long, doc_id long, body long, start int, stop int, before array<long>, after array<long>, line_no array<int>, begin int"


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def line_fingerprints(text: str | None, noise_words: int = NOISE_WORDS, guarantee_words: int = GUARANTEE_WORDS) -> tuple[list[int], list[int], list[int], list[tuple[int, int, int]]]:
    """Line numbers, hashes and cumulated words of the lines with words; fingerprints (hash, start, stop)."""
    numbers, hashes, upto = [], [], [0]
    for number, line in enumerate(encoded(text).split(b"\n")):
        words = line.split()
        if words:
            numbers.append(number)
            hashes.append(xxhash.xxh64_intdigest(b" ".join(words)))
            upto.append(upto[-1] + len(words))
    n = len(hashes)
    if upto[-1] < guarantee_words:
        return numbers, hashes, upto, []
    packed = np.array(hashes, "<u8").tobytes()
    stops, grams = [], []
    for i in range(n):
        stop = bisect_left(upto, upto[i] + noise_words)
        if stop > n:
            break
        stops.append(stop)
        grams.append(xxhash.xxh64_intdigest(packed[8 * i : 8 * stop]))
    chosen: dict[int, None] = {}
    for i in range(n):
        end = bisect_left(upto, upto[i] + guarantee_words)
        if end > n:
            break
        best = i
        for j in range(i + 1, len(grams)):
            if stops[j] > end:
                break
            if grams[j] <= grams[best]:
                best = j
        chosen[best] = None
    return numbers, hashes, upto, [(grams[i], i, stops[i]) for i in chosen]


def _around(upto: list[int], start: int, stop: int, words: int) -> tuple[int, int]:
    """First line of the context before ``start`` and the line after the context behind ``stop``."""
    lo = start
    while lo > 0 and upto[start] - upto[lo] < words:
        lo -= 1
    return lo, min(len(upto) - 1, bisect_left(upto, upto[stop] + words))


def fingerprint_table(docs: DataFrame, id_col: str, text_col: str, noise_words: int, guarantee_words: int) -> DataFrame:
    """One row per fingerprint, with the hashes of the lines before (nearest first) and after it."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 3 + [pa.int32()] * 2 + [pa.list_(pa.int64())] * 2 + [pa.list_(pa.int32()), pa.int32()]
        names = ["gram", "doc_id", "body", "start", "stop", "before", "after", "line_no", "begin"]
        for batch in slices(batches):
            rows: list[tuple] = []
            for doc, body, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                numbers, hashes, upto, found = line_fingerprints(text, noise_words, guarantee_words)
                for gram, start, stop in found:
                    lo, hi = _around(upto, start, stop, guarantee_words)
                    before = [_signed(h) for h in reversed(hashes[lo:start])]
                    rows.append((_signed(gram), doc, body, start, stop, before, [_signed(h) for h in hashes[stop:hi]], numbers[lo:hi], lo))
            cols = zip(*rows, strict=True) if rows else [[]] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("body"), text.alias("text")).mapInArrow(kernel, _PRINTS)


def _common_prefix(a: str, b: str) -> Column:
    """Length of the longest common prefix of two array columns."""
    same = f"transform(sequence(1, least(size({a}), size({b}))), k -> {a}[k - 1] = {b}[k - 1])"
    return F.expr(f"CASE WHEN least(size({a}), size({b})) = 0 THEN 0 WHEN array_contains({same}, false) THEN CAST(array_position({same}, false) AS INT) - 1 ELSE least(size({a}), size({b})) END")


def repeated_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", noise_words: int = NOISE_WORDS, guarantee_words: int = GUARANTEE_WORDS) -> DataFrame:
    """``(doc_id, body, lo, hi, from_doc)``: runs of lines ``lo..hi`` (numbers of ``\\n``-split lines) to delete.

    ``body`` is the hash of the text, so that rows which share an id but not a
    text stay apart; ``from_doc`` holds the first copy.
    """
    prints = materialize(fingerprint_table(docs, id_col, text_col, noise_words, guarantee_words), "line-prints")
    often = prints.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1").select("gram")
    shared = materialize(prints.join(often, "gram"), "line-prints-shared")
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "body", "start")
    first = shared.groupBy("gram").agg(F.min(F.struct(place.alias("place"), "stop", "before", "after")).alias("first"))
    first = materialize(first.select("gram", F.col("first.place").alias("f_place"), F.col("first.stop").alias("f_stop"), F.col("first.before").alias("f_before"), F.col("first.after").alias("f_after")), "line-prints-first")
    later = shared.join(first, "gram").where(place != F.col("f_place"))
    later = later.select("gram", place.alias("place"), "stop", "begin", "line_no", "before", "after", _common_prefix("before", "f_before").alias("back"), _common_prefix("after", "f_after").alias("ahead"), F.col("f_place.doc_id").alias("from_doc"))
    later = materialize(later, "line-prints-later")
    further = materialize(_further(later), "line-prints-further")
    run = later.join(further, ["gram", "place"], "left").select(
        F.col("place.doc_id").alias("doc_id"),
        F.col("place.body").alias("body"),
        (F.col("place.start") - F.greatest("back", "far_back") - F.col("begin")).alias("lo_at"),
        (F.col("stop") + F.greatest("ahead", "far_ahead") - 1 - F.col("begin")).alias("hi_at"),
        "line_no",
        "from_doc",
    )
    return run.select("doc_id", "body", F.expr("line_no[lo_at]").alias("lo"), F.expr("line_no[hi_at]").alias("hi"), "from_doc")


def _further(later: DataFrame) -> DataFrame:
    """``(gram, place, far_back, far_ahead)``: lines to either side that a later fingerprint shares with an earlier one, where the first shares fewer.

    Fingerprints alike in more lines than they share with the first all stop
    short of it at the same line, so only lines beyond that are laid out.
    """
    sides = F.array(F.struct(F.lit(0).alias("side"), F.col("before").alias("lines"), F.col("back").alias("have")), F.struct(F.lit(1).alias("side"), F.col("after").alias("lines"), F.col("ahead").alias("have")))
    beyond = later.select("gram", "place", F.inline(sides)).where(F.size("lines") > F.col("have"))
    runs = beyond.select("gram", "place", "side", F.inline(F.expr("transform(sequence(have + 1, size(lines)), k -> struct(k AS reach, xxhash64(slice(lines, 1, k)) AS run))")))
    keys = ["gram", "side", "reach", "run"]
    firsts = runs.groupBy(*keys).agg(F.min("place").alias("first"), F.max("place").alias("last")).where(F.col("first") != F.col("last")).drop("last")
    shared = runs.join(firsts, keys).where(F.col("place") != F.col("first"))
    return shared.groupBy("gram", "place").agg(F.max(F.when(F.col("side") == 0, F.col("reach"))).alias("far_back"), F.max(F.when(F.col("side") == 1, F.col("reach"))).alias("far_ahead"))


def delete_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", noise_words: int = NOISE_WORDS, guarantee_words: int = GUARANTEE_WORDS) -> DataFrame:
    """Each row of ``docs`` with ``text`` cleaned, ``removed_lines`` (their numbers) and ``removed_words``.

    The first copy of a passage, in the order of doc_id (null last), text hash
    and line, stays.  Rows with equal id and equal text are one document for
    this purpose and get equal results.  A null text stays null, an empty one
    empty; a document may become empty.  Input columns named ``removed_lines``
    or ``removed_words`` are replaced.  An empty table gives no rows.
    """
    runs = repeated_runs(docs, id_col, text_col, noise_words, guarantee_words).groupBy("doc_id", "body").agg(F.collect_set(F.struct("lo", "hi")).alias("__ld_runs"))
    runs = runs.withColumnsRenamed({"doc_id": "__ld_id", "body": "__ld_body"})
    plain = docs.drop("removed_lines", "removed_words")
    text = F.col(f"`{text_col}`").cast("string")
    joined = plain.withColumn("__ld_hash", F.xxhash64(text)).join(runs, F.col(id_col).cast("long").eqNullSafe(F.col("__ld_id")) & (F.col("__ld_hash") == F.col("__ld_body")), "left")

    @F.pandas_udf("text string, removed_lines array<int>, removed_words long")
    def without(texts: pd.Series, spans: pd.Series) -> pd.DataFrame:
        out = []
        for body, cut in zip(texts, spans, strict=True):
            if body is None or cut is None:
                out.append((None, None, None))
                continue
            gone = sorted({i for s in cut for i in range(s["lo"], s["hi"] + 1)})
            drop, lines = set(gone), body.split("\n")
            out.append(("\n".join(x for i, x in enumerate(lines) if i not in drop), gone, sum(len(encoded(lines[i]).split()) for i in gone)))
        return pd.DataFrame(out, columns=["text", "removed_lines", "removed_words"])

    cut = joined.withColumn("__ld_cut", without(F.when(F.col("__ld_runs").isNotNull(), text), F.col("__ld_runs")))
    hit = F.col("__ld_runs").isNotNull()
    keep = [F.when(hit, F.col("__ld_cut.text")).otherwise(text).alias(text_col) if c == text_col else F.col(f"`{c}`") for c in plain.columns]
    return cut.select(*keep, F.when(hit, F.col("__ld_cut.removed_lines")).otherwise(F.array().cast("array<int>")).alias("removed_lines"), F.when(hit, F.col("__ld_cut.removed_words")).otherwise(F.lit(0).cast("long")).alias("removed_words"))


def deduplicated(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` with later repeats deleted from their texts, in the columns of ``docs``."""
    return document_columns(delete_repeats(docs), docs)
