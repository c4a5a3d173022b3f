"""SimHash near-duplicates through a hierarchical index in Gray order.

A fingerprint holds one bit per bit position of the shingles' hashes: one if
most hashes have it.  Two texts link if their fingerprints differ in at most
``radius`` bits.

Search.  Only distinct fingerprints take part, so exact copies cost nothing.
Each one is laid out in every arrangement that moves ``blocks - radius`` of its
``blocks`` bit blocks to the front; by counting, two fingerprints within the
radius agree on the front of at least one arrangement.  Fingerprints with equal
fronts are neighbours in Gray order, so they form one group of the sorted
table, and over each group stands an index: consecutive fingerprints, sorted by
Gray rank, share bits; a node keeps the masked pattern of bits that all below
it share and that no node above it holds yet.  A query adds up differences on
its way down and leaves a node, with all below it, once they exceed the radius.

A group too large for one task is cut by its next bits; only pairs of parts
whose next bits differ within the radius meet, each pair in a task of its own.
Tasks return spanning links, never all pairs of a group.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import encoded, slices
from graphsketch.operators.components import components
from graphsketch.plans.durable import materialize

HASH_SEED = 42
LEAF = 32
FANOUT = 16
#: Distinct fingerprints that one task indexes at most, for a group's part.
PART_ROWS = 16_384
#: Pairs of (query, node) that a descent holds at most.
FRONTIER = 2_000_000


def fingerprint(text: str | None, shingle_words: int = 3) -> int:
    """The unsigned 64-bit fingerprint of one text; 0 for a text without words."""
    words = encoded(text).lower().split()
    if not words:
        return 0
    if len(words) < shingle_words:
        grams = [b" ".join(words)]
    else:
        grams = map(b" ".join, zip(*(words[i:] for i in range(shingle_words)), strict=False))
    n = max(1, len(words) - shingle_words + 1)
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(HASH_SEED)), np.uint64, n)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 32_768):
        part = hashes[at : at + 32_768].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 3) -> DataFrame:
    """``(doc_id BIGINT, code BIGINT, body BIGINT)``, one row per row of ``docs``; ``code`` is the fingerprint as a signed number, ``body`` the hash of the text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            codes = np.array([fingerprint(t, shingle_words) for t in batch.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes.view(np.int64)), batch.column(2)], ["doc_id", "code", "body"])

    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("body")).mapInArrow(kernel, "doc_id long, code long, body long")


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """Position of each code in the binary reflected Gray sequence."""
    rank = codes.astype(np.uint64)
    for shift in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(shift)
    return rank


class GrayIndex:
    """The hierarchical index over one group of codes, which it sorts by Gray rank."""

    def __init__(self, codes: np.ndarray):
        self.order = np.argsort(gray_rank(codes), kind="stable")
        level = codes[self.order]
        both, either = level, level
        layers = []
        while True:
            same = ~(both ^ either)
            layers.append((both & same, same))
            if len(both) <= FANOUT:
                break
            starts = np.arange(0, len(both), FANOUT)
            both, either = np.bitwise_and.reduceat(both, starts), np.bitwise_or.reduceat(either, starts)
        self.layers = []
        for i, (value, same) in enumerate(layers):
            own = same if i + 1 == len(layers) else same & ~layers[i + 1][1][np.arange(len(same)) // FANOUT]
            self.layers.append((value, own))

    def within(self, queries: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(positions of queries, positions of codes) at most ``radius`` apart, in bounded portions."""
        n = len(self.layers[0][0])
        step = max(1, FRONTIER // n)
        for at in range(0, len(queries), step):
            part = queries[at : at + step]
            top = len(self.layers[-1][0])
            q, node = np.repeat(np.arange(len(part)), top), np.tile(np.arange(top), len(part))
            gone = np.zeros(len(q), np.uint8)
            for depth in range(len(self.layers) - 1, -1, -1):
                value, own = self.layers[depth]
                gone = gone + np.bitwise_count((part[q] ^ value[node]) & own[node])
                near = gone <= radius
                q, node, gone = q[near], node[near], gone[near]
                if depth:
                    width = np.minimum((node + 1) * FANOUT, len(self.layers[depth - 1][0])) - node * FANOUT
                    first = np.repeat(node * FANOUT, width)
                    offset = np.arange(len(first)) - np.repeat(np.cumsum(width) - width, width)
                    q, gone, node = np.repeat(q, width), np.repeat(gone, width), first + offset
            yield q + at, self.order[node]


def unite(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Merge the sets of ``a[i]`` and ``b[i]``; ``parent`` stays flat."""
    while True:
        ra, rb = parent[a], parent[b]
        apart = ra != rb
        if not apart.any():
            return
        a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
        np.minimum.at(parent, np.maximum(ra, rb), np.minimum(ra, rb))
        while True:
            up = parent[parent]
            if np.array_equal(up, parent):
                break
            parent[:] = up


def spanning_links(group: np.ndarray, side: np.ndarray, codes: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links of the pairs within the radius, over several whole groups.

    ``group`` holds sorted group numbers.  In a group that has both sides, pairs
    of different sides are enough; else all pairs are wanted.
    """
    parent = np.arange(len(codes))
    starts = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    sizes = np.diff(np.r_[starts, len(codes)])
    small = np.repeat(sizes <= LEAF, sizes)
    for shift in range(1, LEAF):
        i = np.flatnonzero(small[:-shift] & (group[shift:] == group[:-shift])) if shift < len(codes) else np.empty(0, int)
        if not len(i):
            break
        i = i[np.bitwise_count(codes[i] ^ codes[i + shift]) <= radius]
        unite(parent, i, i + shift)
    for start, size in zip(starts[sizes > LEAF], sizes[sizes > LEAF], strict=True):
        here = np.arange(start, start + size)
        left, right = here[side[here] == 0], here[side[here] == 1]
        queries, indexed = (left, right) if len(left) and len(right) else (here, here)
        for q, c in GrayIndex(codes[indexed]).within(codes[queries], radius):
            unite(parent, queries[q], indexed[c])
    moved = np.flatnonzero(parent != np.arange(len(codes)))
    return codes[moved], codes[parent[moved]]


def _arrangements(blocks: int, radius: int) -> list[tuple[list[tuple[int, int]], int]]:
    """Per arrangement the (offset, width) of its bit blocks, front first, and the width of the front."""
    edges = [64 * i // blocks for i in range(blocks + 1)]
    cut = [(lo, hi - lo) for lo, hi in zip(edges, edges[1:], strict=False)]
    out = []
    for front in combinations(range(blocks), blocks - radius):
        order = [cut[i] for i in front] + [cut[i] for i in range(blocks) if i not in front]
        out.append((order, sum(cut[i][1] for i in front)))
    return out


def _arranged(code: Column, order: list[tuple[int, int]]) -> Column:
    at, out = 64, F.lit(0).cast("long")
    for offset, width in order:
        at -= width
        piece = F.shiftrightunsigned(code, offset).bitwiseAND(F.lit((1 << width) - 1).cast("long"))
        out = out.bitwiseOR(F.shiftleft(piece, at))
    return out


def near_links(distinct: DataFrame, radius: int = 3, blocks: int | None = None, part_rows: int = PART_ROWS) -> DataFrame:
    """``(u BIGINT, v BIGINT)``: links that span the components of codes within ``radius`` bits.

    ``distinct`` has one row per code (column ``code``).  ``blocks`` must exceed
    the radius; by default it grows with the number of codes so that a front
    stays selective.  The result is exact for every choice.
    """
    if blocks is None:
        n = distinct.count()
        blocks = radius + (1 if n < 1 << 26 else 2 if n < 1 << 35 else 3)
    spark = distinct.sparkSession
    rows = []
    for k, (order, front) in enumerate(_arrangements(blocks, radius)):
        laid = _arranged(F.col("code"), order)
        rows.append(F.struct(F.lit(k).alias("k"), F.lit(front).alias("front"), F.shiftrightunsigned(laid, 64 - front).alias("bucket"), laid.alias("laid"), F.col("code").alias("code")))
    laid = distinct.select(F.inline(F.array(*rows)))
    counts = laid.groupBy("k", "bucket").agg(F.count("*").alias("n")).where(F.col("n") > part_rows)
    bits = F.least(F.ceil(F.log2(F.col("n") / part_rows)), F.lit(16)).cast("int")
    cut = laid.join(counts.select("k", "bucket", bits.alias("bits")), ["k", "bucket"], "left").withColumn("bits", F.coalesce("bits", F.lit(0)))
    # the masks of at most `radius` ones, for each number of next bits: a fixed table
    masks = [(b, sum(1 << i for i in ones)) for b in range(17) for r in range(min(radius, b) + 1) for ones in combinations(range(b), r)]
    masks = spark.createDataFrame(masks, "bits int, mask long")
    part = F.expr("CASE WHEN bits = 0 THEN 0L ELSE shiftrightunsigned(shiftleft(laid, front), 64 - bits) END")
    met = (
        cut.withColumn("part", part)
        .join(F.broadcast(masks), "bits")
        .withColumn("other", F.col("part").bitwiseXOR(F.col("mask")))
        .select("k", "bucket", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"), (F.col("part") > F.col("other")).cast("int").alias("side"), "code")
        .repartition("k", "bucket", "lo", "hi")
        .sortWithinPartitions("k", "bucket", "lo", "hi")
    )

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[np.ndarray] = []
        for batch in batches:
            now = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(6)]
            kept = [np.concatenate(x) for x in zip(kept, now, strict=True)] if kept else now
            new = np.r_[True, np.any([x[1:] != x[:-1] for x in kept[:4]], axis=0)]
            last = np.flatnonzero(new)[-1]
            if last:
                yield from links(np.cumsum(new)[:last], [x[:last] for x in kept])
                kept = [x[last:] for x in kept]
        if kept and len(kept[0]):
            yield from links(np.zeros(len(kept[0]), int), kept)

    def links(group: np.ndarray, cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        u, v = spanning_links(group, cols[4], cols[5].view(np.uint64), radius)
        yield pa.RecordBatch.from_arrays([pa.array(u.view(np.int64)), pa.array(v.view(np.int64))], ["u", "v"])

    return met.mapInArrow(kernel, "u long, v long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 3, radius: int = 3, part_rows: int = PART_ROWS) -> DataFrame:
    """``(doc_id, code, component_id)``, one row per row of ``docs``.

    ``component_id`` is the least doc_id that the row reaches over links, its
    own included.  Null and word-less texts have fingerprint zero and link like
    any other; a null doc_id is never a component_id unless its component has
    no other id; repeated rows each get a row; an empty table gives no rows;
    further columns of ``docs`` are ignored.
    """
    return _grouped(docs, id_col, text_col, shingle_words, radius, part_rows).select("doc_id", "code", "component_id")


def _grouped(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 3, radius: int = 3, part_rows: int = PART_ROWS) -> DataFrame:
    """``(doc_id, code, body, component_id, root)``; ``root`` is a code that names the component, with or without ids."""
    coded = materialize(fingerprints(docs, id_col, text_col, shingle_words), "simhash")
    distinct = materialize(coded.groupBy("code").agg(F.min("doc_id").alias("least")), "simhash-codes")
    groups = components(near_links(distinct.select("code"), radius, part_rows=part_rows)).withColumnRenamed("v", "code")
    least = groups.join(distinct, "code").groupBy("component").agg(F.min("least").alias("component_id"))
    linked = materialize(groups.join(least, "component").select("code", "component_id", F.col("component").alias("root")), "simhash-groups")
    home = materialize(distinct.join(linked, "code", "left").select("code", F.coalesce("component_id", "least").alias("component_id"), F.coalesce("root", "code").alias("root")), "simhash-home")
    return coded.join(home, "code").select("doc_id", "code", "body", "component_id", "root")


def hex_code(code: Column) -> Column:
    return F.lower(F.lpad(F.hex(code), 16, "0"))


def keep_one_per_group(docs: DataFrame, shingle_words: int = 3, radius: int = 3) -> DataFrame:
    """One row of ``docs`` per component: a row of its least doc_id, of several texts under that id the one of least code and hash.

    A component without any doc_id keeps one row as well.
    """
    found = _grouped(docs, shingle_words=shingle_words, radius=radius)
    kept = found.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).groupBy("root").agg(F.min(F.struct("code", "body", "doc_id")).alias("one"))
    kept = kept.select(F.col("one.doc_id").alias("__sh_id"), F.col("one.body").alias("__sh_body"))
    body = F.xxhash64(docs["text"].cast("string"))
    joined = docs.withColumn("__sh_hash", body).join(kept, docs["doc_id"].cast("long").eqNullSafe(F.col("__sh_id")) & (F.col("__sh_hash") == F.col("__sh_body")))
    # rows that repeat both id and text are one document
    repeated = found.groupBy("doc_id", "body").count().where("count > 1").limit(1).count()
    joined = joined.dropDuplicates(["doc_id", "__sh_hash"]) if repeated else joined
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns])
