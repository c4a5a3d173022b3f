"""Line-first quality rules.

Each line of a text meets rules about punctuation, navigation and boilerplate;
lines that fail go.  A document is then rejected if too few of its words are
left, or if it fails the base rules (too short, too repetitive).
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import asdict, dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import document_columns, encoded, slices

WINDOW = 5
SYMBOLS = b"#*$%&|<>"
ENDS = (".", "!", "?", "…", ":", ";", '"', "'", ")", "»", "”", "’", "。", "！", "？")
#: Separators between the entries of a navigation bar.
_BAR = re.compile(r"\s[|>»·•/]\s")
_NOTICE = re.compile(
    r"\b(?:cookies?|javascript|terms of (?:use|service)|privacy policy|all rights reserved|sign (?:in|up)|log ?in|subscribe|newsletter|click here|read more|share this|powered by|skip to content)\b",
    re.IGNORECASE,
)


@dataclass(frozen=True)
class Rules:
    """Limits of the rules; ``least_kept`` is the share of words that must survive."""

    symbols_per_word: float = 0.2
    shouts_per_word: float = 0.2
    bars: int = 2
    bar_words: int = 4
    notice_words: int = 12
    stub_words: int = 2
    least_kept: float = 0.5
    least_words: int = 10
    most_repeated: int = 20


def line_fails(line: str, words: int, rules: Rules = Rules()) -> str | None:
    """The rule that a line with ``words`` words fails, or None."""
    raw = line.encode("utf-8", "surrogatepass")
    if len(raw) - len(raw.translate(None, SYMBOLS)) > rules.symbols_per_word * words and "|" not in line:
        return "punctuation"
    if line.count("!!") > rules.shouts_per_word * words:
        return "punctuation"
    bars = len(_BAR.findall(line))
    if bars >= rules.bars and words - bars <= rules.bar_words * (bars + 1):
        return "navigation"
    if words <= rules.notice_words and _NOTICE.search(line):
        return "boilerplate"
    if words <= rules.stub_words and not line.rstrip().endswith(ENDS):
        return "navigation"
    return None


def repeated_words(words: list[bytes], window: int = WINDOW) -> int:
    """Words that lie in a ``window``-word run found twice or more in the text, the first included."""
    runs = list(zip(*(words[i:] for i in range(window)), strict=False))
    seen = Counter(runs)
    if len(seen) == len(runs):
        return 0
    covered, upto = 0, 0
    for i, run in enumerate(runs):
        if seen[run] > 1:
            covered += i + window - max(i, upto)
            upto = i + window
    return covered


@dataclass
class Verdict:
    n_words: int
    word_chars: int
    n_symbols: int
    n_dup_lines: int
    n_repeat_words: int
    base_failed: bool
    kept: bool
    kept_words: int
    removed_lines: int
    clean: str | None


def judge(text: str | None, rules: Rules = Rules()) -> Verdict:
    """Base measures, verdict and cleaned text of one text."""
    raw = encoded(text)
    words = raw.split()
    n = len(words)
    tight = b"".join(words)
    chars = len(tight.decode("utf-8", "surrogatepass"))
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    lines = [] if text is None else text.split("\n")
    seen: set[str] = set()
    dups, kept_words, clean = 0, 0, []
    for line in lines:
        count = len(encoded(line).split())
        if not count:
            clean.append(line)
            continue
        dups += line in seen
        seen.add(line)
        if line_fails(line, count, rules) is None:
            clean.append(line)
            kept_words += count
    repeats = repeated_words(words)
    failed = n < rules.least_words or 100 * repeats > rules.most_repeated * n
    return Verdict(n, chars, symbols, dups, repeats, failed, not failed and kept_words >= rules.least_kept * n, kept_words, len(lines) - len(clean), None if text is None else "\n".join(clean))


FIELDS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, kept_words long, removed_lines long, clean string"


def apply_rules(docs: DataFrame, text_col: str = "text", rules: Rules = Rules(), texts: bool = True) -> DataFrame:
    """Each row of ``docs`` with the column ``quality``, a struct of :class:`Verdict`.

    A null text has no words, fails the base rules and stays null; an empty one
    has none either.  Repeated rows get equal verdicts; an empty table gives no
    rows.  A column of ``docs`` named ``quality`` is replaced.  Without
    ``texts`` the cleaned text is left out.
    """

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [asdict(judge(t, rules)) for t in batch.column(len(others)).to_pylist()]
            if not texts:
                for x in found:
                    x["clean"] = None
            kind = pa.struct([pa.field(n, {"long": pa.int64(), "boolean": pa.bool_(), "string": pa.string()}[t]) for n, t in (f.split() for f in FIELDS.split(", "))])
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(others)], pa.array(found, kind)], [*names, "quality"])

    others = [f for f in docs.schema.fields if f.name != "quality" and (texts or f.name != text_col)]
    names = [f.name for f in others]
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in others), f"quality struct<{', '.join(x.replace(' ', ': ', 1) for x in FIELDS.split(', '))}>"])
    cols = [F.col(f"`{n}`") for n in names]
    return docs.select(*cols, F.col(text_col).cast("string").alias("__qr_text")).mapInArrow(kernel, schema)


def keep_clean(docs: DataFrame, rules: Rules = Rules()) -> DataFrame:
    """Documents that pass, with their failing lines removed; the columns are those of ``docs``."""
    judged = apply_rules(docs, rules=rules).where("quality.kept")
    return document_columns(judged.withColumn("text", F.col("quality.clean")), docs)
