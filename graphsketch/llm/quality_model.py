"""Quality classifier: histogram gradient-boosted trees over document statistics.

The statistics of every document are computed once, over its whole text.  The
trees are fitted on the driver to a bounded sample of labelled documents
(``SAMPLE_DOCS``), in quantile bins; they are then flattened into arrays, so a
batch of documents walks all trees by array indexing.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.llm.common import encoded, slices
from graphsketch.llm.quality_rules import SYMBOLS, repeated_words
from graphsketch.plans.durable import materialize

#: Most labelled documents that a fit uses, those of the least seeded hash.
SAMPLE_DOCS = 30_000
HOLD_EVERY, HOLD_REST = 4, 2
THRESHOLD = 0.7

_UPPER = re.compile(r"[^\W\d_a-zß-öø-ÿ]")
STATISTICS = (
    "log_words", "mean_word", "longest_word", "distinct_share", "top_share", "top2_share", "repeat_share", "symbol_share",
    "bar_share", "shout_share", "end_share", "comma_share", "digit_share", "upper_share", "lines", "line_words", "short_lines",
    "ended_lines", "dup_lines", "dup_line_words", "wide_share", "single_share",
)


def statistics(text: str | None) -> list[float]:
    """The values of :data:`STATISTICS`; zeros for a text without words."""
    raw = encoded(text)
    words = raw.split()
    n = len(words)
    if not n:
        return [0.0] * len(STATISTICS)
    counts = Counter(words)
    top = counts.most_common(2)
    chars = len(text) - (len(raw) - len(b"".join(words)))
    bare = raw.translate(None, SYMBOLS)
    lines = [(len(x.split()), x) for x in raw.split(b"\n")]
    lines = [x for x in lines if x[0]]
    seen = Counter(x for _, x in lines)
    dup_words = sum(k for k, x in lines if seen[x] > 1)
    pairs = Counter(zip(words, words[1:], strict=False))
    return [
        float(np.log1p(n)),
        chars / n,
        max(map(len, words)),
        len(counts) / n,
        top[0][1] / n,
        max(pairs.values(), default=0) / n,
        repeated_words(words) / n,
        (len(raw) - len(bare)) / n,
        raw.count(b"|") / n,
        raw.count(b"!") / n,
        raw.count(b".") / n,
        raw.count(b",") / n,
        sum(map(raw.count, (b"0", b"1", b"2", b"3", b"4", b"5", b"6", b"7", b"8", b"9"))) / n,
        len(_UPPER.findall(text)) / chars,
        len(lines),
        n / len(lines),
        sum(k <= 3 for k, _ in lines) / len(lines),
        sum(x.rstrip()[-1:] in b".!?" for _, x in lines) / len(lines),
        1 - len(seen) / len(lines),
        dup_words / n,
        (len(raw) - len(text)) / len(raw),
        sum(c == 1 for c in counts.values()) / n,
    ]


def statistics_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, stats ARRAY<FLOAT>)``, one row per row of ``docs``."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [statistics(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.float32()))], ["doc_id", "stats"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(kernel, "doc_id long, stats array<float>")


@dataclass
class Trees:
    """All trees in flat arrays, one row per tree; children of node i are 2i+1 and 2i+2."""

    feature: np.ndarray
    cut: np.ndarray
    value: np.ndarray
    base: float
    depth: int

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probabilities for the rows of ``x``: every row walks all trees at once."""
        tree, rows = np.arange(len(self.feature))[None, :], np.arange(len(x))[:, None]
        node = np.zeros((len(x), len(self.feature)), np.int64)
        for _ in range(self.depth):
            split = self.feature[tree, node]
            right = x[rows, np.maximum(split, 0)] > self.cut[tree, node]
            node = np.where(split < 0, node, 2 * node + 1 + right)
        return 1 / (1 + np.exp(-(self.base + self.value[tree, node].sum(axis=1))))


def fit_trees(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 4, rate: float = 0.2, bins: int = 64, ridge: float = 1.0, least_weight: float = 2.0) -> Trees:
    """Boosted trees for labels 0 and 1 under the logistic loss, by histograms of gradients."""
    n, d = x.shape
    rate_all = float(np.clip(y.mean(), 1e-3, 1 - 1e-3)) if n else 0.5
    base = float(np.log(rate_all / (1 - rate_all)))
    nodes = 2 ** (depth + 1) - 1
    out = Trees(np.full((trees, nodes), -1), np.zeros((trees, nodes), np.float32), np.zeros((trees, nodes)), base, depth)
    if n == 0 or y.min() == y.max():
        return out
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1]).astype(np.float32)) for j in range(d)]
    binned = np.stack([np.searchsorted(edges[j], x[:, j], side="left") for j in range(d)], axis=1)  # x <= edges[b] iff bin <= b
    slot = binned + np.arange(d) * bins
    raw = np.full(n, base)
    for t in range(trees):
        p = 1 / (1 + np.exp(-raw))
        gradient, weight = p - y, np.maximum(p * (1 - p), 1e-6)
        node = np.zeros(n, np.int64)
        for level in range(depth + 1):
            first, width = 2**level - 1, 2**level
            here = node >= first
            if not here.any():
                break
            local = node[here] - first
            total_g = np.bincount(local, gradient[here], width)
            total_h = np.bincount(local, weight[here], width)
            out.value[t, first : first + width] = -rate * total_g / (total_h + ridge)
            if level == depth:
                break
            flat = (local[:, None] * d * bins + slot[here]).ravel()
            g = np.bincount(flat, np.repeat(gradient[here], d), width * d * bins).reshape(width, d, bins).cumsum(axis=2)
            h = np.bincount(flat, np.repeat(weight[here], d), width * d * bins).reshape(width, d, bins).cumsum(axis=2)
            tg, th = total_g[:, None, None], total_h[:, None, None]
            gain = g**2 / (h + ridge) + (tg - g) ** 2 / (th - h + ridge) - tg**2 / (th + ridge)
            gain[(h < least_weight) | (th - h < least_weight)] = -1
            best = gain.reshape(width, -1).argmax(axis=1)
            feature, at = best // bins, best % bins
            split = gain.reshape(width, -1)[np.arange(width), best] > 1e-6
            split &= at < np.array([len(e) for e in edges])[feature]
            out.feature[t, first : first + width] = np.where(split, feature, -1)
            for k in np.flatnonzero(split):
                out.cut[t, first + k] = edges[feature[k]][at[k]]
            moving = here & split[np.where(here, node - first, 0)]
            k = node[moving] - first
            node[moving] = 2 * node[moving] + 1 + (binned[moving, feature[k]] > at[k])
        raw = raw + out.value[t, node]
    return out


def sample_ids(labels: DataFrame, label_col: str, every: int, rest: int, limit: int, seed: int = 0) -> DataFrame:
    """At most ``limit`` labelled ids outside the held-out part, by seeded hash: ``(doc_id, label)``."""
    sound = labels.where(F.col("doc_id").isNotNull() & F.col(label_col).isin(0, 1) & (F.crc32(F.col("doc_id").cast("string")) % every != rest))
    once = sound.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(label_col).cast("int").alias("label"))
    return once.orderBy(F.xxhash64(F.lit(seed), "doc_id"), "doc_id").limit(limit)


def held_out(every: int, rest: int) -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % every == rest, F.lit(False))


def classify(docs: DataFrame, labels: DataFrame, label_col: str = "quality", sample_docs: int = SAMPLE_DOCS, threshold: float = THRESHOLD, seed: int = 0) -> DataFrame:
    """``(doc_id, held_out, score, predicted)``, one row per row of ``docs``.

    Null and empty texts get the score of zero statistics; rows that repeat get
    equal scores; a row without doc_id is scored and counts as not held out.
    Rows that share a labelled id are one document of the sample (that of the
    least statistics), so it never exceeds ``sample_docs`` rows.  Without labels of both kinds all scores are 0.5 or the share of ones.  An
    empty table gives no rows; further columns are ignored.
    """
    stats = materialize(statistics_table(docs), "statistics")
    wanted = F.broadcast(sample_ids(labels, label_col, HOLD_EVERY, HOLD_REST, sample_docs, seed))
    got = stats.join(wanted, "doc_id").groupBy("doc_id").agg(F.min("stats").alias("stats"), F.max("label").alias("label")).orderBy("doc_id").toPandas()
    x = np.stack(got["stats"]).astype(np.float32) if len(got) else np.zeros((0, len(STATISTICS)), np.float32)
    trees = fit_trees(x, got["label"].to_numpy(float))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 4096):
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(STATISTICS))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(trees.score(x))], ["doc_id", "score"])

    scored = stats.mapInArrow(kernel, "doc_id long, score double")
    return scored.select("doc_id", held_out(HOLD_EVERY, HOLD_REST).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
