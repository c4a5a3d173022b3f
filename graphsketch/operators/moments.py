"""Sample moments: covariance, cross columns, rank correlations."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsketch.functions.hashing import part_of
from graphsketch.sources.matrices import SampleMatrix

#: Bytes of dense moments that the driver may hold and broadcast, all folds together; above it only columns are computed.
DENSE_BYTES = 1 << 30
BLOCK = 64


@dataclass
class Moments:
    """Covariance of d variables from n observations, on the driver."""

    n: int
    cov: np.ndarray
    mean: np.ndarray

    @property
    def d(self) -> int:
        return len(self.cov)

    def correlation(self) -> Moments:
        sd = np.sqrt(np.diag(self.cov))
        if (sd == 0).any():
            raise ValueError(f"variables {np.flatnonzero(sd == 0)[:5].tolist()} are constant")
        return Moments(self.n, self.cov / np.outer(sd, sd), self.mean)

    def frame(self, spark: SparkSession) -> DataFrame:
        """Upper triangle as ``(j, k, s)``."""
        j, k = np.triu_indices(self.d)
        return spark.createDataFrame(pd.DataFrame({"j": j.astype(np.int32), "k": k.astype(np.int32), "s": self.cov[j, k]}), "j int, k int, s double")


def covariance_frame(x: SampleMatrix, center: bool = True, scale: bool = False) -> DataFrame:
    """Upper triangle ``(j, k, s)`` wholly on the JVM: the join of the cells with themselves by row.

    The way for small d and for regimes where the result must stay distributed;
    divides by n.
    """
    cells = x.cells()
    stats = cells.groupBy("var_id").agg(F.avg("value").alias("m"), F.sqrt(F.avg(F.col("value") * F.col("value")) - F.avg("value") * F.avg("value")).alias("sd"))
    z = cells.join(stats, "var_id")
    value = F.col("value") - (F.col("m") if center else F.lit(0.0))
    z = z.select("row_id", "var_id", (value / F.col("sd") if scale else value).alias("z"))
    other = z.select("row_id", F.col("var_id").alias("k"), F.col("z").alias("zk"))
    return z.join(other, "row_id").where("var_id <= k").groupBy(F.col("var_id").alias("j"), "k").agg(F.avg(F.col("z") * F.col("zk")).alias("s"))


def check_dense(d: int, folds: int = 1) -> None:
    """Raise where ``folds`` matrices of d by d would pass :data:`DENSE_BYTES`."""
    if 8 * folds * d * d > DENSE_BYTES:
        raise ValueError(f"{folds} x {d} x {d} moments are too many for the driver: " + ("give the penalty" if 8 * d * d <= DENSE_BYTES else "use cross_columns and fit_columns_wide"))


def fold_grams(x: SampleMatrix, folds: int = 1, seed: int = 0, tag: str = "fold") -> list[Moments]:
    """Uncentred moments per fold in one scan: partial Gram blocks per partition, summed in a fixed order."""
    d = x.d
    check_dense(d, folds)

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pd.DataFrame]:
        gram, total, count = np.zeros((folds, d, d)), np.zeros((folds, d)), np.zeros(folds, np.int64)
        for batch in batches:
            flat = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            fold = batch.column(0).to_numpy(zero_copy_only=False)
            for f in np.unique(fold):
                part = flat[fold == f]
                gram[f] += part.T @ part
                total[f] += part.sum(axis=0)
                count[f] += len(part)
        for f in range(folds):
            if count[f]:
                for lo in range(0, max(d, 1), BLOCK):
                    yield pa.RecordBatch.from_pydict({"fold": pa.array([f], pa.int32()), "block": pa.array([lo], pa.int32()), "n": pa.array([int(count[f])]), "total": [total[f].tobytes()], "gram": [gram[f, lo : lo + BLOCK].tobytes()]})

    def add(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        # sums do not hang on the order in which the partitions arrive
        rows = rows.sort_values(["n", "gram"], kind="stable")
        gram = sum(np.frombuffer(b) for b in rows["gram"])
        total = sum(np.frombuffer(b) for b in rows["total"])
        return pd.DataFrame({"fold": [key[0]], "block": [key[1]], "n": [rows["n"].sum()], "total": [total.tobytes()], "gram": [gram.tobytes()]})

    schema = "fold int, block int, n long, total binary, gram binary"
    parts = x.rows().select(part_of(seed, tag, "row_id", folds).alias("fold"), "x").mapInArrow(partial, schema)
    found = parts.groupBy("fold", "block").applyInPandas(add, schema).toPandas()
    out = []
    for f in range(folds):
        mine = found[found["fold"] == f].sort_values("block")
        if len(mine):
            out.append(Moments(int(mine["n"].iloc[0]), np.concatenate([np.frombuffer(b).reshape(-1, d) for b in mine["gram"]]), np.frombuffer(mine["total"].iloc[0])))
        else:
            out.append(Moments(0, np.zeros((d, d)), np.zeros(d)))
    return out


def combined(grams: list[Moments], center: bool = True) -> Moments:
    """Covariance from uncentred sums."""
    n = sum(g.n for g in grams)
    if n < 2:
        raise ValueError(f"{n} observations are too few")
    mean = sum(g.mean for g in grams) / n
    cov = sum(g.cov for g in grams) / n
    return Moments(n, cov - np.outer(mean, mean) if center else cov, mean)


def covariance(x: SampleMatrix, center: bool = True, scale: bool = False, constant: str = "error") -> Moments:
    """Sample covariance (divided by n), or correlation with ``scale``, in one scan."""
    got = combined(fold_grams(x), center)
    flat = np.flatnonzero(np.diag(got.cov) <= 1e-300)
    if len(flat) and constant == "error":
        raise ValueError(f"variables {flat[:5].tolist()} are constant")
    if len(flat):
        keep = np.setdiff1d(np.arange(got.d), flat)
        got = Moments(got.n, got.cov[np.ix_(keep, keep)], got.mean[keep])
    return got.correlation() if scale else got


def cross_columns(x: SampleMatrix, ids: list[int], center: bool = True) -> DataFrame:
    """``(j, k, s)`` for j in ``ids`` and all k, from the column layout; the d-by-d matrix never exists.

    The response columns, whose number and length the caller chooses, are
    broadcast; every other column meets them in one pass.
    """
    cols = x.columns()
    wanted = cols.where(F.col("var_id").isin(*ids)).toPandas().sort_values("var_id")
    left = np.stack([np.asarray(v, float) for v in wanted["x"]])
    if center:
        left = left - left.mean(axis=1, keepdims=True)
    names = wanted["var_id"].to_numpy(np.int32)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            right = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            right = right - right.mean(axis=1, keepdims=True) if center else right
            s = left @ right.T / right.shape[1]
            k = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(names, len(k))), pa.array(np.tile(k, len(names))), pa.array(s.ravel())], ["j", "k", "s"])

    return cols.mapInArrow(kernel, "j int, k int, s double")


def average_ranks(x: SampleMatrix) -> DataFrame:
    """``(row_id, var_id, value)`` with each value replaced by its rank in its variable, ties by their mean."""
    w = Window.partitionBy("var_id").orderBy("value")
    tie = Window.partitionBy("var_id", "value")
    return x.cells().withColumn("r", F.rank().over(w) + (F.count("*").over(tie) - 1) / 2).select("row_id", "var_id", F.col("r").cast("double").alias("value"))


def rank_correlation(x: SampleMatrix, kind: str = "spearman") -> DataFrame:
    """``(j, k, s)``: rank correlations mapped to those of the Gaussian model behind.

    ``spearman``: 2 sin(pi r / 6).  ``kendall``: sin(pi t / 2), over all pairs
    of rows, counted in n log n steps a pair of variables.
    """
    if kind == "spearman":
        r = covariance_frame(SampleMatrix(average_ranks(x)), scale=True)
        return r.select("j", "k", F.when(F.col("j") == F.col("k"), 1.0).otherwise(2 * F.sin(F.col("s") * np.pi / 6)).alias("s"))
    cols = x.columns()
    partners = F.explode(F.sequence(F.col("var_id"), F.lit(x.d - 1)))
    left = cols.select(F.col("var_id").alias("j"), F.col("x").alias("xj"), partners.alias("k"))
    pairs = left.join(cols.select(F.col("var_id").alias("k"), F.col("x").alias("xk")), "k").select("j", "k", "xj", "xk")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            t = [kendall(a.as_py(), b.as_py()) for a, b in zip(batch.column(2), batch.column(3), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(t, pa.float64())], ["j", "k", "t"])

    tau = pairs.mapInArrow(count, "j int, k int, t double")
    return tau.select("j", "k", F.when(F.col("j") == F.col("k"), 1.0).otherwise(F.sin(F.col("t") * np.pi / 2)).alias("s"))


def kendall(a: list[float], b: list[float]) -> float:
    """Mean product of the signs of differences over all pairs; ties count zero."""
    x, y = np.unique(a, return_inverse=True)[1], np.unique(b, return_inverse=True)[1]
    n = len(x)
    if n < 2:
        return 0.0
    tied = lambda v: int((c := np.unique(v, return_counts=True)[1].astype(np.int64)) @ (c - 1)) // 2
    order = np.lexsort((y, x))
    rank = y[order].astype(np.int64)
    swaps, width = 0, 1
    while width < n:
        # of each pair of sorted runs: how many on the left are larger than each on the right
        block, place = np.arange(n) // (2 * width), np.arange(n) // width % 2
        key = block * (n + 1) + rank
        left, right = key[place == 0], key[place == 1]
        upto = np.searchsorted(left, block[place == 1] * (n + 1) + n, side="right")
        swaps += int((upto - np.searchsorted(left, right, side="right")).sum())
        rank = rank[np.lexsort((rank, block))]
        width *= 2
    both = tied(x.astype(np.int64) * (n + 1) + y)
    total = n * (n - 1) // 2
    return (total - tied(x) - tied(y) + both - 2 * swaps) / total


def from_frame(frame: DataFrame, n: int) -> Moments:
    """Moments from an upper triangle ``(j, k, s)`` whose size the caller knows to be small."""
    got = frame.toPandas()
    d = int(got["k"].max()) + 1
    check_dense(d)
    cov = np.zeros((d, d))
    cov[got["j"], got["k"]] = cov[got["k"], got["j"]] = got["s"]
    return Moments(n, cov, np.zeros(d))
