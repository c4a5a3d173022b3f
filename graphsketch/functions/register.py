"""SQL functions and table functions of the engine."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm
from graphsketch.functions import search


def _sizes(spark: SparkSession) -> None:
    spark.udf.register("levels", lambda eps, s, d: fm.levels(eps, s, d), "int")
    spark.udf.register("sample_size_bipartite", lambda eps, delta, d: fm.sample_size_bipartite(eps, delta, d), "long")
    spark.udf.register("sample_size_kcolor", lambda k, eps, delta, d: fm.sample_size_kcolor(k, eps, delta, d), "long")
    spark.udf.register("sample_size_clique", lambda eps, alpha, d: fm.sample_size_clique(eps, alpha, d), "long")


def soft_threshold(x: pd.Series, lam: pd.Series) -> pd.Series:
    """The value moved towards zero by ``lam``."""
    return pd.Series(est.soft(x.to_numpy(float), lam.to_numpy(float)))


def lasso_column(cov: pd.Series, j: pd.Series, lam: pd.Series) -> pd.Series:
    """Regression of variable ``j`` from a covariance given row by row as one array."""
    out = []
    for c, at, pen in zip(cov, j, lam, strict=True):
        d = int(round(len(c) ** 0.5))
        out.append(est.lasso_columns(np.asarray(c, float).reshape(d, d), np.array([at]), float(pen))[0][:, 0])
    return pd.Series(out)


def gram_sum(x: pd.Series) -> list:
    """Aggregate: sum of outer products of array values, flattened."""
    z = np.stack([np.asarray(v, float) for v in x])
    return (z.T @ z).ravel().tolist()


class MaximalCliques:
    """All maximal cliques of a graph given as an array of (u, v) structs."""

    def eval(self, edges: list) -> Iterator[tuple]:
        names, adj = search.adjacency([], [(e["u"], e["v"]) for e in edges or []])
        for mask in search.maximal_clique_masks(adj):
            yield ([int(names[v]) for v in search.bits(mask)],)


class BoundedWalk:
    """Vertices of a breadth-first walk from ``seed``, up to ``cap``."""

    def eval(self, edges: list, seed: int, cap: int) -> Iterator[tuple]:
        near: dict[int, set[int]] = {}
        for e in edges or []:
            near.setdefault(e["u"], set()).add(e["v"])
            near.setdefault(e["v"], set()).add(e["u"])
        found, exhausted = search.bounded_walk(seed, lambda v: near.get(v, ()), cap)
        for v in found:
            yield int(v), exhausted


class SimulateRows:
    """``n`` rows of the chain model with ``d`` variables."""

    def eval(self, n: int, d: int, rho: float, seed: int) -> Iterator[tuple]:
        x = est.colour_noise(np.random.default_rng(seed).standard_normal((n, d)), est.chain_precision(d, rho))
        for i, row in enumerate(x):
            yield i, row.tolist()


def register(spark: SparkSession) -> None:
    """Make the scalar, aggregate and table functions known to SQL."""
    _sizes(spark)
    for name, f, kind in (("soft_threshold", soft_threshold, "double"), ("lasso_column", lasso_column, "array<double>"), ("gram_sum", gram_sum, "array<double>")):
        spark.udf.register(name, F.pandas_udf(f, returnType=kind))
    for name, kind, schema in (("maximal_cliques", MaximalCliques, "clique array<long>"), ("bounded_walk", BoundedWalk, "v long, exhausted boolean"), ("simulate_rows", SimulateRows, "row_id long, x array<double>")):
        spark.udtf.register(name, F.udtf(kind, returnType=schema))
