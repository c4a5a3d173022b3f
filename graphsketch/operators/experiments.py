"""Simulated trials: rows of a trial grid, one independent unit of work each."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm
from graphsketch.functions.hashing import key_normals, parts_of, unit_value
from graphsketch.operators.baselines import direct_connectivity_row, witness_row
from graphsketch.operators.connectivity import connectivity_row
from graphsketch.operators.moments import Moments, combined
from graphsketch.operators.precision import choose_lambda
from graphsketch.results import RESULT_FIELDS
from graphsketch.sources.matrices import noise_keys

#: Settings of the published simulation: fixed values.
GRID = {"n": (400, 800), "d": (100, 200), "rho": (0.25, 0.3, 0.35), "gamma": (0.05, 0.275, 0.5)}
METHODS = ("sketch", "direct_clime", "direct_nodewise", "witness")

TRIALS = "trial_id long, n int, d int, rho double, gamma double, rep int, hypothesis string, method string"
OUTCOMES = f"{TRIALS}, decision string, statistic double, seconds double, regressions long, vertices_visited long, level_hit int, s int"


def removed_links(d: int, gamma: float, seed: object) -> np.ndarray:
    """The ``round(gamma * (d - 1))`` chain links of least hash."""
    count = int(np.floor(gamma * (d - 1) + 0.5))
    return np.array(sorted(range(d - 1), key=lambda i: unit_value(0, f"link{seed}", i))[:count], int)


def simulate(n: int, d: int, rho: float, gamma: float, rep: int, hypothesis: str, seed: int = 0) -> np.ndarray:
    """Samples of the chain model, of the chain with links removed under the null."""
    gone = removed_links(d, gamma, f"{seed}:{rep}") if hypothesis == "null" else None
    rng = np.random.default_rng([seed, n, d, int(rho * 1e6), int(gamma * 1e6), rep, hypothesis == "null"])
    return est.colour_noise(rng.standard_normal((n, d)), est.chain_precision(d, rho, gone))


def simulate_trials(spark: SparkSession, grid: dict[str, tuple] | None = None, reps: int = 100, methods: tuple[str, ...] = METHODS) -> DataFrame:
    """The trial grid; data are simulated where a trial runs."""
    g = GRID | (grid or {})
    rows = [(i, n, d, rho, gamma, rep, h, m) for i, (n, d, rho, gamma, rep, h, m) in enumerate(product(g["n"], g["d"], g["rho"], g["gamma"], range(reps), ("null", "alternative"), methods))]
    return spark.createDataFrame(rows, TRIALS)


def fold_moments(x: np.ndarray, folds: int) -> list[Moments]:
    fold = parts_of(0, "fold", np.arange(len(x)), folds)
    parts = [x[fold == f] for f in range(folds)]
    return [Moments(len(p), p.T @ p, p.sum(axis=0)) for p in parts]


def tuned(x: np.ndarray, folds: int = 10, grid: int = 50, patience: int | None = None) -> tuple[float, float]:
    """The node-wise penalty by cross-validation, which the sketch and the direct test have in common, and its seconds."""
    start = time.perf_counter()
    return choose_lambda(fold_moments(x, folds), grid=grid, patience=patience), time.perf_counter() - start


def run_trial(x: np.ndarray, method: str, alpha: float = 0.05, folds: int = 10, grid: int = 50, seed: int = 0, mode: str = "raw", reps: int = 500, patience: int | None = None, penalty: tuple[float, float] | None = None) -> dict[str, object]:
    """One method on one data matrix, tuned as the published experiment tunes it; the same method as over a sample matrix with row ids 0, 1, ...

    ``penalty`` is that of :func:`tuned` where another method on the same data has it; its seconds count for each.
    """
    n, d = x.shape
    if method in ("sketch", "direct_nodewise"):
        lam, spent = tuned(x, folds, grid, patience) if penalty is None else penalty
    else:
        lam, spent = fm.lambda_rate(n, d), 0.0
    start = time.perf_counter()
    if method == "witness":
        half = parts_of(seed, "half", np.arange(n), 2)
        row = witness_row(x[half == 0], x[half == 1], alpha, None, "clime", reps, seed, np.flatnonzero(half == 1))
    elif method == "sketch":
        row, _ = connectivity_row(fold_moments(x, folds), lam=lam, mode=mode, seed=seed)
    else:
        row = direct_connectivity_row(combined(fold_moments(x, folds)), method.removeprefix("direct_"), lam)
    return dict(zip(RESULT_FIELDS, row, strict=True)) | {"seconds": time.perf_counter() - start + spent}


def run_trials(trials: DataFrame, seed: int = 0, folds: int = 10, grid: int = 50, mode: str = "raw", patience: int | None = None) -> DataFrame:
    """Adds outcome and cost to each trial; trials are spread over all tasks."""

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out = []
            for t in frame.itertuples(index=False):
                x = simulate(t.n, t.d, t.rho, t.gamma, t.rep, t.hypothesis, seed)
                got = run_trial(x, t.method, folds=folds, grid=grid, seed=seed, mode=mode, patience=patience)
                out.append((*t, got["decision"], got["statistic"], got["seconds"], got["regressions"], got["vertices_visited"], got["level_hit"], got["s"]))
            yield pd.DataFrame(out, columns=[f.split()[0] for f in OUTCOMES.split(", ")])

    spark = trials.sparkSession
    return trials.repartition(max(1, 4 * spark.sparkContext.defaultParallelism), F.xxhash64("trial_id")).mapInPandas(kernel, OUTCOMES)


def _noise(t: dict[str, object]) -> np.ndarray:
    """The noise of one setting."""
    if (len(t["rows"]), len(t["cols"])) != (t["n"], t["d"]):
        raise ValueError(f"the tables give {len(t['rows'])} x {len(t['cols'])} numbers where a trial needs {t['n']} x {t['d']}")
    return key_normals(t["name"], t["rows"], t["cols"])


def _per_setting(spark: SparkSession, sf_dir: str, settings: DataFrame, run: Callable[[dict[str, object], np.ndarray], list[tuple]], schema: str) -> DataFrame:
    """``run`` on each setting and its noise over the tables, spread over all tasks."""
    names = [f.split()[0] for f in schema.split(", ")]

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for t in frame.to_dict("records"):
                yield pd.DataFrame(run(t, _noise(t)), columns=names)

    return noise_keys(spark, sf_dir, settings).mapInPandas(kernel, schema)


def run_trials_over(spark: SparkSession, sf_dir: str, trials: DataFrame, seed: int = 0, folds: int = 10, grid: int = 50, mode: str = "raw", patience: int | None = None) -> DataFrame:
    """As :func:`run_trials`, with the noise of each setting from the tables' keys; all methods of a setting see the same data."""
    by = ["n", "d", "rho", "gamma", "rep", "hypothesis"]
    settings = trials.groupBy(*by).agg(F.sort_array(F.collect_list("trial_id")).alias("ids"), F.transform(F.sort_array(F.collect_list(F.struct("trial_id", "method"))), lambda t: t["method"]).alias("methods"))

    def run(t: dict[str, object], noise: np.ndarray) -> list[tuple]:
        out = []
        gone = removed_links(t["d"], t["gamma"], f"{seed}:{t['rep']}") if t["hypothesis"] == "null" else None
        x = est.colour_noise(noise, est.chain_precision(t["d"], t["rho"], gone))
        penalty = tuned(x, folds, grid, patience) if {"sketch", "direct_nodewise"} & set(t["methods"]) else None
        for trial, method in zip(t["ids"], t["methods"], strict=True):
            got = run_trial(x, method, folds=folds, grid=grid, seed=seed, mode=mode, patience=patience, penalty=penalty)
            out.append((trial, *(t[c] for c in by), method, got["decision"], got["statistic"], got["seconds"], got["regressions"], got["vertices_visited"], got["level_hit"], got["s"]))
        return out

    return _per_setting(spark, sf_dir, settings, run, OUTCOMES)


# ---- colourings and cliques -------------------------------------------------


def planted_graph(kind: str, d: int, size: int) -> np.ndarray:
    """Adjacency of a planted truth: ``rings`` and ``cliques`` of ``size`` vertices side by side, or ``one_clique``."""
    a = np.zeros((d, d))
    for first in range(0, d - size + 1, size) if kind != "one_clique" else (0,):
        at = np.arange(first, first + size)
        if kind == "rings":
            a[at, np.roll(at, -1)] = a[np.roll(at, -1), at] = 1
        else:
            a[np.ix_(at, at)] = 1
    np.fill_diagonal(a, 0)
    return a


def screened_edges(x: np.ndarray, sample: np.ndarray, alpha1: float, lam: float, reps: int = 200, seed: int = 0) -> list[tuple[int, int]]:
    """Sampled pairs above their simultaneous quantile, in one task."""
    from graphsketch.functions.hashing import hash_normals

    n = len(x)
    z = x - x.mean(axis=0)
    cov = z.T @ z / n
    theta = est.nodewise_precision(cov, sample, lam, tol=1e-6)[0]
    j, k = np.triu_indices(len(sample), 1)
    clean = est.debiased(theta[:, j], theta[:, k], cov, sample[j], sample[k])
    w, middle = z @ theta, theta.T @ cov @ theta
    stats = [est.multiplier_maximum((w * (g := hash_normals(np.arange(n), seed, b))[:, None]).T @ w - g.sum() * middle, n, j, k, 1.0, True) for b in range(reps)]
    kept = np.sqrt(n) * np.abs(clean) > np.quantile(stats, 1 - alpha1)
    return [(int(sample[a]), int(sample[b])) for a, b in zip(j[kept], k[kept], strict=True)]


def planted_cliques(d: int, size: int, blocks: int | None = None) -> np.ndarray:
    """Adjacency of ``blocks`` cliques of ``size`` vertices side by side, as many as fit by default."""
    a = planted_graph("cliques", d, size)
    if blocks is not None:
        a[blocks * size :] = 0
    return a


SUBGRAPH_TRIALS = "test string, hypothesis string, n int, d int, m int, rep int"


def subgraph_trials(spark: SparkSession, n: int = 600, d: int = 48, sizes: tuple[int, ...] = (24, 48), reps: int = 20) -> DataFrame:
    """Grid for two colours, three colours and cliques; ``m = d`` is the direct test."""
    rows = [(t, h, n, d, m, r) for t in ("bipartite", "three_colors", "clique") for h in ("null", "alternative") for m in sizes for r in range(reps)]
    return spark.createDataFrame(rows, SUBGRAPH_TRIALS)


#: Planted truths (kind, size, strength): even rings and triangles can be coloured with two and three colours, triangles and complete fours cannot with two and three.
PLANTED = {
    ("bipartite", "null"): ("rings", 6, 0.3), ("bipartite", "alternative"): ("cliques", 3, 0.3),
    ("three_colors", "null"): ("cliques", 3, 0.3), ("three_colors", "alternative"): ("cliques", 4, 0.3),
    ("clique", "null"): ("cliques", 4, 0.3), ("clique", "alternative"): ("one_clique", 16, 0.3),
}


SUBGRAPH_OUTCOMES = f"{SUBGRAPH_TRIALS}, decision string, density double, edges long, seconds double"


def subgraph_trial(noise: np.ndarray, test: str, hypothesis: str, m: int, rep: int, alpha: float, rho: float, eps: float) -> tuple[str, float, int, float]:
    """``(decision, density, edges, seconds)`` of one test on noise coloured by its planted truth."""
    from graphsketch.functions import search
    from graphsketch.functions.hashing import draw_values

    kind, size, strength = PLANTED[test, hypothesis]
    d = noise.shape[1]
    x = est.colour_noise(noise, np.eye(d) + strength * planted_graph(kind, d, size))
    start = time.perf_counter()
    sample = np.array(sorted(draw_values(list(range(d)), m, rep, test)))
    edges = screened_edges(x, sample, alpha / 2, choose_lambda(fold_moments(x, 10), grid=30), seed=rep)
    _, adj = search.adjacency(sample.tolist(), edges)
    density = len(search.max_clique(adj)) / m
    if test == "clique":
        decision = "REJECT" if density >= rho - eps / 2 else "ACCEPT"
    else:
        decision = "ACCEPT" if search.k_coloring(adj, 2 if test == "bipartite" else 3) is not None else "REJECT"
    return decision, density, len(edges), time.perf_counter() - start


def run_subgraph_trials(trials: DataFrame, alpha: float = 0.05, rho: float = 0.3, eps: float = 0.1, seed: int = 0, sf_dir: str | None = None) -> DataFrame:
    """Adds ``decision, density, edges, seconds``; each trial simulates its data from the planted truth, or takes its noise from the keys of the tables in ``sf_dir``."""
    names = [f.split()[0] for f in SUBGRAPH_OUTCOMES.split(", ")]

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out = []
            for t in frame.itertuples(index=False):
                noise = np.random.default_rng([seed, t.rep, t.d, len(t.test), t.hypothesis == "null"]).standard_normal((t.n, t.d))
                out.append((*t, *subgraph_trial(noise, t.test, t.hypothesis, t.m, t.rep, alpha, rho, eps)))
            yield pd.DataFrame(out, columns=names)

    spark = trials.sparkSession
    if sf_dir is None:
        return trials.repartition(4 * spark.sparkContext.defaultParallelism, F.xxhash64(*trials.columns)).mapInPandas(kernel, SUBGRAPH_OUTCOMES)
    by = ["test", "hypothesis", "n", "d", "rep"]

    def run(t: dict[str, object], noise: np.ndarray) -> list[tuple]:
        return [(t["test"], t["hypothesis"], t["n"], t["d"], m, t["rep"], *subgraph_trial(noise, t["test"], t["hypothesis"], int(m), int(t["rep"]), alpha, rho, eps)) for m in t["sizes"]]

    return _per_setting(spark, sf_dir, trials.groupBy(*by).agg(F.sort_array(F.collect_list("m")).alias("sizes")), run, SUBGRAPH_OUTCOMES)


def family_wise_trial(x: np.ndarray, gone: np.ndarray, rho: float, rep: int, alpha: float, boot: int, seed: int) -> tuple[int, int, int, int]:
    """``(rep, false_edges, hits, true_edges)`` of simultaneous selection over all pairs of the chain without the links ``gone``."""
    from graphsketch.functions.hashing import hash_normals

    n, d = x.shape
    grams = fold_moments(x, 10)
    cov = combined(grams).cov
    theta = est.nodewise_precision(cov, np.arange(d), choose_lambda(grams, grid=20))[0]
    clean, j, k = est.debiased_matrix(theta, cov), *np.triu_indices(d, 1)
    z = x - x.mean(axis=0)
    w, middle = z @ theta, theta.T @ cov @ theta
    stats = [est.multiplier_maximum((w * (g := hash_normals(np.arange(n), seed, b))[:, None]).T @ w - g.sum() * middle, n, j, k, 1.0, True) for b in range(boot)]
    kept = np.sqrt(n) * np.abs(clean[j, k]) > np.quantile(stats, 1 - alpha)
    truth = est.chain_precision(d, rho, gone)[j, k] != 0
    return rep, int((kept & ~truth).sum()), int((kept & truth).sum()), int(truth.sum())


def family_wise_trials(spark: SparkSession, n: int = 400, d: int = 20, rho: float = 0.3, reps: int = 50, alpha: float = 0.05, boot: int = 200, seed: int = 0, sf_dir: str | None = None) -> DataFrame:
    """``(rep, false_edges)`` of simultaneous selection over all pairs, on chains with half of their links removed; simulated, or with the noise from the keys of the tables in ``sf_dir``."""
    names = ["rep", "false_edges", "hits", "true_edges"]
    schema = "rep long, false_edges long, hits long, true_edges long"

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame([family_wise_trial(simulate(n, d, rho, 0.5, int(rep), "null", seed), removed_links(d, 0.5, f"{seed}:{rep}"), rho, int(rep), alpha, boot, seed) for rep in frame["id"]], columns=names)

    if sf_dir is None:
        return spark.range(reps).repartition(spark.sparkContext.defaultParallelism).mapInPandas(kernel, schema)

    def run(t: dict[str, object], noise: np.ndarray) -> list[tuple]:
        rep = int(t["rep"])
        gone = removed_links(d, 0.5, f"{seed}:{rep}")
        return [family_wise_trial(est.colour_noise(noise, est.chain_precision(d, rho, gone)), gone, rho, rep, alpha, boot, seed)]

    settings = spark.range(reps).select(F.lit(n).alias("n"), F.lit(d).alias("d"), F.col("id").alias("rep"))
    return _per_setting(spark, sf_dir, settings, run, schema)
