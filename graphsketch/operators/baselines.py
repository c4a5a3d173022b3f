"""Direct tests on the whole estimate, and the two-step witness tests."""

from __future__ import annotations

from collections.abc import Callable
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm
from graphsketch.functions import search
from graphsketch.functions.hashing import hash_normals, part_of
from graphsketch.operators.graph import components
from graphsketch.operators.moments import Moments, combined, fold_grams
from graphsketch.operators.precision import choose_lambda, dense_columns, fit_columns, multiplier_quantile
from graphsketch.operators.connectivity import standardized
from graphsketch.operators.subgraph import clique_row, coloring_row, screen
from graphsketch.results import Decision, Property, result_frame, result_row
from graphsketch.sources.matrices import SampleMatrix

# ---- in one task: also used by the simulated trials -----------------------


def estimate_all(moments: Moments, estimator: str, lam: float) -> np.ndarray:
    """The full estimate; the constrained one is made symmetric by the smaller magnitude."""
    ids = np.arange(moments.d)
    if estimator == "nodewise":
        return est.nodewise_precision(moments.cov, ids, lam, tol=1e-6)[0]
    if estimator == "clime":
        return est.symmetrize_min(est.clime_precision(moments.cov, ids, lam)[0])
    if estimator == "glasso":
        return est.glasso_precision(moments.cov, lam)[0]
    raise ValueError(f"no estimator {estimator!r}")


def is_connected(pattern: np.ndarray) -> bool:
    adj = [sum(1 << int(k) for k in np.flatnonzero(row)) for row in pattern]
    return len(search.component_masks(adj)) <= 1


def pattern_of(theta: np.ndarray, rule: str = "or", tau: float | None = None) -> np.ndarray:
    """Edges of an estimate: its support, or entries of at least ``tau``."""
    on = np.abs(theta) >= tau if tau is not None else theta != 0
    np.fill_diagonal(on, False)
    return on | on.T if rule == "or" else on & on.T


def edge_level(tau: float | str | None, estimator: str, n: int, d: int) -> float | None:
    """Least magnitude of an edge; ``published`` cuts the constrained estimate at the truncation rate and takes the support of the others."""
    if tau != "published":
        return tau
    return fm.tau_rate(n, d) if estimator == "clime" else None


def direct_connectivity_row(moments: Moments, estimator: str, lam: float, rule: str = "or", tau: float | str | None = "published") -> tuple:
    tau = edge_level(tau, estimator, moments.n, moments.d)
    on = pattern_of(estimate_all(moments, estimator, lam), rule, tau)
    return result_row(test=f"direct_{estimator}", property=Property.CONNECTED, decision=Decision.REJECT if is_connected(on) else Decision.ACCEPT, statistic=float(on.sum() // 2), threshold=tau, n=moments.n, d=moments.d, m=moments.d, witness=[], regressions=moments.d, vertices_visited=moments.d, pairs_tested=moments.d * (moments.d - 1) // 2, mode=rule)


def spanning_tree(weight: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a maximum spanning tree of a dense weight matrix."""
    d = len(weight)
    best, parent, inside = weight[0].copy(), np.zeros(d, int), np.zeros(d, bool)
    inside[0] = True
    out = []
    for _ in range(d - 1):
        v = int(np.where(inside, -np.inf, best).argmax())
        out.append((int(parent[v]), v))
        inside[v] = True
        closer = weight[v] > best
        best, parent = np.where(closer, weight[v], best), np.where(closer, v, parent)
    return out


def witness_verdict(tree: list[tuple[int, int]], clean: np.ndarray, c: float, n: int) -> tuple[Decision, float]:
    """Whether all edges of the tree exceed the quantile on the second half, and the least of them."""
    least = min((float(np.sqrt(n) * abs(clean[a, b])) for a, b in tree), default=np.inf)
    return (Decision.REJECT if least > c else Decision.ACCEPT), least


def strongest_tree(theta: np.ndarray, cov: np.ndarray) -> list[tuple[int, int]]:
    clean = np.abs(est.debiased_matrix(theta, cov))
    return sorted((min(e), max(e)) for e in spanning_tree(np.minimum(clean, clean.T))) if len(cov) > 1 else []


@lru_cache(maxsize=4)
def _multipliers(names: tuple[int, ...], seed: int, reps: int) -> np.ndarray:
    """The multipliers of all replicates (replicates x rows); trials of one size have them in common."""
    return np.stack([hash_normals(np.array(names, int), seed, b) for b in range(reps)])


def witness_row(first: np.ndarray, second: np.ndarray, alpha: float, lam: float | None = None, estimator: str = "clime", reps: int = 500, seed: int = 0, names: np.ndarray | None = None) -> tuple:
    """Connectivity by a witness: the strongest spanning tree on one half, all of whose edges the other half must certify.

    ``names`` are the row ids of the second half, for its multipliers.
    """
    d = first.shape[1]
    halves = []
    for x in (first, second):
        z = x - x.mean(axis=0)
        cov = z.T @ z / len(z)
        halves.append((z, cov, estimate_all(Moments(len(z), cov, np.zeros(d)), estimator, fm.lambda_rate(len(z), d) if lam is None else lam)))
    tree = strongest_tree(halves[0][2], halves[0][1])
    z, cov, theta = halves[1]
    rows, cols = np.array([e[0] for e in tree], int), np.array([e[1] for e in tree], int)
    w, middle = z @ theta, theta.T @ cov @ theta
    names = np.arange(len(z)) if names is None else names
    # the replicates of the tree's pairs only
    g = _multipliers(tuple(names.tolist()), seed, reps)
    sums = g @ (w[:, rows] * w[:, cols]) - g.sum(axis=1, keepdims=True) * middle[rows, cols]
    c = float(np.quantile(np.abs(sums).max(axis=1, initial=0.0) / np.sqrt(len(z)), 1 - alpha)) if tree else 0.0
    decision, least = witness_verdict(tree, est.debiased_matrix(theta, cov), c, len(z))
    return result_row(test="witness_connectivity", property=Property.CONNECTED, decision=decision, statistic=least, threshold=c, n=len(first) + len(second), d=d, m=d, alpha=alpha, witness=[], regressions=2 * d, vertices_visited=d, pairs_tested=len(tree), seed=seed, mode=estimator)


# ---- over sample matrices --------------------------------------------------


def direct_connectivity(x: SampleMatrix, estimator: str = "nodewise", lam: float | None = None, rule: str = "or", tau: float | str | None = "published", scale: bool = False, seed: int = 0) -> DataFrame:
    """The full estimate as Spark tasks, its edges (see :func:`edge_level`) as a table, and the components of that."""
    spark = x.spark
    grams = fold_grams(x, 10 if lam is None and estimator == "nodewise" else 1, seed)
    grams = standardized(grams) if scale else grams
    moments = combined(grams)
    tau = edge_level(tau, estimator, moments.n, moments.d)
    if lam is None:
        lam = choose_lambda(grams) if estimator == "nodewise" else fm.lambda_rate(moments.n, moments.d)
    columns = fit_columns(spark, moments, lam, None, estimator, **({"tol": 1e-6} if estimator == "nodewise" else {}))
    cells = columns.select("j", F.explode(F.arrays_zip("support", "coef")).alias("c")).select("j", F.col("c.support").alias("k"), F.col("c.coef").alias("x")).where("j <> k")
    if tau is not None:
        cells = cells.where(F.abs("x") >= tau)
    need = 2 if rule == "and" or estimator == "clime" else 1
    edges = cells.groupBy(F.least("j", "k").cast("long").alias("u"), F.greatest("j", "k").cast("long").alias("v")).agg(F.count("*").alias("sides")).where(F.col("sides") >= need).select("u", "v").persist()
    parts = components(edges, spark.range(moments.d).withColumnRenamed("id", "v")).select("component").distinct().count()
    row = result_row(test=f"direct_{estimator}", property=Property.CONNECTED, decision=Decision.REJECT if parts <= 1 else Decision.ACCEPT, statistic=float(edges.count()), threshold=tau, n=moments.n, d=moments.d, m=moments.d, witness=[], regressions=moments.d, vertices_visited=moments.d, pairs_tested=moments.d * (moments.d - 1) // 2, seed=seed, mode=rule)
    edges.unpersist()
    return result_frame(spark, row)


def _halves(x: SampleMatrix, estimator: str, lam: float | Callable[[int, int], float] | None, seed: int, const: float) -> list[tuple[Moments, DataFrame, np.ndarray]]:
    """Moments, fitted columns and dense estimate of both halves of the rows, dealt by hash; regressions are tasks."""
    out = []
    for g in fold_grams(x, 2, seed, "half"):
        m = combined([g])
        columns = fit_columns(x.spark, m, fm.lambda_rate(m.n, m.d, const) if lam is None else lam(m.n, m.d) if callable(lam) else lam, None, estimator)
        theta = dense_columns(columns, m.d)[1]
        out.append((m, columns, est.symmetrize_min(theta) if estimator == "clime" else theta))
    return out


def _certify(x: SampleMatrix, half: tuple[Moments, DataFrame, np.ndarray], pairs: list[tuple[int, int]], alpha: float, reps: int, seed: int) -> float:
    """Quantile over ``pairs`` from the samples of the second half; replicates are tasks."""
    m, columns, theta = half
    rows = SampleMatrix(x.rows().where(part_of(seed, "half", "row_id", 2) == 1), "rows")
    listed = x.spark.createDataFrame([(int(a), int(b)) for a, b in pairs], "j int, k int")
    return multiplier_quantile(rows, columns, m, listed, alpha, reps, seed, fitted=(np.arange(m.d), theta))


def witness_connectivity(x: SampleMatrix, alpha: float = 0.05, lam: float | Callable[[int, int], float] | None = None, estimator: str = "clime", split_seed: int = 0, reps: int = 500) -> DataFrame:
    """Connectivity by a witness, over a sample matrix: see :func:`witness_row`.

    The d-by-d estimates of both halves are on the driver (their size is
    checked); regressions and replicates are tasks, the samples stay in place.
    ``lam`` may be a function of a half's rows and variables.
    """
    first, second = _halves(x, estimator, lam, split_seed, 1.5)
    d = first[0].d
    tree = strongest_tree(first[2], first[0].cov)
    c = _certify(x, second, tree, alpha, reps, split_seed) if tree else 0.0
    decision, least = witness_verdict(tree, est.debiased_matrix(second[2], second[0].cov), c, second[0].n)
    row = result_row(test="witness_connectivity", property=Property.CONNECTED, decision=decision, statistic=least, threshold=c, n=first[0].n + second[0].n, d=d, m=d, alpha=alpha, witness=[], regressions=2 * d, vertices_visited=d, pairs_tested=len(tree), seed=split_seed, mode=estimator)
    return result_frame(x.spark, row)


def witness_max_degree(x: SampleMatrix, bound: int, alpha: float = 0.05, lam: float | None = None, estimator: str = "nodewise", split_seed: int = 0, reps: int = 500) -> DataFrame:
    """Whether some vertex has more than ``bound`` neighbours: the strongest star on one half, certified on the other."""
    first, second = _halves(x, estimator, lam, split_seed, 0.5)
    d = first[0].d
    if not 0 <= bound < d - 1:
        raise ValueError(f"a bound of {bound} leaves no star in {d} variables")
    strengths = np.abs(est.debiased_matrix(first[2], first[0].cov)) - np.diag(np.full(d, np.inf))
    hub = int(np.sort(strengths, axis=1)[:, ::-1][:, bound].argmax())
    spokes = np.argsort(-strengths[hub], kind="stable")[: bound + 1]
    pairs = [(hub, int(k)) for k in spokes]
    c = _certify(x, second, pairs, alpha, reps, split_seed)
    decision, least = witness_verdict(pairs, est.debiased_matrix(second[2], second[0].cov), c, second[0].n)
    row = result_row(test="witness_max_degree", property=None, decision=decision, statistic=least, threshold=c, n=first[0].n + second[0].n, d=d, s=bound, alpha=alpha, witness=[hub, *map(int, spokes)], regressions=2 * d, pairs_tested=bound + 1, seed=split_seed, mode=estimator)
    return result_frame(x.spark, row)


def direct_colorable(x: SampleMatrix, k: int = 2, alpha: float = 0.05, lam: float | None = None, reps: int = 500, seed: int = 0, method: str = "branch") -> DataFrame:
    """Colourability of the screened graph of all vertices."""
    found = screen(x, list(range(x.d)), fm.budget(alpha)[1], lam, reps=reps, seed=seed)
    return result_frame(x.spark, coloring_row(found, k, None, alpha, seed, "direct", "direct_coloring", method))


def direct_clique(x: SampleMatrix, rho: float | None, eps: float = 0.0, alpha: float = 0.05, lam: float | None = None, reps: int = 500, seed: int = 0, method: str = "bounds") -> DataFrame:
    """Largest clique of the screened graph of all vertices."""
    found = screen(x, list(range(x.d)), fm.budget(alpha)[1], lam, reps=reps, seed=seed)
    return result_frame(x.spark, clique_row(found, rho, eps, alpha, seed, "direct", "direct_clique", "density", method))


def direct_connectivity_graph(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Connectivity of a known graph, with its components counted."""
    parts = components(edges, vertices).select("component").distinct().count()
    d = vertices.count()
    return result_frame(edges.sparkSession, result_row(test="direct_graph", property=Property.CONNECTED, decision=Decision.REJECT if parts <= 1 else Decision.ACCEPT, statistic=float(parts), d=d, m=d, witness=[], regressions=0, vertices_visited=d, mode="graph"))


