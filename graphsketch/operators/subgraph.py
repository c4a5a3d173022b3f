"""Sketch tests on the subgraph of sampled vertices: colourings and cliques."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.functions import formulas as fm
from graphsketch.functions import search
from graphsketch.functions.hashing import draw, draw_values
from graphsketch.operators.graph import components, induced, is_bipartite, k_core
from graphsketch.operators.moments import Moments, covariance
from graphsketch.plans.durable import materialize
from graphsketch.operators.precision import debiased_entries, dense_columns, fit_columns, lambda_by_cv, multiplier_quantile
from graphsketch.results import Decision, Property, result_frame, result_row
from graphsketch.sources.matrices import SampleMatrix

#: Sampled vertices whose screened graph one task searches.
TASK_VERTICES = 20_000


@dataclass
class Screened:
    """The screened subgraph of a vertex sample, with the work that it took."""

    vertices: list[int]
    edges: list[tuple[int, int]]
    quantile: float
    regressions: int
    pairs: int
    n: int
    d: int


def screen(x: SampleMatrix, sample: list[int], alpha1: float, lam: float | None = None, estimator: str = "nodewise", estimate: str = "sample", reps: int = 500, seed: int = 0, engine: str = "auto", moments: Moments | None = None) -> Screened:
    """Pairs of the sample whose bias-removed entries exceed their simultaneous quantile.

    An entry takes the columns of its two ends only, so ``estimate='sample'``
    fits the sampled columns and gives the result of ``'all'``.
    """
    spark = x.spark
    moments = covariance(x, scale=False) if moments is None else moments
    lam = lambda_by_cv(x, seed=seed) if lam is None else lam
    ids = None if estimate == "all" or estimator == "glasso" else sample
    columns = fit_columns(spark, moments, lam, ids, estimator)
    found = dense_columns(columns if ids is not None else columns.where(F.col("j").isin(*sample)), moments.d)
    c = multiplier_quantile(x, columns, moments, None, alpha1, reps, seed, engine=engine, fitted=found)
    kept = debiased_entries(columns, moments, beyond=c / math.sqrt(moments.n), fitted=found).select("j", "k").toPandas()
    fitted = moments.d if ids is None else len(sample)
    return Screened(sorted(sample), [(int(a), int(b)) for a, b in zip(kept["j"], kept["k"], strict=True)], c, fitted, len(sample) * (len(sample) - 1) // 2, moments.n, moments.d)


# ---- colouring -----------------------------------------------------------


def coloring_sample_size(k: int, eps: float, alpha: float, d: int, ceil: str = "inner", log_base: str | float = fm.E) -> int:
    delta, _ = fm.budget(alpha)
    return fm.sample_size_bipartite(eps, delta, d, ceil, log_base) if k == 2 else fm.sample_size_kcolor(k, eps, delta, d, log_base)


def coloring_row(found: Screened, k: int, eps: float | None, alpha: float, seed: int, mode: str, test: str = "sketch_coloring", method: str = "branch") -> tuple:
    """``method``: ``branch`` searches in the order of saturation, ``subsets`` by dynamic programming over vertex subsets."""
    names, adj = search.adjacency(found.vertices, found.edges)
    if method == "subsets":
        colours, witness = ([] if search.colorable_by_subsets(adj, k) else None), []
    elif k == 2:
        colours, clash = search.two_coloring(adj)
        witness = colours if colours is not None else [names[v] for v in clash]
    else:
        colours = search.k_coloring(adj, k)
        witness = colours if colours is not None else []
    return result_row(
        test=test, property=Property.COLORABLE, decision=Decision.ACCEPT if colours is not None else Decision.REJECT, statistic=float(len(found.edges)), threshold=found.quantile, n=found.n, d=found.d,
        m=len(found.vertices), epsilon=eps, alpha=alpha, k=k, witness=[int(v) for v in witness], regressions=found.regressions, pairs_tested=found.pairs, seed=seed, mode=mode,
    )


def sketch_coloring(x: SampleMatrix, k: int = 2, eps: float = 0.5, alpha: float = 0.05, lam: float | None = None, m: int | None = None, reps: int = 500, estimator: str = "nodewise", estimate: str = "sample", seed: int = 0, engine: str = "auto", ceil: str = "inner", log_base: str | float = fm.E, method: str = "branch") -> DataFrame:
    """One-row result of the sketch test of K-colourability (K = 2: bipartite)."""
    if k < 1:
        raise ValueError("K must be at least 1")
    fm.check_unit("epsilon", eps, closed=True)
    _, alpha1 = fm.budget(alpha)
    d = x.d
    m = coloring_sample_size(k, eps, alpha, d, ceil, log_base) if m is None else min(m, d)
    sample = draw_values(list(range(d)), m, seed, "coloring")
    if k >= m:  # every vertex gets a colour of its own: nothing to fit
        found = Screened(sorted(sample), [], 0.0, 0, 0, x.n, d)
    else:
        found = screen(x, sample, alpha1, lam, estimator, estimate, reps, seed, engine)
    return result_frame(x.spark, coloring_row(found, k, eps, alpha, seed, f"{estimator},{estimate}", method=method))


def sketch_coloring_given(spark: SparkSession, entries: DataFrame, c: float, n: int, d: int, k: int = 2, eps: float = 0.5, alpha: float = 0.05, m: int | None = None, seed: int = 0) -> DataFrame:
    """The same from given bias-removed entries and a given quantile: only sampled pairs are looked at."""
    m = coloring_sample_size(k, eps, alpha, d) if m is None else min(m, d)
    sample = draw_values(list(range(d)), m, seed, "coloring")
    found = Screened(sorted(sample), _given_edges(spark, entries, c, n, sample), c, 0, m * (m - 1) // 2, n, d)
    return result_frame(spark, coloring_row(found, k, eps, alpha, seed, "given"))


def _given_edges(spark: SparkSession, entries: DataFrame, c: float, n: int, sample: list[int]) -> list[tuple[int, int]]:
    strong = entries.where(F.sqrt(F.lit(float(n))) * F.abs("theta_debiased") > c).select(F.col("j").cast("long").alias("u"), F.col("k").cast("long").alias("v"))
    kept = induced(strong, spark.createDataFrame([(int(v),) for v in sample], "v long")).toPandas()
    return [(int(a), int(b)) for a, b in zip(kept["u"], kept["v"], strict=True)]


def sampled_graph(edges: DataFrame, vertices: DataFrame, m: int, seed: int, tag: str) -> tuple[DataFrame, DataFrame]:
    """(induced edges, sample) of a known graph; the sample is of fixed size."""
    sample = draw(vertices.select("v"), m, seed, tag).select("v")
    return induced(edges, sample), sample


def colorable(edges: DataFrame, k: int, node_limit: int = search.NODE_LIMIT) -> bool:
    """Whether a known graph is K-colourable.

    Two colours are decided by components at any size.  For more, vertices of
    low degree are peeled, and each remaining component is searched in a task of
    its own; the search's cost, not Spark, bounds the size of a component.
    """
    if k == 1:
        return edges.isEmpty()
    if k == 2:
        return is_bipartite(edges)
    core = k_core(edges, k)
    home = components(core)

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        _, adj = search.adjacency([], zip(rows["u"].tolist(), rows["v"].tolist(), strict=True))
        return pd.DataFrame({"ok": [search.k_coloring(adj, k, node_limit) is not None]})

    parts = core.join(home.select(F.col("v").alias("u"), "component"), "u")
    return parts.groupBy("component").applyInPandas(solve, "ok boolean").where("NOT ok").isEmpty()


def sketch_coloring_graph(edges: DataFrame, vertices: DataFrame, k: int = 2, eps: float = 0.5, alpha: float = 0.05, m: int | None = None, seed: int = 0) -> DataFrame:
    """The same test on a known graph; it never rejects a colourable one."""
    d = vertices.count()
    m = coloring_sample_size(k, eps, alpha, d) if m is None else min(m, d)
    sub, _ = sampled_graph(edges, vertices, m, seed, "coloring")
    row = result_row(test="sketch_coloring_graph", property=Property.COLORABLE, decision=Decision.ACCEPT if colorable(sub, k) else Decision.REJECT, d=d, m=m, epsilon=eps, alpha=alpha, k=k, witness=[], regressions=0, seed=seed, mode="graph")
    return result_frame(edges.sparkSession, row)


def chromatic_number(edges: DataFrame, vertices: DataFrame) -> int:
    """Least K that is enough for a known graph."""
    if vertices.isEmpty():
        return 0
    k = 1
    while not colorable(edges, k):
        k += 1
    return k


# ---- cliques -------------------------------------------------------------


def max_clique(edges: DataFrame, target: int | None = None, node_limit: int = search.NODE_LIMIT) -> list[int]:
    """A largest clique of a known graph, distributed over vertices.

    Each vertex with its later neighbours, in an order by degree, is an
    independent task; the order keeps those neighbourhoods small.
    """
    from graphsketch.operators.graph import degrees
    from graphsketch.plans.durable import materialize

    deg = degrees(edges)
    ranked = edges.join(deg.select(F.col("v").alias("u"), F.col("degree").alias("du")), "u").join(deg.select("v", F.col("degree").alias("dv")), "v")
    up = F.struct("du", "u") < F.struct("dv", "v")
    out = materialize(ranked.select(F.when(up, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(up, F.col("v")).otherwise(F.col("u")).alias("b")), "clique-edges")
    wedge = out.join(out.select("a", F.col("b").alias("c")), "a").where("b <> c").select("a", "b", "c")
    inner = wedge.join(out.select(F.col("a").alias("b"), F.col("b").alias("c")), ["b", "c"]).select("a", "b", "c")
    tasks = inner.unionAll(out.select("a", "b", F.lit(None).cast("long").alias("c")))

    def solve(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        both = rows.dropna(subset=["c"])
        names, adj = search.adjacency(rows["b"].tolist(), zip(both["b"].astype("int64").tolist(), both["c"].astype("int64").tolist(), strict=True))
        best = search.max_clique(adj, target=None if target is None else target - 1, node_limit=node_limit)
        return pd.DataFrame({"size": [len(best) + 1], "clique": [sorted([int(key[0]), *(int(names[v]) for v in best)])]})

    best = tasks.groupBy("a").applyInPandas(solve, "size int, clique array<long>").agg(F.max(F.struct("size", "clique")).alias("best")).first()["best"]
    return list(best["clique"]) if best else []


def maximal_cliques(edges: DataFrame, variant: str = "pivot") -> DataFrame:
    """``(clique ARRAY<BIGINT>)``: all maximal cliques, each listed by the first of its vertices in the order of degree.

    A task holds one vertex and the edges among its neighbours; candidates are
    the later neighbours, the earlier ones exclude what is not maximal.
    """
    from graphsketch.operators.graph import canonical, degrees

    plain = canonical(edges)
    deg = degrees(plain)
    ranked = plain.join(deg.select(F.col("v").alias("u"), F.col("degree").alias("du")), "u").join(deg.select("v", F.col("degree").alias("dv")), "v")
    up = F.struct("du", "u") < F.struct("dv", "v")
    out = materialize(ranked.select(F.when(up, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(up, F.col("v")).otherwise(F.col("u")).alias("b")), "clique-edges")
    wedge = out.join(out.select("a", F.col("b").alias("c")), "a").where("b <> c").select("a", "b", "c")
    ring = wedge.join(out.select(F.col("a").alias("b"), F.col("b").alias("c")), ["b", "c"])
    none = F.lit(None).cast("long")
    inner = ring.select(F.inline(F.array(*[F.struct(F.col(x).alias("v"), F.col(y).alias("p"), F.col(z).alias("q"), F.lit(False).alias("later")) for x, y, z in (("a", "b", "c"), ("b", "a", "c"), ("c", "a", "b"))])))
    tasks = inner.unionAll(out.select(F.col("a").alias("v"), F.col("b").alias("p"), none.alias("q"), F.lit(True).alias("later"))).unionAll(out.select(F.col("b").alias("v"), F.col("a").alias("p"), none.alias("q"), F.lit(False).alias("later")))

    def listed(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        own, both = rows[rows["q"].isna()], rows.dropna(subset=["q"])
        names, adj = search.adjacency(own["p"].tolist(), zip(both["p"].tolist(), both["q"].astype("int64").tolist(), strict=True))
        after = set(own.loc[own["later"], "p"])
        later = sum(1 << i for i, v in enumerate(names) if v in after)
        found = search.maximal_clique_masks(adj, later, variant, ((1 << len(names)) - 1) & ~later)
        return pd.DataFrame({"clique": pd.Series([sorted([int(key[0]), *(int(names[v]) for v in search.bits(m))]) for m in found], dtype=object)})

    return tasks.groupBy("v").applyInPandas(listed, "clique array<long>").where(F.size("clique") > 1)


def clique_membership(edges: DataFrame) -> DataFrame:
    """``(v, n_max_cliques, share)``: in how many of the largest cliques each vertex takes part."""
    cliques = maximal_cliques(edges).withColumn("size", F.size("clique"))
    top = cliques.join(F.broadcast(cliques.agg(F.max("size").alias("size"))), "size")
    counted = top.withColumn("total", F.lit(1))
    total = top.count()
    return counted.select(F.explode("clique").alias("v")).groupBy("v").agg(F.count("*").alias("n_max_cliques")).withColumn("share", F.col("n_max_cliques") / F.lit(max(total, 1)))


def clique_row(found: Screened, rho: float | None, eps: float, alpha: float, seed: int, mode: str, test: str = "sketch_clique", report: str = "decision", method: str = "bounds") -> tuple:
    """``method``: ``bounds`` for branch and bound, or a listing of all maximal cliques by ``plain``, ``pivot`` or ``degeneracy`` order."""
    m = len(found.vertices)
    threshold = None if rho is None else rho - eps / 2
    target = math.ceil(threshold * m - 1e-12) if threshold is not None and report == "decision" else None
    names, adj = search.adjacency(found.vertices, found.edges)
    if method == "bounds":
        best = [names[v] for v in search.max_clique(adj, target=target)] if m else []
    else:
        best = [names[v] for v in search.bits(max(search.maximal_clique_masks(adj, variant=method), key=lambda c: (c.bit_count(), -c), default=0))]
    density = len(best) / m if m else 0.0
    decision = None if threshold is None else Decision.REJECT if density >= threshold else Decision.ACCEPT
    return result_row(
        test=test, property=Property.CLIQUE, decision=decision, statistic=density, threshold=threshold, n=found.n, d=found.d, m=m, epsilon=eps, alpha=alpha, rho=rho,
        witness=[int(v) for v in best], regressions=found.regressions, pairs_tested=found.pairs, seed=seed, mode=f"{mode},{report}",
    )


def check_density(rho: float | None, eps: float) -> None:
    fm.check_unit("epsilon", eps, closed=True)
    if rho is not None and rho <= eps / 2:
        raise ValueError(f"rho = {rho} is not above epsilon / 2 = {eps / 2}: every graph would be rejected")


def sketch_clique(x: SampleMatrix, rho: float | None, eps: float, alpha: float = 0.05, lam: float | None = None, m: int | None = None, rule: str = "printed", reps: int = 500, estimator: str = "nodewise", estimate: str = "sample", report: str = "decision", seed: int = 0, engine: str = "auto", log_base: str | float = fm.E, method: str = "bounds") -> DataFrame:
    """One-row result of the sketch test of clique density; ``rho`` may be None to report the density alone."""
    check_density(rho, eps)
    _, alpha1 = fm.budget(alpha)
    d = x.d
    m = fm.sample_size_clique(eps, alpha, d, rule, log_base) if m is None else min(m, d)
    sample = draw_values(list(range(d)), m, seed, "clique")
    found = screen(x, sample, alpha1, lam, estimator, estimate, reps, seed, engine)
    return result_frame(x.spark, clique_row(found, rho, eps, alpha, seed, f"{estimator},{estimate},{rule}", report=report if rho is not None else "density", method=method))


def sketch_clique_given(spark: SparkSession, entries: DataFrame, c: float, n: int, d: int, rho: float | None, eps: float, alpha: float = 0.05, m: int | None = None, rule: str = "printed", seed: int = 0) -> DataFrame:
    check_density(rho, eps)
    m = fm.sample_size_clique(eps, alpha, d, rule) if m is None else min(m, d)
    sample = draw_values(list(range(d)), m, seed, "clique")
    found = Screened(sorted(sample), _given_edges(spark, entries, c, n, sample), c, 0, m * (m - 1) // 2, n, d)
    return result_frame(spark, clique_row(found, rho, eps, alpha, seed, "given"))


def sketch_clique_graph(edges: DataFrame, vertices: DataFrame, rho: float, eps: float, alpha: float = 0.05, m: int | None = None, rule: str = "printed", seed: int = 0) -> DataFrame:
    """The same test on a known graph."""
    check_density(rho, eps)
    d = vertices.count()
    m = fm.sample_size_clique(eps, alpha, d, rule) if m is None else min(m, d)
    sub, _ = sampled_graph(edges, vertices, m, seed, "clique")
    best = max_clique(sub) or [0]
    density = len(best) / m
    row = result_row(test="sketch_clique_graph", property=Property.CLIQUE, decision=Decision.REJECT if density >= rho - eps / 2 else Decision.ACCEPT, statistic=density, threshold=rho - eps / 2, d=d, m=m, epsilon=eps, alpha=alpha, rho=rho, witness=[int(v) for v in best] if len(best) > 1 else [], regressions=0, seed=seed, mode=f"graph,{rule}")
    return result_frame(edges.sparkSession, row)


def compare_groups(groups: dict[str, SampleMatrix], eps: float = 0.24, alpha: float = 0.05, **kw: object) -> DataFrame:
    """Clique density per group, largest first: ``(group, m, omega, density, edges, clique)``."""
    out = None
    for name, x in groups.items():
        got = sketch_clique(x, None, eps, alpha, **kw).select(F.lit(name).alias("group"), "m", F.size("witness").alias("omega"), F.col("statistic").alias("density"), F.col("witness").alias("clique"))
        out = got if out is None else out.unionAll(got)
    return out.orderBy(F.desc("density"), "group")


def recovery(found: np.ndarray, truth: np.ndarray, sample: np.ndarray) -> dict[str, float]:
    """Overlap of a sketch clique with a direct one: of the sampled part, of all of it, and relative to the union."""
    a, b, s = set(map(int, found)), set(map(int, truth)), set(map(int, sample))
    return {"of_sampled": len(a & b) / max(len(b & s), 1), "of_all": len(a & b) / max(len(b), 1), "jaccard": len(a & b) / max(len(a | b), 1)}
