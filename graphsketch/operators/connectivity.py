"""Sketch test of connectivity: grow neighbourhoods of sampled vertices, look for a small closed component."""

from __future__ import annotations

import warnings
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm
from graphsketch.functions.hashing import draw_values, unit
from graphsketch.operators.components import components
from graphsketch.operators.moments import Moments, combined, fold_grams
from graphsketch.operators.precision import choose_lambda, degree_of_column, dense_columns, fit_columns
from graphsketch.results import Decision, Property, result_frame, result_row
from graphsketch.sources.matrices import SampleMatrix

MODES = ("support", "full", "raw")
ENGINES = ("spark", "local")


@dataclass
class ColumnMemo:
    """Fits each column once; with a session, as Spark tasks, else in this process."""

    moments: Moments
    lam: float
    spark: SparkSession | None = None
    columns: dict[int, np.ndarray] = field(default_factory=dict)

    def fit(self, ids: set[int] | list[int]) -> None:
        new = sorted(set(map(int, ids)) - self.columns.keys())
        if not new:
            return
        if self.spark is None:
            theta = est.nodewise_precision(self.moments.cov, np.array(new), self.lam, tol=1e-6)[0]
            got = new
        else:
            got, theta = dense_columns(fit_columns(self.spark, self.moments, self.lam, new, tol=1e-6), self.moments.d)
        for c, j in enumerate(got):
            self.columns[int(j)] = theta[:, c]

    @property
    def regressions(self) -> int:
        return len(self.columns)


@dataclass
class Neighbourhoods:
    """Screened neighbours of vertices, each computed once.

    ``raw`` compares the estimated entries themselves, which comes nearest to
    the published error rates; ``support`` removes the bias of the entries in
    the regression's support; ``full`` of all entries, which takes every column
    and at this threshold leaves hardly any component closed.  With
    ``explored`` a vertex's own column decides; ``and`` also asks its
    neighbours'; ``or`` takes either, which needs all columns.
    """

    memo: ColumnMemo
    tau: float
    mode: str = "raw"
    symmetric: str = "explored"
    known: dict[int, frozenset[int]] = field(default_factory=dict)
    directed: dict[int, frozenset[int]] = field(default_factory=dict)
    pairs_tested: int = 0

    def __post_init__(self) -> None:
        if self.mode not in MODES or self.symmetric not in ("explored", "and", "or"):
            raise ValueError(f"mode {self.mode!r} or symmetric {self.symmetric!r} is unknown")

    def _screen(self, ids: list[int]) -> None:
        new = [j for j in dict.fromkeys(ids) if j not in self.directed]
        if not new:
            return
        d, cov = self.memo.moments.d, self.memo.moments.cov
        self.memo.fit(range(d) if self.mode == "full" else new)
        cols = self.memo.columns
        if self.mode == "raw":
            for j in new:
                self.directed[j] = frozenset(int(k) for k in np.flatnonzero(np.abs(cols[j]) >= self.tau) if k != j)
            self.pairs_tested += len(new) * (d - 1)
            return
        candidates = {j: [k for k in range(d) if k != j] if self.mode == "full" else [int(k) for k in np.flatnonzero(cols[j]) if k != j] for j in new}
        self.memo.fit({k for ks in candidates.values() for k in ks})
        for j, ks in candidates.items():
            if ks:
                k = np.array(ks)
                values = est.debiased(np.repeat(cols[j][:, None], len(ks), axis=1), np.stack([cols[i] for i in ks], axis=1), cov, np.full(len(ks), j), k)
                self.directed[j] = frozenset(int(i) for i in k[np.abs(values) >= self.tau])
            else:
                self.directed[j] = frozenset()
            self.pairs_tested += len(ks)

    def of(self, ids: list[int]) -> dict[int, frozenset[int]]:
        new = [j for j in ids if j not in self.known]
        if self.symmetric == "or":
            self._screen(list(range(self.memo.moments.d)))
            back: dict[int, set[int]] = {}
            for j, ks in self.directed.items():
                for k in ks:
                    back.setdefault(k, set()).add(j)
            for j in new:
                self.known[j] = self.directed[j] | back.get(j, set())
        else:
            self._screen(new)
            if self.symmetric == "and":
                self._screen(sorted({k for j in new for k in self.directed[j]}))
            for j in new:
                self.known[j] = frozenset(k for k in self.directed[j] if self.symmetric != "and" or j in self.directed[k])
        return {j: self.known[j] for j in ids}


def small_component(walks: list[int], around: Neighbourhoods, cap: int, d: int, growth: str) -> tuple[int | None, list[int], int]:
    """Walks of several seeds side by side: (first seed with a small closed component, its vertices, visits)."""
    limit = d if growth == "eager" else cap
    reach = {s: {s} for s in walks}
    front = {s: [s] for s in walks}
    while front:
        around.of(sorted({v for f in front.values() for v in f}))
        nxt = {}
        for s, f in front.items():
            grown = []
            for v in f:
                for w in sorted(around.known[v]):
                    if w not in reach[s] and len(reach[s]) < limit:
                        reach[s].add(w)
                        grown.append(w)
            if grown and len(reach[s]) < limit:
                nxt[s] = grown
        front = nxt
    visits = sum(min(len(r), cap) for r in reach.values())
    for s in walks:
        if len(reach[s]) < min(cap, d):
            return s, sorted(reach[s]), visits
    return None, [], visits


def run_sketch(around: Neighbourhoods, d: int, s: int, eps: float, seed: int = 0, growth: str = "lazy", log_base: str | float = fm.E, together: int = 1) -> dict[str, object]:
    """The level loop: stops at the first level in which some walk closes below its length.

    Seeds of a level are walked in growing groups, from ``together`` on, so that
    columns are fitted many at a time without giving up the early stop.
    """
    if growth not in ("lazy", "eager"):
        raise ValueError(f"growth must be lazy or eager, not {growth!r}")
    if d == 1:
        return {"decision": Decision.REJECT, "levels": 0, "level_hit": None, "witness": [], "visited": 1}
    if fm.misses_halves(eps, s, d, log_base):
        warnings.warn("the longest walk is shorter than half of the variables: a split into two halves is not seen", stacklevel=2)
    plan, visited = fm.level_plan(eps, s, d, log_base), 0
    for level, m, cap in plan:
        seeds = draw_values(list(range(d)), m, seed, f"level{level}")
        at, step = 0, together
        while at < len(seeds):
            hit, component, seen = small_component(seeds[at : at + step], around, cap, d, growth)
            visited += seen
            if hit is not None:
                return {"decision": Decision.ACCEPT, "levels": len(plan), "level_hit": level, "witness": component, "visited": visited}
            at, step = at + step, min(step * 2, max(256, together))
    return {"decision": Decision.REJECT, "levels": len(plan), "level_hit": None, "witness": [], "visited": visited}


def sketch_test(x: SampleMatrix, s: int | None = None, eps: float | None = None, tau: float | None = None, lam: float | None = None, mode: str = "raw", growth: str = "lazy", symmetric: str = "explored", log_base: str | float = fm.E, seed: int = 0, engine: str = "spark", scale: bool = False, folds: int = 10, grid: int = 50, patience: int | None = None) -> DataFrame:
    """One-row result of the sketch connectivity test.

    What is not given is estimated: the penalty by cross-validation of the first
    variable, the degree from its column, the distance and the truncation from
    their rates.  ``engine`` says where regressions run: as ``spark`` tasks, or
    ``local`` on the driver.  The rates suppose variables of about unit variance;
    ``scale`` divides each by its standard deviation first.
    """
    if engine not in ENGINES:
        raise ValueError(f"engine must be one of {ENGINES}, not {engine!r}")
    grams = fold_grams(x, folds if lam is None else 1, seed)
    if scale:
        grams = standardized(grams)
    return sketch_test_moments(x.spark, grams, s, eps, tau, lam, mode, growth, symmetric, log_base, seed, engine, grid, patience)


def standardized(grams: list[Moments]) -> list[Moments]:
    """Fold moments in units of each variable's overall standard deviation."""
    sd = np.sqrt(np.diag(combined(grams).cov))
    if (sd <= 0).any():
        raise ValueError(f"variables {np.flatnonzero(sd <= 0)[:5].tolist()} are constant")
    return [Moments(g.n, g.cov / np.outer(sd, sd), g.mean / sd) for g in grams]


def sketch_test_moments(spark: SparkSession, grams: list[Moments], s: int | None, eps: float | None, tau: float | None, lam: float | None, mode: str, growth: str, symmetric: str, log_base: str | float, seed: int, engine: str, grid: int, patience: int | None = None) -> DataFrame:
    row, _ = connectivity_row(grams, s, eps, tau, lam, mode, growth, symmetric, log_base, seed, spark if engine == "spark" else None, grid, patience)
    return result_frame(spark, row)


def connectivity_row(grams: list[Moments], s: int | None = None, eps: float | None = None, tau: float | None = None, lam: float | None = None, mode: str = "raw", growth: str = "lazy", symmetric: str = "explored", log_base: str | float = fm.E, seed: int = 0, spark: SparkSession | None = None, grid: int = 50, patience: int | None = None) -> tuple[tuple, Neighbourhoods]:
    whole = combined(grams)
    lam = choose_lambda(grams, grid=grid, patience=patience) if lam is None else lam
    memo = ColumnMemo(whole, lam, spark)
    if s is None:
        memo.fit([0])
        s = degree_of_column(memo.columns[0])
    eps = fm.epsilon_default(s, whole.d) if eps is None else eps
    tau = fm.tau_rate(whole.n, whole.d) if tau is None else tau
    around = Neighbourhoods(memo, tau, mode, symmetric)
    got = run_sketch(around, whole.d, s, eps, seed, growth, log_base, 1 if spark is None else 4 * spark.sparkContext.defaultParallelism)
    row = result_row(
        test="sketch_connectivity", property=Property.CONNECTED, decision=got["decision"], statistic=float(len(got["witness"])), threshold=tau, n=whole.n, d=whole.d,
        m=fm.seeds_at(1, eps, s, whole.d, log_base) if whole.d > 1 else 1, s=s, epsilon=eps, levels=got["levels"], level_hit=got["level_hit"], witness=got["witness"],
        regressions=memo.regressions, vertices_visited=got["visited"], pairs_tested=around.pairs_tested, seed=seed, mode=f"{mode},{growth},{symmetric}",
    )
    return row, around


def sketch_test_graph(edges: DataFrame, vertices: DataFrame, s: int, eps: float, seed: int = 0, log_base: str | float = fm.E) -> DataFrame:
    """The same test on a known graph, in closed form.

    With a known symmetric adjacency a walk closes below its length iff its
    seed's component is smaller than the walk and than the graph; so component
    sizes joined with the seeds of each level give the verdict, without walks.
    """
    spark = edges.sparkSession
    d = vertices.count()
    plan = fm.level_plan(eps, s, d, log_base)
    home = components(edges, vertices)
    sizes = home.join(home.groupBy("component").agg(F.count("*").alias("size")), "component").select("v", "component", "size")
    hits = None
    for level, m, cap in plan:
        seeds = vertices.select("v").withColumn("u", unit(seed, f"level{level}", "v")).orderBy("u", "v").limit(m)
        hit = seeds.join(sizes, "v").where(F.col("size") < min(cap, d)).agg(F.count("*").alias("hits"), F.min("size").alias("size")).select(F.lit(level).alias("level"), "hits", "size")
        hits = hit if hits is None else hits.unionAll(hit)
    first = hits.where("hits > 0").orderBy("level").first()
    row = result_row(
        test="sketch_connectivity_graph", property=Property.CONNECTED, decision=Decision.ACCEPT if first else Decision.REJECT, statistic=float(first["size"]) if first else 0.0,
        d=d, m=plan[0][1], s=s, epsilon=eps, levels=len(plan), level_hit=first["level"] if first else None, witness=[], regressions=0, seed=seed, mode="graph",
    )
    return result_frame(spark, row)
