"""Graph operators on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsketch.operators.components import components
from graphsketch.plans.durable import materialize, release, stored

__all__ = [
    "adjacency", "bounded_bfs", "canonical", "components", "degrees", "degree_histogram", "induced", "is_bipartite",
    "k_core", "max_spanning_tree", "slots", "symmetrize", "triangles", "two_coloring",
]


def canonical(edges: DataFrame) -> DataFrame:
    """Edges once, with u < v; loops and null ends are dropped."""
    u, v = F.col("u").cast("long"), F.col("v").cast("long")
    return edges.where("u IS NOT NULL AND v IS NOT NULL AND u <> v").select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).distinct()


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("u", "v").unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))


def adjacency(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """``(v, nbrs ARRAY<BIGINT>)``; the degree bound of the model keeps the arrays short."""
    adj = both_ways(edges).groupBy(F.col("u").alias("v")).agg(F.sort_array(F.collect_set("v")).alias("nbrs"))
    if vertices is None:
        return adj
    return vertices.select("v").distinct().join(adj, "v", "left").select("v", F.coalesce("nbrs", F.array().cast("array<long>")).alias("nbrs"))


def slots(edges: DataFrame) -> DataFrame:
    """``(v, slot, nbr)``: the i-th edge of each vertex, neighbours ascending."""
    w = Window.partitionBy("u").orderBy("v")
    return both_ways(edges).select(F.col("u").alias("v"), F.row_number().over(w).alias("slot"), F.col("v").alias("nbr"))


def degrees(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    found = both_ways(edges).groupBy(F.col("u").alias("v")).agg(F.count("*").alias("degree"))
    if vertices is None:
        return found
    return vertices.select("v").distinct().join(found, "v", "left").select("v", F.coalesce("degree", F.lit(0)).alias("degree"))


def degree_histogram(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    return degrees(edges, vertices).groupBy("degree").agg(F.count("*").alias("vertices"))


def induced(edges: DataFrame, sample: DataFrame) -> DataFrame:
    """Edges with both ends in ``sample (v)``; the sample is of a fixed size, so Spark may broadcast it."""
    s = sample.select("v")
    return edges.join(s.withColumnRenamed("v", "u"), "u", "left_semi").join(s, "v", "left_semi").select("u", "v")


def symmetrize(cells: DataFrame, rule: str, value: str = "value") -> DataFrame:
    """One row per unordered pair from directed ``(j, k, value)``.

    ``or`` keeps the larger magnitude of either direction, ``and`` and ``min``
    the smaller one (0 if a direction is missing), ``mean`` the mean of both.
    """
    pairs = cells.where("j <> k").select(F.least("j", "k").alias("j"), F.greatest("j", "k").alias("k"), F.col(value).alias("x"))
    both = pairs.groupBy("j", "k").agg(F.count("*").alias("n"), F.max_by("x", F.abs("x")).alias("big"), F.min_by("x", F.abs("x")).alias("small"), F.sum("x").alias("total"))
    value_of = {"or": F.col("big"), "and": F.when(F.col("n") > 1, F.col("small")).otherwise(0.0), "min": F.when(F.col("n") > 1, F.col("small")).otherwise(0.0), "mean": F.col("total") / 2}
    return both.select("j", "k", value_of[rule].alias(value))


def bounded_bfs(edges: DataFrame, seeds: DataFrame, cap: int | None = None, max_depth: int | None = None) -> DataFrame:
    """``(seed, v, depth)``: vertices that walks from ``seeds (v)`` reach.

    A walk goes on while it has found fewer than ``cap`` vertices; the wave in
    which it passes the cap is kept whole, so the result does not depend on the
    order inside a wave.
    """
    both = materialize(both_ways(edges), "walk-edges")
    reach = materialize(seeds.select(F.col("v").alias("seed"), "v", F.lit(0).alias("depth")).distinct(), "walk")
    depth = 0
    while max_depth is None or depth < max_depth:
        open_ = reach.groupBy("seed").agg(F.count("*").alias("n"), F.max("depth").alias("last")).where(F.col("last") == depth)
        if cap is not None:
            open_ = open_.where(F.col("n") < cap)
        frontier = reach.where(F.col("depth") == depth).join(open_.select("seed"), "seed", "left_semi")
        nxt = frontier.select("seed", F.col("v").alias("u")).join(both, "u").select("seed", "v").distinct().join(reach.select("seed", "v"), ["seed", "v"], "left_anti")
        depth += 1
        new = materialize(nxt.withColumn("depth", F.lit(depth)), "walk-wave")
        if new.isEmpty():
            break
        reach = reach.unionAll(new) if depth % 4 else materialize(reach.unionAll(new), "walk")
    return reach


def double_cover(edges: DataFrame) -> DataFrame:
    """Each vertex twice, (v, 0) as 2v and (v, 1) as 2v + 1; each edge joins opposite copies."""
    return edges.select((F.col("u") * 2).alias("u"), (F.col("v") * 2 + 1).alias("v")).unionAll(edges.select((F.col("u") * 2 + 1).alias("u"), (F.col("v") * 2).alias("v")))


def parity(edges: DataFrame) -> DataFrame:
    """``(v, even, odd)``: components of both copies of each vertex in the double cover."""
    home = components(double_cover(edges))
    v, side = F.floor(F.col("v") / 2).cast("long"), F.col("v") % 2
    return home.groupBy(v.alias("v")).agg(F.max(F.when(side == 0, F.col("component"))).alias("even"), F.max(F.when(side == 1, F.col("component"))).alias("odd"))


def is_bipartite(edges: DataFrame) -> bool:
    """No vertex meets its own other copy: there is no odd closed walk."""
    return parity(edges).where("even = odd").isEmpty()


def two_coloring(edges: DataFrame) -> DataFrame:
    """``(v, color)`` with color 0 for the least vertex of each component; no row for components with an odd ring."""
    return parity(edges).where("even <> odd").select("v", F.when(F.col("even") < F.col("odd"), 0).otherwise(1).alias("color"))


def k_core(edges: DataFrame, k: int) -> DataFrame:
    """Edges left after vertices of degree below ``k`` are removed again and again."""
    live, path = stored(edges.select("u", "v"), "core")
    n = live.count()
    while n:
        keep = degrees(live).where(F.col("degree") >= k).select("v")
        new, new_path = stored(induced(live, keep), "core")
        release(edges.sparkSession, path)
        m = new.count()
        if m == n:
            return new
        live, path, n = new, new_path, m
    return live


def triangles(edges: DataFrame) -> DataFrame:
    """``(v, triangles)`` for vertices in at least one; edges point from lower to higher degree, so hubs fan out little."""
    deg = degrees(edges)
    du, dv = deg.select(F.col("v").alias("u"), F.col("degree").alias("du")), deg.select("v", F.col("degree").alias("dv"))
    ranked = edges.join(du, "u").join(dv, "v")
    up = (F.col("du") < F.col("dv")) | ((F.col("du") == F.col("dv")) & (F.col("u") < F.col("v")))
    out = materialize(ranked.select(F.when(up, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(up, F.col("v")).otherwise(F.col("u")).alias("b"), F.when(up, F.col("dv")).otherwise(F.col("du")).alias("d")), "triangle-edges")
    second = out.select("a", F.col("b").alias("c"), F.col("d").alias("dc"))
    wedge = out.join(second, "a").where("d < dc OR (d = dc AND b < c)").select("a", "b", "c")
    closed = wedge.join(out.select(F.col("a").alias("b"), F.col("b").alias("c")), ["b", "c"])
    return closed.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("triangles"))


def max_spanning_tree(weighted: DataFrame) -> DataFrame:
    """Edges ``(u, v, w)`` of a maximum spanning forest; ties go to the lesser (u, v).

    Each round every component takes its best outgoing edge; all of them belong
    to the forest because the order of edges is strict.
    """
    spark = weighted.sparkSession
    left = materialize(weighted.select("u", "v", "w", F.col("u").alias("cu"), F.col("v").alias("cv")), "tree-edges")
    chosen: DataFrame | None = None
    while not left.isEmpty():
        best = F.struct(F.col("w"), (-F.col("u")).alias("a"), (-F.col("v")).alias("b"))
        ends = left.select(F.col("cu").alias("c"), best.alias("best"), "cu", "cv").unionAll(left.select(F.col("cv").alias("c"), best.alias("best"), "cu", "cv"))
        picks = ends.groupBy("c").agg(F.max(F.struct("best", "cu", "cv")).alias("p")).select((-F.col("p.best.a")).alias("u"), (-F.col("p.best.b")).alias("v"), F.col("p.best.w").alias("w"), F.col("p.cu").alias("cu"), F.col("p.cv").alias("cv")).distinct()
        picks = materialize(picks, "tree-picks")
        chosen = picks.select("u", "v", "w") if chosen is None else materialize(chosen.unionAll(picks.select("u", "v", "w")), "tree")
        home = materialize(components(picks.select(F.col("cu").alias("u"), F.col("cv").alias("v"))), "tree-home")
        a, b = home.select(F.col("v").alias("cu"), F.col("component").alias("nu")), home.select(F.col("v").alias("cv"), F.col("component").alias("nv"))
        moved = left.join(a, "cu", "left").join(b, "cv", "left")
        left = materialize(moved.select("u", "v", "w", F.coalesce("nu", "cu").alias("cu"), F.coalesce("nv", "cv").alias("cv")).where("cu <> cv"), "tree-edges")
    return chosen if chosen is not None else spark.createDataFrame([], "u long, v long, w double")
