"""Distances between graphs, and from a graph to a property."""

from __future__ import annotations

from itertools import combinations, product

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsketch.functions import search
from graphsketch.operators.graph import adjacency, canonical, components, slots

FORMS = ("slot", "slot_min", "edge", "dense")


def _one(value: Column) -> Column:
    return F.coalesce(value, F.lit(0.0)).cast("double").alias("dist")


def slot(e1: DataFrame, e2: DataFrame, s: int, d: int) -> DataFrame:
    """Share of the s * d neighbour slots that differ, neighbours in ascending order."""
    a, b = slots(e1), slots(e2).withColumnRenamed("nbr", "other")
    return a.join(b, ["v", "slot"], "full_outer").where(~F.col("nbr").eqNullSafe(F.col("other"))).agg(_one(F.count("*") / F.lit(s * d)))


def slot_min(e1: DataFrame, e2: DataFrame, s: int, d: int) -> DataFrame:
    """The least share over all orders of neighbours: the larger degree less the common neighbours."""
    a, b = adjacency(e1), adjacency(e2).withColumnRenamed("nbrs", "others")
    empty = F.array().cast("array<long>")
    both = a.join(b, "v", "full_outer").select(F.coalesce("nbrs", empty).alias("x"), F.coalesce("others", empty).alias("y"))
    return both.agg(_one(F.sum(F.greatest(F.size("x"), F.size("y")) - F.size(F.array_intersect("x", "y"))) / F.lit(s * d)))


def difference(e1: DataFrame, e2: DataFrame) -> DataFrame:
    """Edges of exactly one of two canonical edge tables."""
    a, b = canonical(e1), canonical(e2)
    return a.exceptAll(b).unionAll(b.exceptAll(a))


def edge_difference(e1: DataFrame, e2: DataFrame, s: int, d: int) -> DataFrame:
    """Twice the number of differing edges over s * d."""
    return difference(e1, e2).agg(_one(2 * F.count("*") / F.lit(s * d)))


def dense(e1: DataFrame, e2: DataFrame, d: int) -> DataFrame:
    """Twice the number of differing edges over d squared, for graphs without a degree bound."""
    return difference(e1, e2).agg(_one(2 * F.count("*") / F.lit(d * d)))


def graph_distance(e1: DataFrame, e2: DataFrame, s: int, d: int, form: str = "slot") -> DataFrame:
    if form not in FORMS:
        raise ValueError(f"no form {form!r}; there are {FORMS}")
    return {"slot": lambda: slot(e1, e2, s, d), "slot_min": lambda: slot_min(e1, e2, s, d), "edge": lambda: edge_difference(e1, e2, s, d), "dense": lambda: dense(e1, e2, d)}[form]()


def to_class(edges: DataFrame, class_edges: DataFrame, s: int, d: int) -> DataFrame:
    """Least edge distance to the members of a finite class ``(member, u, v)``; a member without edges needs a row of nulls."""
    members = class_edges.select("member").distinct()
    own = canonical(edges)
    theirs = class_edges.where("u IS NOT NULL").select("member", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    common = theirs.join(own, ["u", "v"]).groupBy("member").agg(F.count("*").alias("c"))
    sizes = members.join(theirs.groupBy("member").agg(F.count("*").alias("t")), "member", "left").join(common, "member", "left")
    n = own.count()
    return sizes.agg(_one(F.min((F.lit(n) + F.coalesce("t", F.lit(0)) - 2 * F.coalesce("c", F.lit(0))) * 2 / F.lit(s * d))))


def to_connected(edges: DataFrame, vertices: DataFrame, s: int) -> DataFrame:
    """``(components, dist_lb)``: a graph of c components lacks c - 1 edges; exact where degrees leave room."""
    found = components(edges, vertices).agg(F.countDistinct("component").alias("components"), F.count("*").alias("d"))
    return found.select("components", (2 * (F.col("components") - 1) / (F.lit(s) * F.col("d"))).alias("dist_lb"))


def to_k_colorable(edges: list[tuple[int, int]], vertices: list[int], k: int, exact_limit: int = 12) -> tuple[int, int]:
    """(lower, upper) bounds of the edges to delete for K-colourability; equal for up to ``exact_limit`` vertices."""
    names, adj = search.adjacency(vertices, edges)
    pairs = [(u, w) for u in range(len(names)) for w in search.bits(adj[u]) if u < w]
    if len(names) <= exact_limit:
        if not names:
            return 0, 0
        best = min(sum(c[u] == c[w] for u, w in pairs) for c in product(range(k), repeat=len(names)) if c[0] == 0)
        return best, best
    colour = search.greedy_coloring(adj)
    clash = sum(colour[u] % k == colour[w] % k for u, w in pairs)
    return int(len(search.max_clique(adj)) > k), clash


def to_clique_density(edges: list[tuple[int, int]], vertices: list[int], rho: float, exact_limit: int = 18) -> tuple[int, int]:
    """(lower, upper) bounds of the edges to add for a clique of ``ceil(rho * d)`` vertices."""
    names, adj = search.adjacency(vertices, edges)
    size = int(np.ceil(rho * len(names) - 1e-12))
    need = size * (size - 1) // 2
    have = lambda group: sum((adj[v] & sum(1 << w for w in group)).bit_count() for v in group) // 2
    if len(names) <= exact_limit:
        best = min((need - have(g) for g in combinations(range(len(names)), size)), default=0)
        return best, best
    group = sorted(range(len(names)), key=lambda v: -adj[v].bit_count())[:size]
    return int(len(search.max_clique(adj, target=size)) < size), need - have(group)
