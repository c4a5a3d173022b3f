"""Connected components of an edge table by randomised contraction.

Each round every vertex picks, in its closed neighbourhood, the vertex of the
least seeded hash; the graph is contracted along these picks.  A round costs
one grouped minimum, which combines on the map side and so has no hot key, and
two joins; the expected number of vertices falls by a constant factor, also on
long chains, so about log(n) rounds are enough.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsketch.plans.durable import release, stored


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("u", "v").unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))


def components(edges: DataFrame, vertices: DataFrame | None = None, seed: int = 0, max_rounds: int = 200) -> DataFrame:
    """``(v, component)``: the least vertex id that each vertex can reach.

    ``edges`` has BIGINT columns ``u`` and ``v``; loops, repeats and either
    direction are allowed, rows with a null end are ignored.  Without
    ``vertices`` (column ``v``) the result covers the vertices that have an
    edge to another one; with it, all of them, isolated ones on their own.
    """
    spark = edges.sparkSession
    live, live_path = stored(edges.where("u IS NOT NULL AND v IS NOT NULL AND u <> v").select(F.col("u").cast("long"), F.col("v").cast("long")), "edges")
    picks: list[tuple[DataFrame, str]] = []
    for turn in range(max_rounds):
        if live.isEmpty():
            break
        rank = F.xxhash64(F.lit(seed + turn), F.col("v"))
        pick = (
            _both_ways(live)
            .groupBy("u")
            .agg(F.min(rank).alias("best"), F.min_by("v", F.struct(rank, "v")).alias("w"))
            .select("u", F.when(F.col("best") < F.xxhash64(F.lit(seed + turn), F.col("u")), F.col("w")).otherwise(F.col("u")).alias("rep"))
        )
        pick, pick_path = stored(pick, "pick")
        picks.append((pick, pick_path))
        left = pick.select("u", F.col("rep").alias("ru"))
        right = pick.select(F.col("u").alias("v"), F.col("rep").alias("rv"))
        contracted = live.join(left, "u").join(right, "v").where("ru <> rv").select(F.least("ru", "rv").alias("u"), F.greatest("ru", "rv").alias("v")).distinct()
        new, new_path = stored(contracted, "edges")
        release(spark, live_path)
        live, live_path = new, new_path
    else:
        raise RuntimeError(f"components: no end after {max_rounds} rounds")
    if not picks:
        found = spark.createDataFrame([], "v long, component long")
    else:
        label = picks[0][0].select(F.col("u").alias("v"), F.col("rep"))
        for pick, _ in picks[1:]:
            hop = pick.select(F.col("u").alias("rep"), F.col("rep").alias("next"))
            label = label.join(hop, "rep", "left").select("v", F.coalesce("next", "rep").alias("rep"))
        label, _ = stored(label, "label")
        for _, path in picks:
            release(spark, path)
        least = label.groupBy("rep").agg(F.min("v").alias("component"))
        found = label.join(least, "rep").select("v", "component")
    if vertices is None:
        return found
    return vertices.select(F.col("v").cast("long")).distinct().join(found, "v", "left").select("v", F.coalesce("component", "v").alias("component"))
