"""Known graphs over the given tables: ``Vertices(v)`` and canonical ``Edges(u, v)`` with u < v."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsketch.functions.hashing import unit
from graphsketch.operators.graph import canonical

#: Vertex ids of different kinds stay apart by these offsets.
REGION, NATION, SUPPLIER, PART, URL = 0, 100, 1_000, 10_000_000, 1_000_000_000


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pair(u: str, v: str) -> list:
    return [F.expr(f"CAST({u} AS BIGINT)").alias("u"), F.expr(f"CAST({v} AS BIGINT)").alias("v")]


def geo_tree(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Region - nation - supplier: a forest of five trees."""
    nation, supplier = _table(spark, sf_dir, "nation"), _table(spark, sf_dir, "supplier")
    edges = nation.select(*_pair(f"n_regionkey + {REGION}", f"n_nationkey + {NATION}")).unionAll(supplier.select(*_pair(f"s_nationkey + {NATION}", f"s_suppkey + {SUPPLIER}")))
    region = _table(spark, sf_dir, "region").select(F.expr(f"CAST(r_regionkey + {REGION} AS BIGINT)").alias("v"))
    vertices = region.unionAll(nation.select(F.expr(f"CAST(n_nationkey + {NATION} AS BIGINT)"))).unionAll(supplier.select(F.expr(f"CAST(s_suppkey + {SUPPLIER} AS BIGINT)")))
    return canonical(edges), vertices


def part_supp(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Part - supplier, for every shipped combination: bipartite."""
    edges = canonical(_table(spark, sf_dir, "lineitem").select(*_pair(f"l_suppkey + {SUPPLIER}", f"l_partkey + {PART}")))
    return edges, ends(edges)


def key_chain(spark: SparkSession, sf_dir: str, table: str = "lineitem", key: str = "l_partkey") -> tuple[DataFrame, DataFrame]:
    """Every key that a column names linked with the next number, where that is named too."""
    vertices = _table(spark, sf_dir, table).select(F.col(key).cast("long").alias("v")).distinct()
    return vertices.select(F.col("v").alias("u"), (F.col("v") + 1).alias("v")).join(vertices, "v").select("u", "v"), vertices


def graph_precision(edges: DataFrame, vertices: DataFrame, rho: float) -> DataFrame:
    """``(j, k, theta)``: non-zero entries of the identity plus ``rho`` on the edges, in both directions."""
    one = vertices.select(F.col("v").alias("j"), F.col("v").alias("k"), F.lit(1.0).alias("theta"))
    return one.unionAll(edges.select(F.col("u"), F.col("v"), F.lit(rho))).unionAll(edges.select(F.col("v"), F.col("u"), F.lit(rho)))


def co_purchase(spark: SparkSession, sf_dir: str, weight: int = 2) -> tuple[DataFrame, DataFrame]:
    """Parts bought together in at least ``weight`` orders."""
    lines = _table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = lines.select("l_orderkey", F.col("l_partkey").alias("p2"))
    pairs = lines.join(other, "l_orderkey").where("l_partkey < p2").groupBy("l_partkey", "p2").agg(F.count("*").alias("w")).where(F.col("w") >= weight)
    edges = pairs.select(*_pair("l_partkey", "p2"))
    return edges, ends(edges)


def turn_chain(spark: SparkSession, sf_dir: str, gamma: float | None = None, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """Consecutive turns of a conversation; with ``gamma`` also links between conversations, less those of a hash below it."""
    turns = _table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    ids = turns.select(F.expr("conv_id * 1000 + turn").alias("v"), "conv_id", "turn")
    inner = ids.select(F.col("v").alias("u"), F.col("conv_id"), (F.col("turn") + 1).alias("turn")).join(ids, ["conv_id", "turn"]).select("u", "v")
    vertices = ids.select("v")
    if gamma is None:
        return canonical(inner), vertices
    spans = ids.groupBy("conv_id").agg(F.min("v").alias("first"), F.max("v").alias("last"))
    after = spans.select((F.col("conv_id") - 1).alias("conv_id"), F.col("first").alias("v"))
    cross = spans.join(after, "conv_id").select(F.col("last").alias("u"), "v")
    edges = canonical(inner.unionAll(cross))
    return edges.where(unit(seed, "turn", "u") >= gamma), vertices


def nation_trade(spark: SparkSession, sf_dir: str, weight: int = 1) -> tuple[DataFrame, DataFrame]:
    """Customer nation - supplier nation with at least ``weight`` order lines in either direction."""
    lines, orders = _table(spark, sf_dir, "lineitem"), _table(spark, sf_dir, "orders")
    customer, supplier = _table(spark, sf_dir, "customer"), _table(spark, sf_dir, "supplier")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    counts = joined.groupBy("c_nationkey", "s_nationkey").agg(F.count("*").alias("w")).where((F.col("w") >= weight) & (F.col("c_nationkey") != F.col("s_nationkey")))
    return canonical(counts.select(*_pair("c_nationkey", "s_nationkey"))), _table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("v"))


def trade_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(segment, a, b)`` of every order line whose customer and supplier are of different nations ``a`` and ``b``."""
    lines, orders = _table(spark, sf_dir, "lineitem"), _table(spark, sf_dir, "orders")
    customer, supplier = _table(spark, sf_dir, "customer"), _table(spark, sf_dir, "supplier")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return joined.where("c_nationkey <> s_nationkey").select(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b"))


def busy_pairs(lines: DataFrame, by: str | None = None) -> DataFrame:
    """``(by, u, v)``: pairs of ``lines (a, b)`` with at least as many rows as the mean pair, in each group."""
    names = [] if by is None else [by]
    counts = lines.select(*names, *_pair("least(a, b)", "greatest(a, b)")).groupBy(*names, "u", "v").agg(F.count("*").alias("w"))
    group = Window.partitionBy(*names)  # a group has no more rows than pairs of vertices
    return counts.withColumn("total", F.sum("w").over(group)).withColumn("pairs", F.count("*").over(group)).where("w * pairs >= total").select(*names, "u", "v")


def page_link(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Page - target of each link in its html; a target's id is a hash of its address, above all page ids."""
    pages = _table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'<a[^>]*href="([^"]*)"'), F.lit(1))).alias("href"))
    target = F.expr(f"CAST(conv(substr(md5(href), 1, 13), 16, 10) AS BIGINT) + {URL}")
    edges = canonical(pages.select(F.col("page_id").alias("u"), target.alias("v")))
    return edges, ends(edges)


#: Small graphs with known chromatic and clique numbers.
GADGETS: dict[str, tuple[int, list[tuple[int, int]]]] = {
    "single": (1, []),
    "path5": (5, [(i, i + 1) for i in range(4)]),
    "ring6": (6, [(i, (i + 1) % 6) for i in range(6)]),
    "ring5": (5, [(i, (i + 1) % 5) for i in range(5)]),
    "complete4": (4, [(i, j) for i in range(4) for j in range(i + 1, 4)]),
    "outer_inner_rings": (10, [(i, (i + 1) % 5) for i in range(5)] + [(i, i + 5) for i in range(5)] + [(5 + i, 5 + (i + 2) % 5) for i in range(5)]),
    "two_triangles": (6, [(0, 1), (1, 2), (0, 2), (3, 4), (4, 5), (3, 5)]),
    "star": (6, [(0, i) for i in range(1, 6)]),
}


def gadgets(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """``(graph, u, v)`` and ``(graph, v)`` of the small graphs."""
    edges = [(name, u, v) for name, (_, es) in GADGETS.items() for u, v in ((min(e), max(e)) for e in es)]
    return spark.createDataFrame(edges, "graph string, u long, v long"), spark.createDataFrame([(name, v) for name, (n, _) in GADGETS.items() for v in range(n)], "graph string, v long")


def ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("u").alias("v")).unionAll(edges.select("v")).distinct()
