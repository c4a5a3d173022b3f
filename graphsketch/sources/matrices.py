"""Sample matrices over the given tables, in long form ``(row_id, var_id, value)``.

A matrix never becomes a wide DataFrame: d is data.  Three layouts say the same:
cells (long), rows (one array per observation) and columns (one array per
variable, in the order of the row ids).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsketch.functions.hashing import normal_sql

MISSING = ("error", "zero", "mean", "drop_row")
LAYOUTS = ("rows", "columns", "cells")


@dataclass
class SampleMatrix:
    """Observations of d variables in one of three layouts.

    ``missing`` says what to do with null and non-finite values: raise, put 0,
    put the variable's mean, or drop the whole row.  Ragged rows are an error.
    """

    df: DataFrame
    layout: str = "cells"
    missing: str = "error"

    def __post_init__(self) -> None:
        if self.layout not in LAYOUTS or self.missing not in MISSING:
            raise ValueError(f"layout must be one of {LAYOUTS} and missing one of {MISSING}")
        want = {"cells": {"row_id", "var_id", "value"}, "rows": {"row_id", "x"}, "columns": {"var_id", "x"}}[self.layout]
        if not want <= set(self.df.columns):
            raise ValueError(f"layout {self.layout!r} needs the columns {sorted(want)}, not {self.df.columns}")

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def cells(self) -> DataFrame:
        if self.layout == "cells":
            raw = self.df.select(F.col("row_id").cast("long"), F.col("var_id").cast("int"), F.col("value").cast("double"))
        elif self.layout == "rows":
            raw = self.df.select(F.col("row_id").cast("long"), F.posexplode("x").alias("var_id", "value")).withColumn("value", F.col("value").cast("double"))
        else:
            raw = self.df.select(F.col("var_id").cast("int"), F.posexplode("x").alias("row_id", "value")).select(F.col("row_id").cast("long"), "var_id", F.col("value").cast("double"))
        bad = F.col("value").isNull() | F.isnan("value") | (F.abs("value") == float("inf"))
        if self.missing == "error":
            value = F.when(bad, F.raise_error(F.lit("a value is null or not finite"))).otherwise(F.col("value"))
            return raw.withColumn("value", value.cast("double"))
        if self.missing == "zero":
            return raw.withColumn("value", F.when(bad, 0.0).otherwise(F.col("value")))
        clean = raw.withColumn("value", F.when(~bad, F.col("value")))
        if self.missing == "mean":
            means = clean.groupBy("var_id").agg(F.coalesce(F.avg("value"), F.lit(0.0)).alias("__m"))
            return clean.join(F.broadcast(means) if self.d <= 100_000 else means, "var_id").select("row_id", "var_id", F.coalesce("value", "__m").alias("value"))
        return clean.join(clean.where("value IS NULL").select("row_id").distinct(), "row_id", "left_anti")

    def rows(self) -> DataFrame:
        """``(row_id, x)``; raises on rows that lack a variable."""
        if self.layout == "rows" and self.missing == "error":
            ok = F.expr("NOT exists(x, v -> v IS NULL OR isnan(v) OR abs(v) = double('infinity'))") & (F.size("x") == self.d)
            return self.df.select(F.col("row_id").cast("long").alias("row_id"), F.when(ok, F.col("x").cast("array<double>")).otherwise(F.raise_error(F.lit("a row is ragged or holds a null or non-finite value")).cast("array<double>")).alias("x"))
        pairs = self.cells().groupBy("row_id").agg(F.sort_array(F.collect_list(F.struct("var_id", "value"))).alias("p"))
        x = F.transform("p", lambda p: p["value"])
        return pairs.select("row_id", F.when(F.size("p") == self.d, x).otherwise(F.raise_error(F.lit("a row lacks a variable")).cast("array<double>")).alias("x"))

    def columns(self) -> DataFrame:
        """``(var_id, x)``: each variable as one array, by ascending row id."""
        if self.layout == "columns" and self.missing == "error":
            return self.df.select(F.col("var_id").cast("int").alias("var_id"), F.col("x").cast("array<double>").alias("x"))
        pairs = self.cells().groupBy("var_id").agg(F.sort_array(F.collect_list(F.struct("row_id", "value"))).alias("p"))
        return pairs.select("var_id", F.transform("p", lambda p: p["value"]).alias("x"))

    @cached_property
    def d(self) -> int:
        if self.layout == "rows":
            return self.df.agg(F.max(F.size("x"))).first()[0] or 0
        top = self.df.agg(F.max("var_id")).first()[0]
        return 0 if top is None else top + 1

    @cached_property
    def n(self) -> int:
        if self.layout == "columns":
            return self.df.agg(F.max(F.size("x"))).first()[0] or 0
        return self.df.select("row_id").distinct().count()

    def where_rows(self, condition: str) -> SampleMatrix:
        return SampleMatrix(self.df.where(condition), self.layout, self.missing)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def dense(cells: DataFrame, rows: DataFrame, d: int) -> DataFrame:
    """All (row_id, var_id) pairs for d variables, 0 where ``cells`` has none; each row unfolds by itself, without a cross join."""
    grid = rows.select("row_id", F.explode(F.sequence(F.lit(0), F.lit(d - 1))).alias("var_id")) if d else rows.select("row_id", F.lit(0).alias("var_id")).limit(0)
    return grid.join(cells, ["row_id", "var_id"], "left").select("row_id", "var_id", F.coalesce("value", F.lit(0.0)).alias("value"))


def embedding_rows(spark: SparkSession, sf_dir: str, label: int | None = None) -> SampleMatrix:
    vectors = _table(spark, sf_dir, "embeddings")
    if label is not None:
        vectors = vectors.where(F.col("label") == label)
    return SampleMatrix(vectors.select(F.col("vec_id").alias("row_id"), F.col("embedding").cast("array<double>").alias("x")), "rows")


def event_bins(spark: SparkSession, sf_dir: str, group: tuple[str, ...] = ("click", "view"), seconds: int = 8640, bins: int = 300, subjects: int = 36, users: int | None = None) -> SampleMatrix:
    """Summed event values per time bin and user, averaged over pseudo-subjects."""
    events = _table(spark, sf_dir, "events").where(F.col("event_type").isin(*group))
    if users is not None:
        events = events.where(F.col("user_id") < users)
    at = F.floor(F.expr(f"timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) / {seconds}")).cast("long")
    subject = F.get_json_object("props", "$.k").cast("long") % subjects
    sums = events.select(at.alias("row_id"), F.col("user_id").cast("int").alias("var_id"), subject.alias("subject"), "value").where(F.col("row_id").between(0, bins - 1))
    cells = sums.groupBy("row_id", "var_id", "subject").agg(F.sum("value").alias("value")).groupBy("row_id", "var_id").agg((F.sum("value") / subjects).alias("value"))
    everyone = _table(spark, sf_dir, "events").agg(F.max("user_id")).first()[0]
    width = min(users, everyone + 1) if users is not None else everyone + 1
    return SampleMatrix(dense(cells, spark.range(bins).withColumnRenamed("id", "row_id"), width))


def document_terms(spark: SparkSession, sf_dir: str, d: int = 200, lang: str = "en", quality: int | None = None) -> SampleMatrix:
    """log1p(count) / log1p(length) of the ``d`` terms of largest document frequency."""
    docs = _table(spark, sf_dir, "documents").where(F.col("lang") == lang)
    tokens = docs.select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term"))
    counts = tokens.groupBy("doc_id", "term").agg(F.count("*").alias("tf"))
    top = counts.groupBy("term").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "term").limit(d)
    top = top.select("term", (F.row_number().over(Window.orderBy(F.desc("df"), "term")) - 1).alias("var_id"))
    length = counts.groupBy("doc_id").agg(F.sum("tf").alias("len"))
    if quality is not None:
        length = length.join(_table(spark, sf_dir, "labels").where(F.col("quality") == quality).select("doc_id"), "doc_id", "left_semi")
    cells = counts.join(F.broadcast(top), "term").join(length, "doc_id").select(F.col("doc_id").alias("row_id"), "var_id", (F.log1p("tf") / F.log1p("len")).alias("value"))
    return SampleMatrix(dense(cells, length.select(F.col("doc_id").alias("row_id")), top.count()))


def ship_weeks(spark: SparkSession, sf_dir: str, nations: int | None = None) -> SampleMatrix:
    """Shipped value per seven-day bin and supplier nation."""
    lines, suppliers = _table(spark, sf_dir, "lineitem"), _table(spark, sf_dir, "supplier")
    week = F.floor(F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'1992-01-01 00:00:00', l_shipdate) / 604800")).cast("long")
    sums = lines.join(suppliers, lines["l_suppkey"] == suppliers["s_suppkey"]).groupBy(week.alias("row_id"), F.col("s_nationkey").alias("nation")).agg(F.sum("l_extendedprice").alias("value"))
    keys = suppliers.select(F.col("s_nationkey").alias("nation")).distinct()
    keys = keys.select("nation", (F.row_number().over(Window.orderBy("nation")) - 1).alias("var_id"))
    if nations is not None:
        keys = keys.where(F.col("var_id") < nations)
    rows = sums.select("row_id").distinct()
    return SampleMatrix(dense(sums.join(keys, "nation").select("row_id", "var_id", "value"), rows, keys.count()))


def return_weeks(spark: SparkSession, sf_dir: str) -> SampleMatrix:
    """Shipped quantity per seven-day bin and return flag."""
    week = F.floor(F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'1992-01-01 00:00:00', l_shipdate) / 604800")).cast("long")
    sums = _table(spark, sf_dir, "lineitem").groupBy(week.alias("row_id"), F.col("l_returnflag").alias("flag")).agg(F.sum("l_quantity").alias("value"))
    keys = sums.select("flag").distinct().select("flag", (F.row_number().over(Window.orderBy("flag")) - 1).alias("var_id"))
    return SampleMatrix(dense(sums.join(keys, "flag").select("row_id", "var_id", "value"), sums.select("row_id").distinct(), keys.count()))


def ship_days(spark: SparkSession, sf_dir: str, suppliers: int | None = None) -> SampleMatrix:
    """Shipped quantity per day and supplier."""
    day = F.floor(F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'1992-01-01 00:00:00', l_shipdate) / 86400")).cast("long")
    lines = _table(spark, sf_dir, "lineitem")
    keys = _table(spark, sf_dir, "supplier").select("s_suppkey")
    keys = keys.select("s_suppkey", (F.row_number().over(Window.orderBy("s_suppkey")) - 1).alias("var_id"))
    if suppliers is not None:
        keys = keys.where(F.col("var_id") < suppliers)
    cells = lines.join(keys, lines["l_suppkey"] == keys["s_suppkey"]).groupBy(day.alias("row_id"), "var_id").agg(F.sum("l_quantity").alias("value"))
    return SampleMatrix(dense(cells, lines.select(day.alias("row_id")).distinct(), keys.count()))


def planted_noise(spark: SparkSession, sf_dir: str, n: int, d: int, seed: int = 0) -> SampleMatrix:
    """Independent normal noise on the n least order keys and d least part keys, by hash of the keys."""
    rows = _table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("row_id")).orderBy("row_id").limit(n)
    cols = _table(spark, sf_dir, "part").select("p_partkey").orderBy("p_partkey").limit(d)
    cols = cols.select("p_partkey", (F.row_number().over(Window.orderBy("p_partkey")) - 1).alias("var_id"))
    cells = rows.crossJoin(F.broadcast(cols))
    z = normal_sql(f"concat('{seed}:', CAST(row_id AS STRING), ':', CAST(p_partkey AS STRING))")
    return SampleMatrix(cells.select("row_id", "var_id", F.expr(z).alias("value")))


def noise_keys(spark: SparkSession, sf_dir: str, settings: DataFrame) -> DataFrame:
    """The keys whose hashes are a noise matrix of its own for each row of ``settings (n, d, ...)``: all columns of it, ``name``, ``rows`` and ``cols``.

    As :func:`planted_noise`: n least order keys, d least part keys, to be hashed
    (by :func:`~graphsketch.functions.hashing.key_normals`) with all values of
    the setting, so that settings are independent of each other.
    """
    most = settings.agg(F.max("n").alias("n"), F.max("d").alias("d")).first()

    def least(table: str, key: str, count: int, name: str) -> DataFrame:
        keys = _table(spark, sf_dir, table).select(key).orderBy(key).limit(count)
        return F.broadcast(keys.agg(F.sort_array(F.collect_list(key)).alias(name)))

    by = [c for c, kind in settings.dtypes if not kind.startswith("array")]
    each = settings.withColumn("name", F.concat_ws(":", *(F.col(c).cast("string") for c in by)))
    each = each.repartition(max(1, 32 * spark.sparkContext.defaultParallelism), *by)
    each = each.crossJoin(least("orders", "o_orderkey", most["n"], "rows")).crossJoin(least("part", "p_partkey", most["d"], "cols"))
    return each.select(*settings.columns, "name", F.slice("rows", 1, F.col("n")).alias("rows"), F.slice("cols", 1, F.col("d")).alias("cols"))


def coloured(noise: SampleMatrix, theta: np.ndarray) -> SampleMatrix:
    """Independent noise turned into rows whose precision is ``theta``; the factor, d by d, goes to the tasks."""
    root = noise.spark.sparkContext.broadcast(np.linalg.cholesky(theta).T)

    def colour(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            z = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(np.linalg.solve(root.value, z.T).T), pa.list_(pa.float64()))], ["row_id", "x"])

    return SampleMatrix(noise.rows().mapInArrow(colour, "row_id long, x array<double>"), "rows")


def shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(name, n, d)``: numbers of observations and variables of three matrices over the order lines, without forming them."""
    lines = _table(spark, sf_dir, "lineitem")
    bin_of = lambda seconds: F.floor(F.expr(f"timestampdiff(SECOND, TIMESTAMP_NTZ'1992-01-01 00:00:00', l_shipdate) / {seconds}"))
    one = None
    for name, column in (("days", bin_of(86400)), ("weeks", bin_of(604800)), ("suppliers", F.col("l_suppkey")), ("parts", F.col("l_partkey")), ("flags", F.col("l_returnflag"))):
        count = lines.agg(F.countDistinct(column).alias(name))
        one = count if one is None else one.crossJoin(count)  # one row each
    rows = F.array(*(F.struct(F.lit(name).alias("name"), F.col(n).alias("n"), F.col(d).alias("d")) for name, n, d in (("ship_day_supplier", "days", "suppliers"), ("ship_day_part", "days", "parts"), ("ship_week_flag", "weeks", "flags"))))
    return one.select(F.inline(rows))


FIXTURES = {
    "emb_rows": embedding_rows,
    "events_bins": event_bins,
    "doc_terms": document_terms,
    "ship_week_nation": ship_weeks,
    "ship_day_supplier": ship_days,
    "ship_week_flag": return_weeks,
    "planted_noise": planted_noise,
}


def load_matrix(spark: SparkSession, sf_dir: str, fixture: str, **options: object) -> SampleMatrix:
    """A named matrix over the tables of ``sf_dir``."""
    if fixture not in FIXTURES:
        raise ValueError(f"no fixture {fixture!r}; there are {sorted(FIXTURES)}")
    return FIXTURES[fixture](spark, sf_dir, **options)
