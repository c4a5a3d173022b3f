"""Measures of cost and accuracy."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.functions.formulas import log_cost_sql, pays_sql


def timed(make: Callable[[], DataFrame]) -> tuple[float, DataFrame]:
    """Elapsed seconds until the result has been computed in full, and the result."""
    start = time.perf_counter()
    out = make().persist()
    out.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start, out


def rejection_rate(results: DataFrame, by: list[str]) -> DataFrame:
    """``reps, rejected, rate, low, high`` per group; the bounds are a 95 % score interval."""
    z = 1.959963984540054
    n, k = F.count("*"), F.sum(F.when(F.col("decision") == "REJECT", 1).otherwise(0))
    got = results.groupBy(*by).agg(n.alias("reps"), k.alias("rejected")).withColumn("rate", F.col("rejected") / F.col("reps"))
    middle, half = (F.col("rate") + z * z / (2 * F.col("reps"))) / (1 + z * z / F.col("reps")), z * F.sqrt(F.col("rate") * (1 - F.col("rate")) / F.col("reps") + z * z / (4 * F.col("reps") * F.col("reps"))) / (1 + z * z / F.col("reps"))
    return got.withColumn("low", middle - half).withColumn("high", middle + half)


def error_table(results: DataFrame) -> DataFrame:
    """Type-I error and power per (n, d, rho, gamma, method) from trial results with ``hypothesis``."""
    null, power = F.col("hypothesis") == "null", F.col("hypothesis") == "alternative"
    reject = F.when(F.col("decision") == "REJECT", 1.0).otherwise(0.0)
    return results.groupBy("n", "d", "rho", "gamma", "method").agg(F.avg(F.when(null, reject)).alias("type1"), F.avg(F.when(power, reject)).alias("power"), F.avg("seconds").alias("seconds"), F.avg(F.when(null, F.col("regressions"))).alias("null_regressions"), F.count("*").alias("trials"))


def cost_table(results: DataFrame, by: list[str]) -> DataFrame:
    """Mean seconds, regressions and visited vertices per group of trial results."""
    return results.groupBy(*by).agg(F.count("*").alias("trials"), F.avg("seconds").alias("seconds"), F.avg("regressions").alias("regressions"), F.avg("vertices_visited").alias("visits"))


def error_cube(results: DataFrame) -> DataFrame:
    """Rejections over all groupings of method, gamma and rho."""
    return results.cube("method", "gamma", "rho").agg(F.count("*").alias("trials"), F.sum(F.when(F.col("decision") == "REJECT", 1).otherwise(0)).alias("rejected"))


def cost_model(params: DataFrame) -> DataFrame:
    """``(method, ..., log_sketch, log_direct, log_ratio, pays)`` from rows ``(method, n, d, s, eps, k, m)``; in logs, since counts overflow."""
    methods = ("connectivity", "bipartite", "kcolor", "clique")

    def pick(f: Callable[[str], str]) -> str:
        return "CASE method " + " ".join(f"WHEN '{m}' THEN {f(m)}" for m in methods) + " END"

    out = params.withColumn("log_sketch", F.expr(pick(lambda m: log_cost_sql(m, True)))).withColumn("log_direct", F.expr(pick(lambda m: log_cost_sql(m, False))))
    return out.withColumn("log_ratio", F.col("log_direct") - F.col("log_sketch")).withColumn("pays", F.expr(pick(pays_sql)))


def theory_bounds(spark: SparkSession, alphas: list[float] | DataFrame) -> DataFrame:
    """``(test, alpha, type1_cap, power_floor)``: limits that the theory promises, for levels listed or in a table ``(alpha)``."""
    a = alphas if isinstance(alphas, DataFrame) else spark.createDataFrame([(float(x),) for x in alphas], "alpha double")
    half = F.col("alpha") / 2
    tests = F.explode(F.array(
        F.struct(F.lit("connectivity").alias("test"), F.col("alpha").alias("type1_cap"), F.lit(1.0).alias("power_floor")),
        F.struct(F.lit("coloring").alias("test"), half.alias("type1_cap"), ((1 - half) * (1 - half)).alias("power_floor")),
        F.struct(F.lit("clique").alias("test"), F.col("alpha").alias("type1_cap"), ((1 - half) * (1 - half)).alias("power_floor")),
    ))
    return a.select("alpha", tests.alias("t")).select("t.test", "alpha", "t.type1_cap", "t.power_floor")


def edge_confusion(selected: DataFrame, truth: DataFrame) -> DataFrame:
    """``(true_edges, selected, hits, false_edges, precision, recall, false_share)`` of canonical edge tables."""
    hits = selected.join(truth, ["u", "v"], "left_semi").agg(F.count("*").alias("hits"))
    wrong = selected.join(truth, ["u", "v"], "left_anti").agg(F.count("*").alias("false_edges"))
    total = truth.agg(F.count("*").alias("true_edges"))
    both = hits.crossJoin(wrong).crossJoin(total)  # three one-row tables
    picked = F.col("hits") + F.col("false_edges")
    return both.select("true_edges", picked.alias("selected"), "hits", "false_edges", F.when(picked > 0, F.col("hits") / picked).otherwise(1.0).alias("precision"), F.when(F.col("true_edges") > 0, F.col("hits") / F.col("true_edges")).otherwise(1.0).alias("recall"), F.when(picked > 0, F.col("false_edges") / picked).otherwise(0.0).alias("false_share"))


def family_wise_error(trials: DataFrame) -> DataFrame:
    """Share of repetitions ``(rep, false_edges)`` with at least one false edge."""
    return trials.agg(F.avg(F.when(F.col("false_edges") > 0, 1.0).otherwise(0.0)).alias("fwer"), F.count("*").alias("reps"))


def estimation_error(theta: np.ndarray, truth: np.ndarray) -> dict[str, float]:
    gap = np.abs(theta - truth)
    return {"max": float(gap.max()), "l1": float(gap.sum(axis=0).max())}


def min_signal(theta: np.ndarray) -> float:
    off = np.abs(theta[~np.eye(len(theta), dtype=bool)])
    return float(off[off > 0].min()) if (off > 0).any() else 0.0
