"""Registered queries of the engine, each with its SQL where SQL can express it."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsketch import sql
from graphsketch.functions import estimators as est
from graphsketch.functions import formulas as fm

from graphsketch.functions import search
from graphsketch.functions.hashing import draw, draw_values, ranked, unit
from graphsketch.operators import baselines, connectivity, distance, experiments, metrics, moments, precision, subgraph
from graphsketch.operators import graph as g

from graphsketch.sources import graphs, matrices
from graphsketch.sources.matrices import SampleMatrix
from graphsketch.streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def register(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLE_SQL[name] = oracle
        return f

    return register


def _r(column: object, digits: int = 6) -> object:
    """Rounded, with negative zero turned into zero as the other engine prints it."""
    return F.round(column, digits) + F.lit(0.0)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _scalar(spark: SparkSession, name: str, value: object, kind: str) -> DataFrame:
    return spark.createDataFrame([(value,)], f"{name} {kind}")


# ---- moments -------------------------------------------------------------

_TRIANGLE = "SELECT j, k, " + sql.rounded("s", "s") + " FROM cov WHERE j <= k"


@query("m_embedding_covariance", f"WITH {sql.EMBEDDING}, {sql.moments()} {_TRIANGLE}")
def m_embedding_covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = matrices.embedding_rows(spark, sf_dir)
    return moments.covariance(x).frame(spark).select("j", "k", _r("s").alias("s"))


@query("m_embedding_correlation", f"WITH {sql.EMBEDDING}, {sql.moments(True)} SELECT j, k, {sql.rounded('s', 'r')} FROM cov WHERE j <= k")
def m_embedding_correlation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.covariance_frame(matrices.embedding_rows(spark, sf_dir), scale=True).select("j", "k", _r("s").alias("r"))


@query("m_covariance_ship_week", f"WITH {sql.ship_weeks()} SELECT a.var_id AS j, b.var_id AS k, round(covar_pop(a.value, b.value), 1) + 0.0 AS s FROM cells a JOIN cells b ON a.row_id = b.row_id AND a.var_id <= b.var_id GROUP BY ALL")
def m_covariance_ship_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.covariance_frame(matrices.ship_weeks(spark, sf_dir)).select("j", "k", _r("s", 1).alias("s"))


_RANKS = "ranked AS (SELECT row_id, var_id, rank() OVER (PARTITION BY var_id ORDER BY value) + (count(*) OVER (PARTITION BY var_id, value) - 1) / 2.0 AS value FROM raw)"


@query(
    "m_rank_correlation",
    f"WITH {sql.ship_weeks().replace('cells AS', 'raw AS')}, {_RANKS}, cells AS (SELECT * FROM ranked), {sql.moments(True)} SELECT j, k, CASE WHEN j = k THEN 1.0 ELSE round(2 * sin(s * pi() / 6), 6) + 0.0 END AS r_sin FROM cov WHERE j <= k",
)
def m_rank_correlation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.rank_correlation(matrices.ship_weeks(spark, sf_dir)).select("j", "k", _r("s").alias("r_sin"))


@query(
    "m_kendall_correlation",
    f"""WITH {sql.ship_weeks()}, signs AS (SELECT a.row_id, b.row_id AS r2, a.var_id, sign(a.value - b.value) AS g FROM cells a JOIN cells b ON a.var_id = b.var_id AND a.row_id < b.row_id),
tau AS (SELECT a.var_id AS j, b.var_id AS k, avg(a.g * b.g) AS t FROM signs a JOIN signs b ON a.row_id = b.row_id AND a.r2 = b.r2 AND a.var_id <= b.var_id GROUP BY 1, 2)
SELECT j, k, CASE WHEN j = k THEN 1.0 ELSE round(sin(t * pi() / 2), 6) + 0.0 END AS tau_sin FROM tau""",
)
def m_kendall_correlation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.rank_correlation(matrices.ship_weeks(spark, sf_dir), "kendall").select("j", "k", _r("s").alias("tau_sin"))


@query(
    "m_partial_correlation_small",
    f"""WITH {sql.RETURN_WEEKS}, {sql.moments(True)}, r AS (SELECT max(s) FILTER (j = 0 AND k = 1) AS a, max(s) FILTER (j = 0 AND k = 2) AS b, max(s) FILTER (j = 1 AND k = 2) AS c FROM cov)
SELECT 0 AS j, 1 AS k, round((a - b * c) / sqrt((1 - b * b) * (1 - c * c)), 6) + 0.0 AS pcor FROM r UNION ALL SELECT 0, 2, round((b - a * c) / sqrt((1 - a * a) * (1 - c * c)), 6) + 0.0 FROM r UNION ALL SELECT 1, 2, round((c - a * b) / sqrt((1 - a * a) * (1 - b * b)), 6) + 0.0 FROM r""",
)
def m_partial_correlation_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partial correlations of three variables from the unpenalised estimate."""
    m = moments.covariance(matrices.return_weeks(spark, sf_dir), scale=True)
    columns = precision.fit_columns(spark, m, 0.0)
    _, theta = precision.dense_columns(columns, m.d)
    sd = np.sqrt(np.diag(theta))
    rows = [(j, k, round(float(-theta[j, k] / sd[j] / sd[k]), 6) + 0.0) for j in range(3) for k in range(j + 1, 3)]
    return spark.createDataFrame(rows, "j int, k int, pcor double")


@query("m_cross_columns", f"WITH {sql.EMBEDDING}, {sql.moments()} SELECT j, k, {sql.rounded('s', 's')} FROM cov WHERE j IN (0, 7, 63)")
def m_cross_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.cross_columns(matrices.embedding_rows(spark, sf_dir), [0, 7, 63]).select("j", "k", _r("s").alias("s"))


# ---- parameters ----------------------------------------------------------


@query(
    "t_tuning_constants",
    f"""WITH {sql.ship_weeks()}, s AS (SELECT 'ship_week_nation' AS name, count(DISTINCT row_id) AS n, count(DISTINCT var_id) AS d FROM cells), e AS (SELECT 'emb_rows' AS name, count(*) AS n, max(len(embedding)) AS d FROM embeddings), a AS (SELECT * FROM s UNION ALL SELECT * FROM e)
SELECT name, n, CAST(d AS INTEGER) AS d, round(0.5 * sqrt(ln(d) / n), 9) AS tau, round(1.5 * sqrt(ln(d) / n), 9) AS lambda, round(2.0 / (3 * d), 9) AS eps FROM a""",
)
def t_tuning_constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name in ("ship_week_nation", "emb_rows"):
        x = matrices.load_matrix(spark, sf_dir, name)
        rows.append((name, x.n, x.d, round(fm.tau_rate(x.n, x.d), 9), round(fm.lambda_rate(x.n, x.d), 9), round(fm.epsilon_default(3, x.d), 9)))
    return spark.createDataFrame(rows, "name string, n long, d int, tau double, lambda double, eps double")


_SIZES = [(e, a, k) for e in (0.5, 0.3, 0.24, 0.2) for a in (0.05, 0.1) for k in (3, 4)]


@query(
    "t_sample_sizes",
    f"WITH {sql.SHAPES}, q(eps, alpha, k) AS (VALUES " + ", ".join(f"({e!r}::DOUBLE, {a!r}::DOUBLE, {k})" for e, a, k in _SIZES) + """)
SELECT name, d, eps, alpha, k, CAST(least(ceil(ceil(ln(1 / (eps * alpha / 2))) / (eps * eps) - 1e-9), d) AS BIGINT) AS m_bip, CAST(least(ceil(ln(1 / (eps * alpha / 2)) / (eps * eps) - 1e-9), d) AS BIGINT) AS m_bip_outer, CAST(least(ceil(k * k * ln(k / (alpha / 2)) / (eps * eps * eps) - 1e-9), d) AS BIGINT) AS m_k,
 CAST(least(ceil(10 * ln(1 / (alpha / 10)) / (eps / 2) - 1e-9), d) AS BIGINT) AS m_clique, CAST(least(ceil(10 * ln(1 / alpha) / (eps / 5) - 1e-9), d) AS BIGINT) AS m_clique_reported FROM shapes, q""",
)
def t_sample_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampled vertices at the sizes of the matrices over the order lines."""

    def sizes(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [(name, d, e, a, k, fm.sample_size_bipartite(e, a / 2, d), fm.sample_size_bipartite(e, a / 2, d, "outer"), fm.sample_size_kcolor(k, e, a / 2, d), fm.sample_size_clique(e, a, d), fm.sample_size_clique(e, a, d, "reported")) for name, d in zip(f["name"], f["d"], strict=True) for e, a, k in _SIZES]
            yield pd.DataFrame(rows, columns=["name", "d", "eps", "alpha", "k", "m_bip", "m_bip_outer", "m_k", "m_clique", "m_clique_reported"])

    return matrices.shapes(spark, sf_dir).select("name", "d").mapInPandas(sizes, "name string, d long, eps double, alpha double, k int, m_bip long, m_bip_outer long, m_k long, m_clique long, m_clique_reported long")


@query(
    "t_level_plan",
    f"""WITH {sql.SHAPES}, l AS (SELECT name, d, least(ceil(ln(4 * d)), d) AS levels FROM shapes), r AS (SELECT name, d, unnest(range(1, CAST(levels AS BIGINT) + 1)) AS level FROM l)
SELECT name, d, CAST(level AS INTEGER) AS level, CAST(least(ceil(32 * ln(8 / (2.0 / d)) / (pow(2, level) * (2.0 / d))), d) AS BIGINT) AS m_i, CAST(pow(2, level) AS BIGINT) AS ball FROM r""",
)
def t_level_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels of the connectivity sketch at the sizes of the matrices over the order lines."""

    def plan(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame([(name, d, *row) for name, d in zip(f["name"], f["d"], strict=True) for row in fm.level_plan(fm.epsilon_default(1, d), 1, d)], columns=["name", "d", "level", "m_i", "ball"])

    return matrices.shapes(spark, sf_dir).select("name", "d").mapInPandas(plan, "name string, d long, level int, m_i long, ball long")


_COSTS = [(m, 5, e, k, size) for m, k in (("connectivity", 2), ("bipartite", 2), ("kcolor", 3), ("clique", 2)) for e, size in ((0.5, 20), (0.01, 80))]


@query(
    "t_cost_model",
    f"WITH {sql.SHAPES}, q(method, s, eps, k, m) AS (VALUES " + ", ".join(f"('{m}', {s}, {e!r}::DOUBLE, {k}, {size})" for m, s, e, k, size in _COSTS) + "), p AS (SELECT * FROM shapes, q), c AS (SELECT *, CASE method "
    + " ".join(f"WHEN '{m}' THEN {fm.log_cost_sql(m, True)}" for m in ("connectivity", "bipartite", "kcolor", "clique")) + " END AS ls, CASE method "
    + " ".join(f"WHEN '{m}' THEN {fm.log_cost_sql(m, False)}" for m in ("connectivity", "bipartite", "kcolor", "clique")) + " END AS ld, CASE method "
    + " ".join(f"WHEN '{m}' THEN {fm.pays_sql(m)}" for m in ("connectivity", "bipartite", "kcolor", "clique")) + " END AS pays FROM p) SELECT name, method, n, d, eps, m, round(ls, 6) AS log_sketch, round(ld, 6) AS log_direct, round(ld - ls, 6) + 0.0 AS log_ratio, pays FROM c",
)
def t_cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operation counts at the sizes of the matrices over the order lines."""
    p = matrices.shapes(spark, sf_dir).crossJoin(F.broadcast(spark.createDataFrame(_COSTS, "method string, s int, eps double, k int, m int")))
    return metrics.cost_model(p).select("name", "method", "n", "d", "eps", "m", _r("log_sketch").alias("log_sketch"), _r("log_direct").alias("log_direct"), _r("log_ratio").alias("log_ratio"), "pays")


@query(
    "t_theory_bounds",
    """WITH a AS (SELECT DISTINCT l_discount AS alpha FROM lineitem WHERE l_discount > 0 AND l_discount < 1) SELECT 'connectivity' AS test, alpha, round(alpha, 9) AS type1_cap, 1.0::DOUBLE AS power_floor FROM a
UNION ALL SELECT 'coloring', alpha, round(alpha / 2, 9), round((1 - alpha / 2) * (1 - alpha / 2), 9) FROM a UNION ALL SELECT 'clique', alpha, round(alpha, 9), round((1 - alpha / 2) * (1 - alpha / 2), 9) FROM a""",
)
def t_theory_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Limits at every rate strictly between 0 and 1 that the order lines name (their discounts), taken as levels."""
    levels = _table(spark, sf_dir, "lineitem").select(F.col("l_discount").alias("alpha")).where("alpha > 0 AND alpha < 1").distinct()
    return metrics.theory_bounds(spark, levels).select("test", "alpha", F.round("type1_cap", 9).alias("type1_cap"), F.round("power_floor", 9).alias("power_floor"))


# ---- samples and simulation ----------------------------------------------


def _u_duck(tag: str, column: str = "v", seed: int = 0) -> str:
    return sql.unit_sql(sql.key_sql(seed, tag, column).replace("AS STRING", "AS VARCHAR"), 1, "duckdb")


@query("s_hash_sample", "WITH p AS (SELECT p_partkey AS v FROM part) " + " UNION ALL ".join(f"(SELECT {i} AS level, v AS var_id, round({_u_duck(f'level{i}')}, 12) AS u FROM p ORDER BY {_u_duck(f'level{i}')}, v LIMIT {m})" for i, m in ((1, 50), (2, 25), (3, 12))))
def s_hash_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = _table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"))
    out = None
    for i, m in ((1, 50), (2, 25), (3, 12)):
        one = draw(parts, m, 0, f"level{i}").select(F.lit(i).alias("level"), F.col("v").alias("var_id"), F.round("u", 12).alias("u"))
        out = one if out is None else out.unionAll(one)
    return out


_CHAINS = (("part", "lineitem", "l_partkey", (0.05, 0.275, 0.5)), ("customer", "orders", "o_custkey", (0.05,)))


@query(
    "s_planted_chain_edges",
    " UNION ALL ".join(f"SELECT * FROM (WITH {sql.key_chain(table, key)}, ranked AS (SELECT u, v, row_number() OVER (ORDER BY {_u_duck('link', 'u')}, u) AS r, count(*) OVER () AS n FROM links) SELECT '{chain}' AS chain, gamma, u, v FROM ranked, (VALUES {', '.join(f'({g!r}::DOUBLE)' for g in gammas)}) g(gamma) WHERE r > floor(gamma * n + 0.5))" for chain, table, key, gammas in _CHAINS),
)
def s_planted_chain_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links of the chains over shipped parts and ordering customers that remain after the share gamma of least hash is removed."""
    out = None
    for chain, table, key, gammas in _CHAINS:
        links, _ = graphs.key_chain(spark, sf_dir, table, key)
        total = links.agg(F.count("*").alias("n"))
        each = ranked(links, 0, "link", "u").crossJoin(F.broadcast(total)).select("*", F.explode(F.array(*map(F.lit, gammas))).alias("gamma"))
        one = each.where(F.col("r") > F.floor(F.col("gamma") * F.col("n") + 0.5)).select(F.lit(chain).alias("chain"), "gamma", "u", "v")
        out = one if out is None else out.unionAll(one)
    return out


@query("s_planted_noise", f"WITH {sql.planted_noise(100, 40)} SELECT row_id, var_id, {sql.rounded('value', 'z')} FROM cells")
def s_planted_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.planted_noise(spark, sf_dir, 100, 40).cells().select("row_id", "var_id", _r("value").alias("z"))


@query("s_chain_precision", f"WITH {sql.key_chain()} SELECT v AS j, v AS k, 1.0::DOUBLE AS theta FROM ks UNION ALL SELECT u, v, 0.3::DOUBLE FROM links UNION ALL SELECT v, u, 0.3::DOUBLE FROM links")
def s_chain_precision(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of the chain's precision over the parts that are shipped."""
    return graphs.graph_precision(*graphs.key_chain(spark, sf_dir), 0.3)


@query("s_chain_smallest_eigen", "WITH c AS (SELECT d, count(*) AS chains FROM (SELECT l_orderkey, count(*) AS d FROM lineitem GROUP BY l_orderkey) GROUP BY d), b(rho) AS (VALUES (0.25::DOUBLE), (0.3::DOUBLE), (0.35::DOUBLE)) SELECT CAST(d AS INTEGER) AS d, chains, rho, round(1 + 2 * rho * cos(pi() * d / (d + 1)), 9) AS lmin FROM c, b")
def s_chain_smallest_eigen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Least eigenvalue of the chain over the lines of an order, for every number of lines, with the number of such orders."""
    lengths = _table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").cast("int").alias("d")).groupBy("d").agg(F.count("*").alias("chains"))
    each = lengths.select("d", "chains", F.explode(F.array(*map(F.lit, (0.25, 0.3, 0.35)))).alias("rho"))

    def least(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            found = [round(precision.parameter_space(est.chain_precision(int(d), rho), 5.0, 2.0, 3)["least_eigenvalue"], 9) for d, rho in zip(f["d"], f["rho"], strict=True)]
            yield f.assign(lmin=np.array(found, float))

    return each.mapInPandas(least, "d int, chains long, rho double, lmin double")


# ---- estimation ----------------------------------------------------------

_LAM, _STEPS = 0.02, 200
_SHIP = f"WITH RECURSIVE {sql.ship_weeks()}, {sql.moments(True)}"
_CELLS = "SELECT CAST(j AS INTEGER) AS j, CAST(i AS INTEGER) AS k, round(v, {digits}) + 0.0 AS theta FROM (SELECT j, unnest(range(d)) AS i, unnest(col) AS v FROM theta) WHERE v <> 0"


def planted(spark: SparkSession, sf_dir: str, n: int, d: int, rho: float, gamma: float) -> SampleMatrix:
    """Hash noise coloured so that its precision is the chain with the share gamma of links removed."""
    return matrices.coloured(matrices.planted_noise(spark, sf_dir, n, d), est.chain_precision(d, rho, experiments.removed_links(d, gamma, "")))


def planted_blocks(spark: SparkSession, sf_dir: str, n: int, d: int, size: int, rho: float, blocks: int | None = None) -> SampleMatrix:
    """Hash noise whose graph is ``blocks`` cliques of ``size`` vertices side by side (as many as fit by default), and single vertices."""
    return matrices.coloured(matrices.planted_noise(spark, sf_dir, n, d), np.eye(d) + rho * experiments.planted_cliques(d, size, blocks))


def _standard(x: SampleMatrix) -> SampleMatrix:
    """The matrix in standard units, to go with a correlation."""
    stats = x.cells().groupBy("var_id").agg(F.avg("value").alias("m"), F.stddev_pop("value").alias("sd"))
    return SampleMatrix(x.cells().join(stats, "var_id").select("row_id", "var_id", ((F.col("value") - F.col("m")) / F.col("sd")).alias("value")))


_STANDARD_SQL = "cells AS (SELECT row_id, c.var_id, (value - m) / sd AS value FROM plain c JOIN (SELECT var_id, avg(value) AS m, sqrt(avg(value * value) - avg(value) * avg(value)) AS sd FROM plain GROUP BY var_id) s ON s.var_id = c.var_id)"


def _cells_of(columns: DataFrame, digits: int = 6) -> DataFrame:
    return columns.select("j", F.explode(F.arrays_zip("support", "coef")).alias("c")).select("j", F.col("c.support").alias("k"), _r("c.coef", digits).alias("theta"))


@query("k_nodewise_column", f"{_SHIP}, {sql.regressions(400, _LAM)} {_CELLS.format(digits=6)}")
def k_nodewise_column(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = moments.covariance(matrices.ship_weeks(spark, sf_dir), scale=True)
    return _cells_of(precision.fit_columns(spark, m, _LAM))


@query("k_nodewise_steps", f"{_SHIP}, {sql.regressions(_STEPS, _LAM)} {_CELLS.format(digits=6)}")
def k_nodewise_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same by a fixed number of proximal steps."""
    m = moments.covariance(matrices.ship_weeks(spark, sf_dir), scale=True)
    return _cells_of(precision.fit_columns(spark, m, _LAM, solver="ista", tol=0.0, max_iter=_STEPS))


@query("k_nodewise_two_variables", f"WITH {sql.ship_weeks()}, {sql.moments(True)} SELECT j, k, round(sign(s) * greatest(abs(s) - {_LAM!r}, 0), 6) + 0.0 AS b FROM cov WHERE j < k")
def k_nodewise_two_variables(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two standard variables: the regression is the soft-thresholded correlation."""
    m = moments.covariance(matrices.ship_weeks(spark, sf_dir), scale=True)
    rows = []
    for j in range(m.d):
        for k in range(j + 1, m.d):
            b, _ = est.lasso_columns(m.cov[np.ix_([j, k], [j, k])], np.array([1]), _LAM)
            rows.append((j, k, round(float(b[0, 0]), 6) + 0.0))
    return spark.createDataFrame(rows, "j int, k int, b double")


@query("k_nodewise_wide", f"WITH RECURSIVE {sql.EMBEDDING}, {sql.moments()}, {sql.regressions(300, 0.001)} {_CELLS.format(digits=3)}")
def k_nodewise_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The column layout, which never forms the covariance."""
    x = matrices.embedding_rows(spark, sf_dir)
    return _cells_of(precision.fit_columns_wide(x, 0.001, list(range(x.d))), 3)


@query("k_lambda_cv_scores", f"WITH RECURSIVE {sql.ship_weeks()}, {sql.cross_validation(10, 50, 200, True)} SELECT round(lam, 9) AS lambda, fold, round(mse, 5) AS mse FROM scores")
def k_lambda_cv_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    grams = connectivity.standardized(moments.fold_grams(matrices.ship_weeks(spark, sf_dir), 10))
    lams = precision.lambda_grid(moments.combined(grams).cov, 0)
    scores = precision.cv_scores(grams, 0, lams)
    return spark.createDataFrame([(round(float(lams[i]), 9), f, round(float(scores[f, i]), 5)) for f in range(len(grams)) for i in range(len(lams))], "lambda double, fold int, mse double")


@query("k_lambda_cv_pick", f"WITH RECURSIVE {sql.planted(400, 40, 0.3, 0.5)}, {sql.cross_validation(steps=200)} SELECT round(lam, 8) AS lambda FROM pick")
def k_lambda_cv_pick(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _scalar(spark, "lambda", round(precision.lambda_by_cv(planted(spark, sf_dir, 400, 40, 0.3, 0.5)), 8), "double")


_N, _D, _PEN = 400, 30, 0.1
_FIT = f"WITH RECURSIVE {sql.planted(_N, _D, 0.35, 0.3)}, {sql.moments()}, {sql.regressions(300, _PEN)}"


def _fitted(spark: SparkSession, sf_dir: str) -> tuple[SampleMatrix, moments.Moments, DataFrame]:
    x = planted(spark, sf_dir, _N, _D, 0.35, 0.3)
    m = moments.covariance(x)
    return x, m, precision.fit_columns(spark, m, _PEN)


@query("k_degree_estimate", f"{_FIT} SELECT CAST(j AS INTEGER) AS j, CAST(len(list_filter(col, lambda v: v <> 0)) AS INTEGER) AS s_hat FROM theta")
def k_degree_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fitted(spark, sf_dir)[2].select("j", F.size("support").alias("s_hat"))


@query("k_debiased_entries", f"{_FIT}, {sql.DEBIASED} SELECT CAST(j AS INTEGER) AS j, CAST(k AS INTEGER) AS k, round(theta, 6) + 0.0 AS theta, round(theta_debiased, 6) + 0.0 AS theta_debiased FROM deb WHERE j < k")
def k_debiased_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, m, columns = _fitted(spark, sf_dir)
    return precision.debiased_entries(columns, m).select("j", "k", _r("theta").alias("theta"), _r("theta_debiased").alias("theta_debiased"))


@query("k_debiased_symmetric", f"{_FIT}, {sql.DEBIASED} SELECT CAST(a.j AS INTEGER) AS j, CAST(a.k AS INTEGER) AS k, round((a.theta_debiased + b.theta_debiased) / 2, 6) + 0.0 AS mean, round(CASE WHEN abs(a.theta_debiased) <= abs(b.theta_debiased) THEN a.theta_debiased ELSE b.theta_debiased END, 6) + 0.0 AS least FROM deb a JOIN deb b ON a.j = b.k AND a.k = b.j WHERE a.j < a.k")
def k_debiased_symmetric(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, m, columns = _fitted(spark, sf_dir)
    parts = [precision.debiased_entries(columns, m, symmetrize=rule).select("j", "k", _r("theta_debiased").alias(name)) for rule, name in (("mean", "mean"), ("min", "least"))]
    return parts[0].join(parts[1], ["j", "k"])


_TAU = 0.05


@query("k_screen_edges_tau", f"{_FIT}, {sql.DEBIASED} SELECT CAST(j AS INTEGER) AS j, CAST(k AS INTEGER) AS k FROM deb WHERE theta <> 0 AND abs(theta_debiased) >= {_TAU!r}")
def k_screen_edges_tau(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, m, columns = _fitted(spark, sf_dir)
    ids = spark.range(m.d).select(F.col("id").cast("int").alias("j"))
    pairs = ids.select("j", F.explode(F.sequence(F.lit(0), F.lit(m.d - 1))).alias("k")).where("j <> k")
    return precision.debiased_entries(columns, m, pairs).where((F.col("theta") != 0) & (F.abs("theta_debiased") >= _TAU)).select("j", "k")


_ALPHAS = (0.05, 0.25)


@query("k_multiplier_quantile", f"{_FIT}, {sql.DEBIASED}, {sql.quantile(0.05, 200)} SELECT engine, alpha, round(c, 6) AS c FROM (VALUES ('broadcast'), ('rows')) e(engine), (SELECT 0.05::DOUBLE AS alpha, quantile_cont(stat, 0.95) AS c FROM tops UNION ALL SELECT 0.25, quantile_cont(stat, 0.75) FROM tops)")
def k_multiplier_quantile(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, m, columns = _fitted(spark, sf_dir)
    fitted = precision.dense_columns(columns, m.d)
    rows = [(engine, alpha, round(precision.multiplier_quantile(x, columns, m, None, alpha, 200, engine=engine, fitted=fitted), 6)) for engine in ("broadcast", "rows") for alpha in _ALPHAS]
    return spark.createDataFrame(rows, "engine string, alpha double, c double")


@query("k_fwer_edges", f"{_FIT}, {sql.DEBIASED}, {sql.quantile(0.05, 300)} SELECT CAST(j AS INTEGER) AS j, CAST(k AS INTEGER) AS k, round(theta_debiased, 6) + 0.0 AS theta_debiased FROM deb, bound WHERE j < k AND sqrt(n) * abs(theta_debiased) > c")
def k_fwer_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, m, columns = _fitted(spark, sf_dir)
    return precision.select_edges(x, m, columns, None, 0.05, reps=300).select("j", "k", _r("theta_debiased").alias("theta_debiased"))


_P_SQL = """
zt AS (SELECT d.j, d.k, d.theta_debiased, sqrt({n}.0) * d.theta_debiased / sqrt(a.col[a.j + 1] * b.col[b.j + 1] + d.theta * d.theta) AS z FROM deb d JOIN theta a ON a.j = d.j JOIN theta b ON b.j = d.k WHERE d.j < d.k),
pt AS (SELECT *, 1 / (1 + 0.3275911 * abs(z) / sqrt(2.0)) AS t FROM zt),
pv AS (SELECT j, k, theta_debiased, least(1.0, t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429)))) * exp(-z * z / 2)) AS p FROM pt),
rk AS (SELECT *, row_number() OVER (ORDER BY p, j, k) AS r, count(*) OVER () AS m FROM pv)"""


@query("k_fdr_edges", f"{_FIT}, {sql.DEBIASED}, {_P_SQL.format(n=_N)} SELECT CAST(j AS INTEGER) AS j, CAST(k AS INTEGER) AS k, round(theta_debiased, 6) + 0.0 AS theta_debiased, round(p, 9) + 0.0 AS p FROM rk WHERE r <= (SELECT max(r) FROM rk WHERE p <= 0.1 * r / m)")
def k_fdr_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, m, columns = _fitted(spark, sf_dir)
    return precision.select_edges_fdr(precision.debiased_entries(columns, m), columns, m.n, 0.1).select("j", "k", _r("theta_debiased").alias("theta_debiased"), _r("p", 9).alias("p"))


@query("k_min_signal", f"{_FIT} SELECT CAST(j AS INTEGER) AS j, round(min(abs(v)) FILTER (i <> j AND v <> 0), 6) AS least FROM (SELECT j, unnest(range(d)) AS i, unnest(col) AS v FROM theta) GROUP BY j HAVING count(*) FILTER (i <> j AND v <> 0) > 0")
def k_min_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Least non-zero entry of each fitted column, off the diagonal."""
    _, _, columns = _fitted(spark, sf_dir)
    return _cells_of(columns, 12).where("j <> k").groupBy("j").agg(F.round(F.min(F.abs("theta")), 6).alias("least"))


@query("k_estimation_error", f"{_FIT}, kept AS (SELECT i FROM links WHERE c <> 0), gap AS (SELECT j, i, abs(v - CASE WHEN i = j THEN 1.0 WHEN least(i, j) IN (SELECT i FROM kept) AND abs(i - j) = 1 THEN 0.35 ELSE 0.0 END) AS g FROM (SELECT j, unnest(range(d)) AS i, unnest(col) AS v FROM theta)) SELECT round(max(g), 6) AS max, round((SELECT max(t) FROM (SELECT sum(g) AS t FROM gap GROUP BY j)), 6) AS l1 FROM gap")
def k_estimation_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest entry and largest column sum of the difference from the truth."""
    _, m, columns = _fitted(spark, sf_dir)
    got = metrics.estimation_error(precision.dense_columns(columns, m.d)[1], est.chain_precision(_D, 0.35, experiments.removed_links(_D, 0.3, "")))
    return spark.createDataFrame([(round(got["max"], 6), round(got["l1"], 6))], "max double, l1 double")


@query("k_edge_confusion", f"{_FIT}, {sql.DEBIASED}, {sql.quantile(0.05, 300)}, t AS (SELECT i AS u, i + 1 AS v FROM links WHERE c <> 0), h AS (SELECT count(*) AS hits FROM screened WHERE (u, v) IN (SELECT u, v FROM t)), s AS (SELECT count(*) AS selected FROM screened) SELECT (SELECT count(*) FROM t) AS true_edges, selected, hits, selected - hits AS false_edges, round(hits / selected, 9) AS precision, round(hits / (SELECT count(*) FROM t), 9) AS recall, round((selected - hits) / selected, 9) AS false_share FROM h, s")
def k_edge_confusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selected edges of the planted chain against its true ones."""
    x, m, columns = _fitted(spark, sf_dir)
    found = precision.select_edges(x, m, columns, None, 0.05, reps=300).select(F.col("j").cast("long").alias("u"), F.col("k").cast("long").alias("v"))
    gone = set(experiments.removed_links(_D, 0.3, "").tolist())
    truth = spark.createDataFrame([(i, i + 1) for i in range(_D - 1) if i not in gone], "u long, v long")
    got = metrics.edge_confusion(found, truth)
    return got.select("true_edges", "selected", "hits", "false_edges", *[F.round(c, 9).alias(c) for c in ("precision", "recall", "false_share")])


@query("k_symmetrize", f"{_FIT}, cellv AS (SELECT j, unnest(range(d)) AS i, unnest(col) AS v FROM theta), pr AS (SELECT least(j, i) AS j, greatest(j, i) AS k, v FROM cellv WHERE i <> j AND v <> 0), g AS (SELECT j, k, count(*) AS n, arg_max(v, abs(v)) AS big, arg_min(v, abs(v)) AS small, sum(v) AS total FROM pr GROUP BY j, k) SELECT CAST(j AS INTEGER) AS j, CAST(k AS INTEGER) AS k, round(big, 6) + 0.0 AS either, round(CASE WHEN n > 1 THEN small ELSE 0 END, 6) + 0.0 AS both, round(total / 2, 6) + 0.0 AS mean FROM g")
def k_symmetrize(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three ways to make the estimate symmetric."""
    cells = _cells_of(_fitted(spark, sf_dir)[2], 15).withColumnRenamed("theta", "value")
    either, both, mean = (g.symmetrize(cells, rule).select("j", "k", _r("value").alias(name)) for rule, name in (("or", "either"), ("and", "both"), ("mean", "mean")))
    return either.join(both, ["j", "k"]).join(mean, ["j", "k"])


#: Penalty of the three-variable programmes over the return flags.
_THREE = 0.02
_R3 = f"WITH RECURSIVE {sql.RETURN_WEEKS}, {sql.moments(True)}"


_CLIME_3 = f"""{_R3}, srow AS (SELECT j, list(s ORDER BY k) AS row FROM cov GROUP BY j), smat AS MATERIALIZED (SELECT list(row ORDER BY j) AS s, 0.9 / max(list_sum(list_transform(row, lambda v: abs(v)))) AS step FROM srow),
walk AS (SELECT j, 0 AS t, [0.0, 0.0, 0.0]::DOUBLE[] AS x, [0.0, 0.0, 0.0]::DOUBLE[] AS bar, [0.0, 0.0, 0.0]::DOUBLE[] AS y FROM srow
  UNION ALL SELECT j, t + 1, xn, list_transform(range(3), lambda i: 2 * xn[i + 1] - x[i + 1]), yn FROM (
    SELECT j, t, x, yn, list_transform(range(3), lambda i: sign(x[i + 1] - step * list_dot_product(s[i + 1], yn)) * greatest(abs(x[i + 1] - step * list_dot_product(s[i + 1], yn)) - step, 0)) AS xn FROM (
      SELECT w.j, w.t, w.x, m.s, m.step, list_transform(range(3), lambda i: sign(w.y[i + 1] + m.step * (list_dot_product(m.s[i + 1], w.bar) - CASE WHEN i = w.j THEN 1 ELSE 0 END)) * greatest(abs(w.y[i + 1] + m.step * (list_dot_product(m.s[i + 1], w.bar) - CASE WHEN i = w.j THEN 1 ELSE 0 END)) - m.step * {_THREE}, 0)) AS yn FROM walk w, smat m WHERE w.t < 6000))),
entries AS (SELECT CAST(j AS INTEGER) AS j, CAST(i AS INTEGER) AS k, v FROM (SELECT j, unnest(range(3)) AS i, unnest(x) AS v FROM walk WHERE t = 6000) WHERE abs(v) > 1e-6)"""


@query("k_clime_column", f"{_CLIME_3} SELECT j, k, round(v, 5) + 0.0 AS theta FROM entries")
def k_clime_column(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns of least l1 norm; the SQL walks to the saddle point of the same programme."""
    m = moments.covariance(matrices.return_weeks(spark, sf_dir), scale=True)
    return _cells_of(precision.fit_columns(spark, m, _THREE, estimator="clime"), 5)


_GLASSO_3 = f"""{_R3}, s AS (SELECT max(s) FILTER (j = 0 AND k = 1) AS s1, max(s) FILTER (j = 0 AND k = 2) AS s2, max(s) FILTER (j = 1 AND k = 2) AS s3 FROM cov),
walk AS (SELECT 0 AS t, 1.0::DOUBLE AS a, 1.0::DOUBLE AS b, 1.0::DOUBLE AS c, 0.0::DOUBLE AS p, 0.0::DOUBLE AS q, 0.0::DOUBLE AS r UNION ALL
  SELECT t + 1, a - 0.05 * (1 - (b * c - r * r) / det), b - 0.05 * (1 - (a * c - q * q) / det), c - 0.05 * (1 - (a * b - p * p) / det), sign(p1) * greatest(abs(p1) - 0.05 * {_THREE}, 0), sign(q1) * greatest(abs(q1) - 0.05 * {_THREE}, 0), sign(r1) * greatest(abs(r1) - 0.05 * {_THREE}, 0)
  FROM (SELECT *, p - 0.05 * (s1 - (q * r - p * c) / det) AS p1, q - 0.05 * (s2 - (p * r - q * b) / det) AS q1, r - 0.05 * (s3 - (p * q - r * a) / det) AS r1 FROM (SELECT *, a * (b * c - r * r) - p * (p * c - r * q) + q * (p * r - b * q) AS det FROM walk, s WHERE t < 6000))),
f AS (SELECT * FROM walk WHERE t = 6000), entries AS (SELECT j, k, v FROM (SELECT unnest([0, 1, 2, 0, 1, 0, 2, 1, 2]) AS j, unnest([0, 1, 2, 1, 0, 2, 0, 2, 1]) AS k, unnest([a, b, c, p, p, q, q, r, r]) AS v FROM f) WHERE abs(v) > 1e-6)"""


@query("k_graphical_lasso", f"{_GLASSO_3} SELECT j, k, round(v, 5) + 0.0 AS theta FROM entries")
def k_graphical_lasso(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three variables; the SQL takes proximal gradient steps with the inverse in closed form."""
    m = moments.covariance(matrices.return_weeks(spark, sf_dir), scale=True)
    return _cells_of(precision.fit_columns(spark, m, _THREE, estimator="glasso"), 5)


_BINARY = (8, 0.05, 2000)
_LOGISTIC = f"""WITH RECURSIVE tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents WHERE lang = 'en'), tf AS (SELECT doc_id, term, count(*) AS n FROM tok GROUP BY ALL),
top AS (SELECT term, CAST(row_number() OVER (ORDER BY count(*) DESC, term) - 1 AS INTEGER) AS var_id FROM tf GROUP BY term QUALIFY row_number() OVER (ORDER BY count(*) DESC, term) <= {_BINARY[0]}),
bits AS (SELECT doc_id, list(CASE WHEN n IS NULL THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END ORDER BY var_id) AS x FROM (SELECT d.doc_id, t.var_id, tf.n FROM (SELECT DISTINCT doc_id FROM tf) d CROSS JOIN top t LEFT JOIN tf ON tf.doc_id = d.doc_id AND tf.term = t.term) GROUP BY doc_id),
kinds AS MATERIALIZED (SELECT x, count(*) AS w FROM bits GROUP BY x), pool AS MATERIALIZED (SELECT list({{'x': x, 'w': w}} ORDER BY x) AS rows, sum(w) AS n, 4.0 / {_BINARY[0] + 1} AS step FROM kinds),
walk AS (SELECT CAST(j AS INTEGER) AS j, 0 AS t, list_transform(range({_BINARY[0]}), lambda i: 0.0::DOUBLE) AS b, 0.0::DOUBLE AS c FROM range({_BINARY[0]}) r(j) UNION ALL
  SELECT j, t + 1, list_transform(range({_BINARY[0]}), lambda i: CASE WHEN i = j THEN 0.0::DOUBLE ELSE sign(b[i + 1] - step * list_dot_product(gap, list_transform(rows, lambda e: e.x[i + 1])) / n) * greatest(abs(b[i + 1] - step * list_dot_product(gap, list_transform(rows, lambda e: e.x[i + 1])) / n) - step * {_BINARY[1]}, 0) END), c - step * list_sum(gap) / n
  FROM (SELECT w.j, w.t, w.b, w.c, p.step, p.rows, p.n, list_transform(p.rows, lambda e: e.w * (1 / (1 + exp(-list_dot_product(e.x, w.b) - w.c)) - e.x[w.j + 1])) AS gap FROM walk w, pool p WHERE w.t < {_BINARY[2]} * 5)),
fit AS (SELECT j, b FROM walk WHERE t = {_BINARY[2]} * 5) SELECT j, CAST(i AS INTEGER) AS k, round(v, 3) + 0.0 AS theta FROM (SELECT j, unnest(range({_BINARY[0]})) AS i, unnest(b) AS v FROM fit) WHERE abs(v) > 1e-3"""


@query("k_binary_neighbourhoods", _LOGISTIC)
def k_binary_neighbourhoods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Presence of the most frequent English terms, each regressed on the others."""
    cells = matrices.document_terms(spark, sf_dir, d=_BINARY[0]).cells().withColumn("value", (F.col("value") > 0).cast("double"))
    return _cells_of(precision.fit_columns_binary(spark, SampleMatrix(cells), _BINARY[1]), 6).where("abs(theta) > 1e-3").select("j", "k", _r("theta", 3).alias("theta"))


# ---- graphs --------------------------------------------------------------

_SIZES_SQL = "SELECT component, count(*) AS size FROM home GROUP BY component"


def _component_query(build: Callable[[SparkSession, str], tuple[DataFrame, DataFrame]]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges, vertices = build(spark, sf_dir)
        return g.components(edges, vertices).groupBy("component").agg(F.count("*").alias("size"))

    return run


for _name, _build, _sql in (
    ("geo", graphs.geo_tree, sql.GEO),
    ("turns", graphs.turn_chain, sql.turn_chain()),
    ("copurchase", lambda s, d: graphs.co_purchase(s, d, 2), sql.co_purchase(2)),
    ("pages", graphs.page_link, sql.PAGES),
):
    query(f"g_components_{_name}", f"WITH RECURSIVE {_sql}, {sql.COMPONENTS} {_SIZES_SQL}")(_component_query(_build))

_DEGREES = f"{sql.BOTH}, deg AS (SELECT u AS v, count(*) AS degree FROM both_ways GROUP BY u)"


@query("g_degree_histogram", f"WITH {sql.co_purchase(1)}, {_DEGREES} SELECT degree, count(*) AS vertices FROM deg GROUP BY degree")
def g_degree_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return g.degree_histogram(graphs.co_purchase(spark, sf_dir, 1)[0])


@query("g_max_degree", f"WITH {sql.co_purchase(1)}, {_DEGREES} SELECT max(degree) AS degree FROM deg")
def g_max_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return g.degrees(graphs.co_purchase(spark, sf_dir, 1)[0]).agg(F.max("degree").alias("degree"))


@query("g_bounded_bfs", f"WITH RECURSIVE {sql.turn_chain()}, {sql.BOTH}, seeds AS (SELECT v FROM vertices), walk AS (SELECT v AS seed, v, 0 AS depth FROM seeds UNION SELECT w.seed, b.v, w.depth + 1 FROM walk w JOIN both_ways b ON w.v = b.u WHERE w.depth < 3) SELECT seed, v, CAST(min(depth) AS INTEGER) AS depth FROM walk GROUP BY seed, v")
def g_bounded_bfs(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges, vertices = graphs.turn_chain(spark, sf_dir)
    return g.bounded_bfs(edges, vertices, max_depth=3)


_TRADE_WEIGHT = 115
_BIPARTITE = "SELECT count(*) = 0 AS is_bipartite FROM step a JOIN step b ON a.root = b.root AND a.v = b.v AND a.parity = 0 AND b.parity = 1 WHERE a.v = a.root"
# for one large component a single start is enough: an odd closed walk at any vertex shows at the start as well
_ONE_START = f"{sql.BOTH}, start AS (SELECT min(v) AS v FROM vertices), step AS (SELECT v, 0 AS parity FROM start UNION SELECT b.v, 1 - s.parity FROM step s JOIN both_ways b ON s.v = b.u)"
_BIPARTITE_ONE = "SELECT count(*) = 0 AS is_bipartite FROM step a JOIN step b ON a.v = b.v AND a.parity = 0 AND b.parity = 1"


def _bipartite_query(build: Callable[[SparkSession, str], tuple[DataFrame, DataFrame]]) -> Query:
    return lambda spark, sf_dir: _scalar(spark, "is_bipartite", g.is_bipartite(build(spark, sf_dir)[0]), "boolean")


query("g_bipartite_geo", f"WITH RECURSIVE {sql.GEO}, {sql.PARITY} {_BIPARTITE}")(_bipartite_query(graphs.geo_tree))
query("g_bipartite_partsupp", f"WITH RECURSIVE {sql.PART_SUPP}, {_ONE_START} {_BIPARTITE_ONE}")(_bipartite_query(graphs.part_supp))
query("g_bipartite_trade", f"WITH RECURSIVE {sql.nation_trade(_TRADE_WEIGHT)}, {sql.PARITY} {_BIPARTITE}")(_bipartite_query(lambda s, d: graphs.nation_trade(s, d, _TRADE_WEIGHT)))


@query("g_two_coloring", f"WITH RECURSIVE {sql.GEO}, {sql.PARITY}, least_root AS (SELECT v, min(root) AS root FROM step GROUP BY v) SELECT s.v, CAST(s.parity AS INTEGER) AS color FROM step s JOIN least_root l ON s.v = l.v AND s.root = l.root")
def g_two_coloring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return g.two_coloring(graphs.geo_tree(spark, sf_dir)[0])


@query("g_kcore", f"""WITH RECURSIVE {sql.nation_trade(_TRADE_WEIGHT)}, start AS (SELECT list([u, v]) AS es FROM edges),
peel AS (SELECT es, 0 AS t FROM start UNION ALL
  SELECT list_filter(es, lambda e: len(list_filter(es, lambda f: f[1] = e[1] OR f[2] = e[1])) >= 3 AND len(list_filter(es, lambda f: f[1] = e[2] OR f[2] = e[2])) >= 3), t + 1 FROM peel WHERE t < 30),
core AS (SELECT unnest(es) AS e FROM peel WHERE t = 30) SELECT e[1] AS u, e[2] AS v FROM core""")
def g_kcore(spark: SparkSession, sf_dir: str) -> DataFrame:
    return g.k_core(graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT)[0], 3)


@query("g_triangles", f"WITH {sql.co_purchase(2)}, t AS (SELECT a.u AS x, a.v AS y, b.v AS z FROM edges a JOIN edges b ON a.v = b.u JOIN edges c ON c.u = a.u AND c.v = b.v) SELECT v, count(*) AS triangles FROM (SELECT x AS v FROM t UNION ALL SELECT y FROM t UNION ALL SELECT z FROM t) GROUP BY v")
def g_triangles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return g.triangles(graphs.co_purchase(spark, sf_dir, 2)[0])


_TRADE_CLIQUES = f"WITH RECURSIVE {sql.nation_trade(_TRADE_WEIGHT)}, {sql.cliques()}"
_MAXIMAL = "maximal AS (SELECT f.clique, f.size FROM found f WHERE NOT EXISTS (SELECT 1 FROM found h WHERE h.size = f.size + 1 AND list_has_all(h.clique, f.clique)))"


@query("g_max_clique_trade", f"{_TRADE_CLIQUES} SELECT CAST(max(size) AS INTEGER) AS size FROM found")
def g_max_clique_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _scalar(spark, "size", len(subgraph.max_clique(graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT)[0])), "int")


@query("g_maximal_cliques", f"{_TRADE_CLIQUES}, {_MAXIMAL} SELECT array_to_string(clique, ',') AS clique FROM maximal")
def g_maximal_cliques(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.maximal_cliques(graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT)[0]).select(F.array_join(F.sort_array("clique"), ",").alias("clique"))


_CHROMATIC = ("star", "two_triangles", "ring5", "ring6", "path5", "complete4")
_ASSIGN = "assign AS (SELECT k, a, b, c, d, e, f FROM range(1, 5) kk(k), range(4) ta(a), range(4) tb(b), range(4) tc(c), range(4) td(d), range(4) te(e), range(4) tf(f) WHERE greatest(a, b, c, d, e, f) < k)"


@query(
    "g_chromatic_gadgets",
    f"WITH {sql.GADGET_ROWS}, {_ASSIGN}, {', '.join(f'ok_{n} AS (SELECT min(k) AS chi FROM assign WHERE ' + ' AND '.join(f'{chr(97 + u)} <> {chr(97 + v)}' for u, v in graphs.GADGETS[n][1]) + ')' for n in _CHROMATIC)} "
    + " UNION ALL ".join(f"SELECT '{n}' AS graph, CAST(chi AS INTEGER) AS chi FROM ok_{n}" for n in _CHROMATIC),
)
def g_chromatic_gadgets(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges, vertices = graphs.gadgets(spark)
    rows = [(n, subgraph.chromatic_number(edges.where(F.col("graph") == n).select("u", "v"), vertices.where(F.col("graph") == n).select("v"))) for n in _CHROMATIC]
    return spark.createDataFrame(rows, "graph string, chi int")


_TREE = """WITH RECURSIVE w AS (SELECT CAST(least(c_nationkey, s_nationkey) AS BIGINT) AS u, CAST(greatest(c_nationkey, s_nationkey) AS BIGINT) AS v, count(*) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY ALL),
o AS (SELECT u, v, w, row_number() OVER (ORDER BY w DESC, u, v) AS r FROM w), ids AS (SELECT list_distinct(list_concat(list(u), list(v))) AS ids FROM w),
run AS (SELECT 0 AS r, map_from_entries(list_transform(ids, lambda x: {'k': x, 'v': x})) AS home, 0::BIGINT AS weight, 0 AS edges FROM ids
  UNION ALL SELECT r, CASE WHEN a = b THEN home ELSE map_from_entries(list_transform(map_entries(home), lambda e: {'k': e.key, 'v': CASE WHEN e.value = b THEN a ELSE e.value END})) END, weight + CASE WHEN a = b THEN 0 ELSE w END, edges + CASE WHEN a = b THEN 0 ELSE 1 END
  FROM (SELECT o.r, o.w, run.home, run.weight, run.edges, run.home[o.u] AS a, run.home[o.v] AS b FROM run JOIN o ON o.r = run.r + 1))
SELECT weight, edges FROM run ORDER BY r DESC LIMIT 1"""


@query("g_max_spanning_tree_weight", _TREE)
def g_max_spanning_tree_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, supplier = _table(spark, sf_dir, "lineitem"), _table(spark, sf_dir, "supplier")
    orders, customer = _table(spark, sf_dir, "orders"), _table(spark, sf_dir, "customer")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    w = joined.where("c_nationkey <> s_nationkey").groupBy(F.least("c_nationkey", "s_nationkey").cast("long").alias("u"), F.greatest("c_nationkey", "s_nationkey").cast("long").alias("v")).agg(F.count("*").alias("w"))
    return g.max_spanning_tree(w).agg(F.sum("w").alias("weight"), F.count("*").alias("edges"))


@query("g_induced_sample", f"WITH {sql.co_purchase(1)} SELECT u, v FROM edges WHERE u IN {sql.hash_sample('vertices', 200, 0, 'induced')} AND v IN {sql.hash_sample('vertices', 200, 0, 'induced')}")
def g_induced_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges, vertices = graphs.co_purchase(spark, sf_dir, 1)
    return subgraph.sampled_graph(edges, vertices, 200, 0, "induced")[0]


# ---- distances -----------------------------------------------------------

_S, _PAIR = 64, (2, 3)
_TWO = f"WITH {sql.co_purchase(2).replace('edges AS', 'e1 AS').replace('FROM edges', 'FROM e1')}, e2 AS (SELECT CAST(a.l_partkey AS BIGINT) AS u, CAST(b.l_partkey AS BIGINT) AS v FROM lines a JOIN lines b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY ALL HAVING count(*) >= 3), size AS (SELECT count(*) AS d FROM part)"
_DIFF = "diff AS (SELECT count(*) AS n FROM ((SELECT * FROM e1 EXCEPT SELECT * FROM e2) UNION ALL (SELECT * FROM e2 EXCEPT SELECT * FROM e1)))"


def _slots_sql(e: str, name: str) -> str:
    return f"{name} AS (SELECT u AS v, row_number() OVER (PARTITION BY u ORDER BY v) AS slot, v AS nbr FROM (SELECT u, v FROM {e} UNION ALL SELECT v, u FROM {e}))"


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, int]:
    return graphs.co_purchase(spark, sf_dir, _PAIR[0])[0], graphs.co_purchase(spark, sf_dir, _PAIR[1])[0], _table(spark, sf_dir, "part").count()


_DISTANCE_SQL = {
    "slot": f"{_TWO}, {_slots_sql('e1', 's1')}, {_slots_sql('e2', 's2')} SELECT round(count(*) / ({_S} * (SELECT d FROM size))::DOUBLE, 9) AS dist FROM s1 FULL JOIN s2 ON s1.v = s2.v AND s1.slot = s2.slot WHERE s1.nbr IS DISTINCT FROM s2.nbr",
    "slot_min": f"{_TWO}, b1 AS (SELECT u, v FROM e1 UNION ALL SELECT v, u FROM e1), b2 AS (SELECT u, v FROM e2 UNION ALL SELECT v, u FROM e2), g1 AS (SELECT u, count(*) AS n FROM b1 GROUP BY u), g2 AS (SELECT u, count(*) AS n FROM b2 GROUP BY u), c AS (SELECT b1.u, count(*) AS n FROM b1 JOIN b2 USING (u, v) GROUP BY b1.u) SELECT round(sum(greatest(coalesce(g1.n, 0), coalesce(g2.n, 0)) - coalesce(c.n, 0)) / ({_S} * (SELECT d FROM size))::DOUBLE, 9) AS dist FROM g1 FULL JOIN g2 ON g1.u = g2.u LEFT JOIN c ON c.u = coalesce(g1.u, g2.u)",
    "edge": f"{_TWO}, {_DIFF} SELECT round(2 * n / ({_S} * d)::DOUBLE, 9) AS dist FROM diff, size",
    "dense": f"{_TWO}, {_DIFF} SELECT round(2 * n / (d * d)::DOUBLE, 9) AS dist FROM diff, size",
}
for _form, _key in (("slot", "d_slot_distance"), ("slot_min", "d_slot_min"), ("edge", "d_edge_diff"), ("dense", "d_dense")):

    def _distance(spark: SparkSession, sf_dir: str, form: str = _form) -> DataFrame:
        e1, e2, d = _two(spark, sf_dir)
        return distance.graph_distance(e1, e2, _S, d, form).select(F.round("dist", 9).alias("dist"))

    query(_key, _DISTANCE_SQL[_form])(_distance)


@query("d_to_connected", f"WITH RECURSIVE {sql.turn_chain()}, {sql.COMPONENTS} SELECT count(DISTINCT component) AS components, round(2 * (count(DISTINCT component) - 1) / (2 * count(*))::DOUBLE, 9) AS dist_lb FROM home")
def d_to_connected(spark: SparkSession, sf_dir: str) -> DataFrame:
    return distance.to_connected(*graphs.turn_chain(spark, sf_dir), 2).select("components", F.round("dist_lb", 9).alias("dist_lb"))


_REGIONS = """places AS (SELECT r_name AS region, n_nationkey AS k, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - 1 AS i, count(*) OVER (PARTITION BY n_regionkey) AS n FROM nation JOIN region ON n_regionkey = r_regionkey),
inner_trade AS (SELECT p.region, p.i AS a, q.i AS b FROM trade JOIN places p ON p.k = trade.a JOIN places q ON q.k = trade.b AND q.region = p.region)"""


def _properties_sql() -> str:
    """Every colouring with two colours, and every vertex set of half the size, of the nations of each region."""
    return f"""WITH {sql.TRADE_LINES}, {_REGIONS}, busy AS ({sql.busy_pairs('inner_trade', 'region')}), sizes AS (SELECT DISTINCT region AS graph, CAST(n AS INTEGER) AS n FROM places), masks AS (SELECT graph, n, unnest(range(CAST(1 << n AS BIGINT))) AS m FROM sizes),
clash AS (SELECT k.graph, k.m, count(g.u) FILTER (((k.m >> g.u) & 1) = ((k.m >> g.v) & 1)) AS bad, count(g.u) FILTER (((k.m >> g.u) & 1) = 1 AND ((k.m >> g.v) & 1) = 1) AS inside FROM masks k LEFT JOIN busy g ON g.region = k.graph GROUP BY ALL),
both_ AS (SELECT c.*, k.n, CAST(ceil(0.5 * k.n) AS INTEGER) AS size, bit_count(c.m) AS picked FROM clash c JOIN masks k ON k.graph = c.graph AND k.m = c.m)
SELECT graph, CAST(min(bad) AS INTEGER) AS recolor_low, CAST(min(bad) AS INTEGER) AS recolor_high, CAST(min(size * (size - 1) // 2 - inside) FILTER (picked = size) AS INTEGER) AS clique_low, CAST(min(size * (size - 1) // 2 - inside) FILTER (picked = size) AS INTEGER) AS clique_high FROM both_ GROUP BY graph"""


@query("d_to_properties", _properties_sql())
def d_to_properties(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges to delete for two colours and to add for half a clique, in the graph of the busy trades inside each region."""
    nation, region = _table(spark, sf_dir, "nation"), _table(spark, sf_dir, "region")
    places = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("r_name").alias("graph"), "n_nationkey")
    end = lambda name: F.broadcast(places.select(F.col("graph").alias(f"graph_{name}"), F.col("n_nationkey").alias(name)))
    lines = graphs.trade_lines(spark, sf_dir).join(end("a"), "a").join(end("b"), "b").where("graph_a = graph_b").select(F.col("graph_a").alias("graph"), "a", "b")
    edges = graphs.busy_pairs(lines, "graph").select("graph", F.col("u").alias("n_nationkey"), "v")

    def bounds(rows: pd.DataFrame) -> pd.DataFrame:
        vertices, es = sorted({int(v) for v in rows["n_nationkey"]}), [(int(u), int(v)) for u, v in zip(rows["n_nationkey"], rows["v"], strict=True) if v >= 0]
        return pd.DataFrame([(rows["graph"].iloc[0], *distance.to_k_colorable(es, vertices, 2), *distance.to_clique_density(es, vertices, 0.5))])

    whole = places.join(edges, ["graph", "n_nationkey"], "left").select("graph", "n_nationkey", F.coalesce("v", F.lit(-1)).alias("v"))
    return whole.groupBy("graph").applyInPandas(bounds, "graph string, recolor_low int, recolor_high int, clique_low int, clique_high int")


@query("d_to_class", f"WITH {sql.TRADE_LINES}, own AS ({sql.busy_pairs('trade')}), m AS ({sql.busy_pairs('trade', 'segment')}), c AS (SELECT segment, count(*) AS t, count(*) FILTER ((u, v) IN (SELECT u, v FROM own)) AS c FROM m GROUP BY segment) SELECT min(((SELECT count(*) FROM own) + t - 2 * c) * 2 / (24 * 25)::DOUBLE) AS dist FROM c")
def d_to_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From the graph of the busy trades between nations to the class of those of each market segment."""
    lines = graphs.trade_lines(spark, sf_dir)
    return distance.to_class(graphs.busy_pairs(lines), graphs.busy_pairs(lines, "segment").withColumnRenamed("segment", "member"), 24, 25)


# ---- tests on known graphs -----------------------------------------------


def _sketch_graph_sql(graph: str, s: int) -> str:
    """Component sizes against the seeds of each level; epsilon = 2 / (s d)."""
    level_of = "least(ceil(ln(4 * d)), d)"
    parts = []
    for i in range(1, 13):
        u = _u_duck(f"level{i}")
        parts.append(f"SELECT {i} AS level, min(size) FILTER (r <= m AND size < least({2**i}, d)) AS size FROM (SELECT z.size, n.d, least(ceil(32 * ln(8 / (2.0 / d)) / ({2**i} * (2.0 / d))), d) AS m, row_number() OVER (ORDER BY {u}, v) AS r FROM sizes z, n WHERE {i} <= {level_of})")
    return f"""WITH RECURSIVE {graph}, {sql.COMPONENTS}, sizes AS (SELECT v, count(*) OVER (PARTITION BY component) AS size FROM home), n AS (SELECT count(*) AS d FROM home),
hits AS ({' UNION ALL '.join(parts)}), first AS (SELECT min(level) AS level FROM hits WHERE size IS NOT NULL)
SELECT CASE WHEN level IS NULL THEN 'REJECT' ELSE 'ACCEPT' END AS decision, CAST(level AS INTEGER) AS level_hit, CAST(coalesce((SELECT size FROM hits h WHERE h.level = first.level), 0) AS DOUBLE) AS statistic FROM first"""


def _sketch_graph(build: Callable[[SparkSession, str], tuple[DataFrame, DataFrame]], s: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges, vertices = build(spark, sf_dir)
        d = vertices.count()
        return connectivity.sketch_test_graph(edges, vertices, s, fm.epsilon_default(s, d)).select("decision", "level_hit", "statistic")

    return run


query("c_sketch_connectivity_geo", _sketch_graph_sql(sql.GEO, 10))(_sketch_graph(graphs.geo_tree, 10))
query("c_sketch_connectivity_turns", _sketch_graph_sql(sql.turn_chain(), 2))(_sketch_graph(graphs.turn_chain, 2))
query("c_sketch_connectivity_turn_links", _sketch_graph_sql(sql.turn_chain(0.05), 2))(_sketch_graph(lambda s, d: graphs.turn_chain(s, d, 0.05), 2))
query("c_sketch_connectivity_copurchase", _sketch_graph_sql(sql.co_purchase(2), 64))(_sketch_graph(lambda s, d: graphs.co_purchase(s, d, 2), 64))


@query("c_direct_connectivity_turns", f"WITH RECURSIVE {sql.turn_chain()}, {sql.COMPONENTS} SELECT CASE WHEN count(DISTINCT component) <= 1 THEN 'REJECT' ELSE 'ACCEPT' END AS decision, CAST(count(DISTINCT component) AS DOUBLE) AS statistic FROM home")
def c_direct_connectivity_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.direct_connectivity_graph(*graphs.turn_chain(spark, sf_dir)).select("decision", "statistic")


def _two_colour_sample(graph: str, m: int, size: str) -> str:
    return f"WITH RECURSIVE {graph}, sample AS {sql.hash_sample('vertices', m, 0, 'coloring')}, sub AS (SELECT u, v FROM edges WHERE u IN (SELECT v FROM sample) AND v IN (SELECT v FROM sample)), both_ways AS (SELECT u, v FROM sub UNION ALL SELECT v, u FROM sub), step AS (SELECT v AS root, v, 0 AS parity FROM sample UNION SELECT s.root, b.v, 1 - s.parity FROM step s JOIN both_ways b ON s.v = b.u) SELECT CASE WHEN count(*) = 0 THEN 'ACCEPT' ELSE 'REJECT' END AS decision, {size} AS m FROM step a JOIN step b ON a.root = b.root AND a.v = b.v AND a.parity = 0 AND b.parity = 1 WHERE a.v = a.root"


@query("b_sketch_bipartite_partsupp", _two_colour_sample(sql.PART_SUPP, 20, "20"))
def b_sketch_bipartite_partsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.sketch_coloring_graph(*graphs.part_supp(spark, sf_dir), k=2, eps=0.5).select("decision", "m")


@query("b_sketch_bipartite_copurchase", _two_colour_sample(sql.co_purchase(1), 150, "150"))
def b_sketch_bipartite_copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.sketch_coloring_graph(*graphs.co_purchase(spark, sf_dir, 1), k=2, eps=0.2).select("decision", "m")


@query("b_direct_bipartite_partsupp", f"WITH RECURSIVE {sql.PART_SUPP}, {_ONE_START} SELECT CASE WHEN count(*) = 0 THEN 'ACCEPT' ELSE 'REJECT' END AS decision FROM step a JOIN step b ON a.v = b.v AND a.parity = 0 AND b.parity = 1")
def b_direct_bipartite_partsupp(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges, _ = graphs.part_supp(spark, sf_dir)
    return _scalar(spark, "decision", "ACCEPT" if subgraph.colorable(edges, 2) else "REJECT", "string")


@query("b_sketch_3color_trade", f"WITH RECURSIVE {sql.nation_trade(_TRADE_WEIGHT)}, screened AS (SELECT u, v FROM edges), {sql.cored(3)} SELECT 25 AS m, CASE WHEN (SELECT count(*) FROM painted WHERE len(colours) = (SELECT count(*) FROM cv)) > 0 THEN 'ACCEPT' ELSE 'REJECT' END AS decision")
def b_sketch_3color_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.sketch_coloring_graph(*graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT), k=3, eps=0.9).select("m", "decision")


_OMEGA = f"WITH RECURSIVE {sql.nation_trade(_TRADE_WEIGHT)}, sample AS {sql.hash_sample('vertices', 25, 0, 'clique')}, sub AS (SELECT u, v FROM edges WHERE u IN (SELECT v FROM sample) AND v IN (SELECT v FROM sample)), {sql.cliques('sub')} SELECT 25 AS m, round(coalesce(max(size), 1) / 25.0, 9)::DOUBLE AS density, CASE WHEN coalesce(max(size), 1) / 25.0 >= 0.3 - 0.05 THEN 'REJECT' ELSE 'ACCEPT' END AS decision FROM found"


@query("q_sketch_clique_trade", _OMEGA)
def q_sketch_clique_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.sketch_clique_graph(*graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT), rho=0.3, eps=0.1).select("m", F.round("statistic", 9).alias("density"), "decision")


@query("q_direct_clique_trade", f"{_TRADE_CLIQUES} SELECT CAST(max(size) AS INTEGER) AS omega, round(max(size) / 25.0, 9)::DOUBLE AS density FROM found")
def q_direct_clique_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges, vertices = graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT)
    omega = len(subgraph.max_clique(edges))
    return spark.createDataFrame([(omega, round(omega / vertices.count(), 9))], "omega int, density double")


@query("q_clique_membership", f"{_TRADE_CLIQUES}, top AS (SELECT clique FROM found WHERE size = (SELECT max(size) FROM found)) SELECT v, count(*) AS n_max_cliques, round(count(*) / (SELECT count(*) FROM top)::DOUBLE, 9) AS share FROM (SELECT unnest(clique) AS v FROM top) GROUP BY v")
def q_clique_membership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subgraph.clique_membership(graphs.nation_trade(spark, sf_dir, _TRADE_WEIGHT)[0]).select("v", "n_max_cliques", F.round("share", 9).alias("share"))


# ---- tests on estimated graphs -------------------------------------------


def flagship(spark: SparkSession, sf_dir: str, n: int = 400, d: int = 100, rho: float = 0.3, gamma: float = 0.5) -> DataFrame:
    """Sketch connectivity on planted chain data."""
    return connectivity.sketch_test(planted(spark, sf_dir, n, d, rho, gamma))


_CHAIN = f"WITH RECURSIVE {sql.planted(400, 100, 0.3, 0.5)}, {sql.moments()}"


def _walk_sql(cells: str, d: int, n: int | str, scale: bool = False, lam: float | None = None, steps: int = 300, edges: str | None = None, extra: str = "") -> str:
    """The connectivity sketch on ``cells``: penalty, columns, neighbours, walks."""
    cv = f"{sql.cross_validation(steps=200, scale=scale)}, " if lam is None else ""
    return f"WITH RECURSIVE {cells}, {cv}{sql.moments(scale)}, {sql.regressions(steps, lam)}{extra}, {sql.directed_walks(d, n, edges=edges)} {sql.WALK_RESULT}"


def _verdict(result: DataFrame) -> DataFrame:
    """Level 0 stands for none."""
    return result.select("decision", F.coalesce("level_hit", F.lit(0)).alias("level_hit"), "statistic")


query("c_sketch_connectivity_planted", _walk_sql(sql.planted(400, 100, 0.3, 0.5), 100, 400))(lambda s, d: _verdict(flagship(s, d)))
query("c_sketch_connectivity_planted_full", _walk_sql(sql.planted(400, 100, 0.3, 0.0), 100, 400))(lambda s, d: _verdict(flagship(s, d, gamma=0.0)))
query("c_sketch_connectivity_embeddings", _walk_sql(sql.EMBEDDING, 64, "(SELECT count(*) FROM embeddings)", True, steps=400))(lambda s, d: _verdict(connectivity.sketch_test(matrices.embedding_rows(s, d), scale=True)))
query("c_sketch_connectivity_ship_week", _walk_sql(sql.ship_weeks(), 25, "(SELECT count(DISTINCT row_id) FROM cells)", True))(lambda s, d: _verdict(connectivity.sketch_test(matrices.ship_weeks(s, d), scale=True)))
query("c_sketch_connectivity_local", _walk_sql(sql.planted(400, 60, 0.3, 0.5), 60, 400))(lambda s, d: _verdict(connectivity.sketch_test(planted(s, d, 400, 60, 0.3, 0.5), engine="local")))
_TAU_60 = "0.5 * sqrt(ln(60) / 400.0)"
# as printed: all bias-removed entries, walks grown to the last leaf; and entries of the support only
query("c_sketch_connectivity_printed", _walk_sql(sql.planted(400, 60, 0.35, 0.5), 60, 400, edges=f"SELECT j AS u, k AS v FROM deb WHERE abs(theta_debiased) >= {_TAU_60}", extra=f", {sql.DEBIASED}"))(
    lambda s, d: _verdict(connectivity.sketch_test(planted(s, d, 400, 60, 0.35, 0.5), mode="full", growth="eager"))
)
query("c_sketch_connectivity_support", _walk_sql(sql.planted(400, 60, 0.35, 0.5), 60, 400, edges=f"SELECT a.j AS u, a.k AS v FROM deb a JOIN deb b ON b.j = a.k AND b.k = a.j WHERE b.theta <> 0 AND abs(a.theta_debiased) >= {_TAU_60}", extra=f", {sql.DEBIASED}"))(
    lambda s, d: _verdict(connectivity.sketch_test(planted(s, d, 400, 60, 0.35, 0.5), mode="support", growth="eager"))
)


def _rank_moments(spark: SparkSession, x: SampleMatrix, kind: str) -> moments.Moments:
    """Moments whose covariance is the rank-based correlation of the Gaussian model behind."""
    m = moments.from_frame(moments.rank_correlation(x, kind), x.n)
    return moments.Moments(m.n, m.cov * m.n, np.zeros(m.d))


_RANK_CELLS = sql.planted(400, 40, 0.35, 0.5).replace("cells AS", "raw AS").replace("FROM cells c", "FROM raw c")
_RANK_COV = f"{_RANKS}, cells AS (SELECT * FROM ranked), {sql.moments(True).replace('cov AS', 'rcov AS')}, cov AS (SELECT j, k, CASE WHEN j = k THEN 1.0 ELSE 2 * sin(s * pi() / 6) END AS s FROM rcov)"


@query("c_sketch_connectivity_rank", f"WITH RECURSIVE {_RANK_CELLS}, {_RANK_COV}, {sql.regressions(300, 0.1)}, {sql.directed_walks(40, 400)} {sql.WALK_RESULT}")
def c_sketch_connectivity_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketch test on a rank-based estimate, for variables that are monotone functions of Gaussian ones."""
    grams = [_rank_moments(spark, planted(spark, sf_dir, 400, 40, 0.35, 0.5), "spearman")]
    return _verdict(connectivity.sketch_test_moments(spark, grams, None, None, None, 0.1, "raw", "lazy", "explored", fm.E, 0, "spark", 50))


def _direct_sql(cells: str, d: int, cut: str = "x <> 0", lam: float | None = None) -> str:
    cv = f"{sql.cross_validation(steps=200)}, " if lam is None else ""
    edges = f"SELECT DISTINCT least(i, j) AS u, greatest(i, j) AS v FROM (SELECT j, unnest(range(d)) AS i, unnest(col) AS x FROM theta) WHERE i <> j AND {cut}"
    return f"WITH RECURSIVE {cells}, {cv}{sql.moments()}, {sql.regressions(400, lam)}, {sql.components_of(d, edges)} SELECT CASE WHEN count(DISTINCT component) <= 1 THEN 'REJECT' ELSE 'ACCEPT' END AS decision, CAST((SELECT count(*) FROM linked) AS DOUBLE) AS statistic FROM home"


query("c_direct_nodewise_planted", _direct_sql(sql.planted(400, 100, 0.3, 0.5), 100))(lambda s, d: baselines.direct_connectivity(planted(s, d, 400, 100, 0.3, 0.5)).select("decision", "statistic"))
query("c_direct_nodewise_cut", _direct_sql(sql.planted(400, 60, 0.3, 0.5), 60, "abs(x) >= 0.1", 0.1))(lambda s, d: baselines.direct_connectivity(planted(s, d, 400, 60, 0.3, 0.5), lam=0.1, tau=0.1).select("decision", "statistic"))
_SMALL_EDGES = "e AS (SELECT a.j, a.k FROM entries a JOIN entries b ON b.j = a.k AND b.k = a.j WHERE a.j < a.k AND least(abs(a.v), abs(b.v)) >= {cut}) SELECT CASE WHEN count(*) >= 2 THEN 'REJECT' ELSE 'ACCEPT' END AS decision, CAST(count(*) AS DOUBLE) AS statistic FROM e"
_SMALL_CUT = "0.5 * sqrt(ln(3) / (SELECT count(DISTINCT row_id) FROM cells))"
# three vertices are connected as soon as there are two edges
query("c_direct_clime_flags", f"{_CLIME_3}, {_SMALL_EDGES.format(cut=_SMALL_CUT)}")(lambda s, d: baselines.direct_connectivity(matrices.return_weeks(s, d), "clime", lam=_THREE, scale=True).select("decision", "statistic"))
query("c_direct_glasso_flags", f"{_GLASSO_3}, {_SMALL_EDGES.format(cut='0')}")(lambda s, d: baselines.direct_connectivity(matrices.return_weeks(s, d), "glasso", lam=_THREE, scale=True).select("decision", "statistic"))
query("c_direct_clime_planted")(lambda s, d: baselines.direct_connectivity(planted(s, d, 400, 100, 0.3, 0.5), "clime"))
query("c_direct_glasso_planted")(lambda s, d: baselines.direct_connectivity(planted(s, d, 400, 60, 0.3, 0.5), "glasso"))
query("c_witness_planted")(lambda s, d: baselines.witness_connectivity(planted(s, d, 400, 100, 0.3, 0.5)))

_HALF = sql.unit_sql(sql.key_sql(0, "half", "row_id").replace("AS STRING", "AS VARCHAR"), 1, "duckdb")
_STAR_HALF = "SELECT row_id, var_id, value FROM both_halves WHERE {u} {side} 0.5"


def _half_fit(side: str, d: int, lam: str) -> str:
    return f"cells AS ({_STAR_HALF.format(u=_HALF, side=side)}), {sql.moments()}, pick AS (SELECT {lam} * sqrt(ln({d}) / (SELECT count(DISTINCT row_id) FROM cells)) AS lam), {sql.regressions(300)}, {sql.DEBIASED}"


_STAR = f"""WITH RECURSIVE {sql.planted(800, 30, 0.35, 0.0).replace('cells AS', 'both_halves AS').replace('FROM cells c', 'FROM both_halves c')},
star AS MATERIALIZED (WITH RECURSIVE {_half_fit('<', 30, '0.5')}, ranked AS (SELECT j, k, row_number() OVER (PARTITION BY j ORDER BY abs(theta_debiased) DESC, k) AS r, abs(theta_debiased) AS x FROM deb), hub AS (SELECT arg_max(j, (x, -j)) AS j FROM ranked WHERE r = 2) SELECT ranked.j, k FROM ranked JOIN hub ON hub.j = ranked.j WHERE r <= 2),
done AS (WITH RECURSIVE {_half_fit('>=', 30, '0.5')}, {sql.quantile(0.05, 300, "(a.j, b.j) IN (SELECT j, k FROM star)")} SELECT CASE WHEN least > c THEN 'REJECT' ELSE 'ACCEPT' END AS decision, round(least, 6) AS statistic, round(c, 6) AS threshold FROM bound, (SELECT sqrt((SELECT n FROM bound)) * min(abs(theta_debiased)) AS least FROM deb WHERE (j, k) IN (SELECT j, k FROM star)))
SELECT * FROM done"""


_WITNESS = f"""WITH RECURSIVE {sql.planted(800, 20, 0.35, 0.0).replace('cells AS', 'both_halves AS').replace('FROM cells c', 'FROM both_halves c')},
strength AS MATERIALIZED (WITH RECURSIVE {_half_fit('<', 20, '0.5')} SELECT a.j AS u, a.k AS v, row_number() OVER (ORDER BY least(abs(a.theta_debiased), abs(b.theta_debiased)) DESC, a.j, a.k) AS r FROM deb a JOIN deb b ON a.j = b.k AND a.k = b.j WHERE a.j < a.k),
run AS (SELECT 0 AS r, range(20) AS home, CAST([] AS INTEGER[][]) AS tree UNION ALL SELECT r, CASE WHEN a = b THEN home ELSE list_transform(home, lambda h: CASE WHEN h = b THEN a ELSE h END) END, CASE WHEN a = b THEN tree ELSE list_append(tree, [u, v]) END
  FROM (SELECT o.r, o.u, o.v, run.home, run.tree, run.home[o.u + 1] AS a, run.home[o.v + 1] AS b FROM run JOIN strength o ON o.r = run.r + 1)),
tree AS MATERIALIZED (SELECT e[1] AS j, e[2] AS k FROM (SELECT unnest(tree) AS e FROM run WHERE r = 190)),
done AS (WITH RECURSIVE {_half_fit('>=', 20, '0.5')}, {sql.quantile(0.05, 300, "(a.j, b.j) IN (SELECT j, k FROM tree)")} SELECT CASE WHEN least > c THEN 'REJECT' ELSE 'ACCEPT' END AS decision, round(least, 6) AS statistic FROM bound, (SELECT sqrt((SELECT n FROM bound)) * min(abs(theta_debiased)) AS least FROM deb WHERE (least(j, k), greatest(j, k)) IN (SELECT j, k FROM tree) AND j < k))
SELECT decision, statistic FROM done"""


@query("c_witness_nodewise_planted", _WITNESS)
def c_witness_nodewise_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The witness test with node-wise columns at half the published penalty."""
    x = planted(spark, sf_dir, 800, 20, 0.35, 0.0)
    half = fm.lambda_rate
    return baselines.witness_connectivity(x, lam=lambda n, d: half(n, d, 0.5), estimator="nodewise", reps=300).select("decision", F.round("statistic", 6).alias("statistic"))


@query("c_witness_max_degree_planted", _STAR)
def c_witness_max_degree_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Has some vertex of a chain more than one neighbour?"""
    return baselines.witness_max_degree(planted(spark, sf_dir, 800, 30, 0.35, 0.0), 1, reps=300).select("decision", F.round("statistic", 6).alias("statistic"), F.round("threshold", 6).alias("threshold"))


def _screen_sql(cells: str, alpha: float = 0.025, reps: int = 300, lam: float | None = None, steps: int = 300) -> str:
    """``screened`` edges of all variables of ``cells``, by cross-validated penalty."""
    cv = f"{sql.cross_validation(steps=200)}, " if lam is None else ""
    return f"WITH RECURSIVE {cells}, {cv}{sql.moments()}, {sql.regressions(steps, lam)}, {sql.DEBIASED}, {sql.quantile(alpha, reps)}"


_ODD_WALK = """both_ways AS (SELECT u, v FROM screened UNION ALL SELECT v, u FROM screened), ends AS (SELECT DISTINCT u AS v FROM both_ways), step AS (SELECT v AS root, v, 0 AS parity FROM ends UNION SELECT s.root, b.v, 1 - s.parity FROM step s JOIN both_ways b ON s.v = b.u)"""
_TWO_COLOURS = f"{_ODD_WALK} SELECT CASE WHEN (SELECT count(*) FROM step a JOIN step b ON a.root = b.root AND a.v = b.v AND a.parity = 0 AND b.parity = 1 WHERE a.v = a.root) = 0 THEN 'ACCEPT' ELSE 'REJECT' END AS decision, CAST((SELECT count(*) FROM screened) AS DOUBLE) AS statistic, round(c, 6) AS threshold FROM bound"
_K_COLOURS = "{core} SELECT CASE WHEN (SELECT count(*) FROM painted WHERE len(colours) = (SELECT count(*) FROM cv)) > 0 THEN 'ACCEPT' ELSE 'REJECT' END AS decision, CAST((SELECT count(*) FROM screened) AS DOUBLE) AS statistic, round(c, 6) AS threshold FROM bound"


def _colour_result(result: DataFrame) -> DataFrame:
    return result.select("decision", "statistic", F.round("threshold", 6).alias("threshold"))


_CHAIN_60, _TRIANGLES, _FOURS = sql.planted(800, 60, 0.35, 0.0), sql.planted_blocks(800, 48, 3, 0.35), sql.planted_blocks(800, 48, 4, 0.35)
query("b_sketch_bipartite_planted", f"{_screen_sql(_CHAIN_60)}, {_TWO_COLOURS}")(lambda s, d: _colour_result(subgraph.sketch_coloring(planted(s, d, 800, 60, 0.35, 0.0), 2, 0.24, reps=300)))
query("b_sketch_bipartite_triangles", f"{_screen_sql(_TRIANGLES)}, {_TWO_COLOURS}")(lambda s, d: _colour_result(subgraph.sketch_coloring(planted_blocks(s, d, 800, 48, 3, 0.35), 2, 0.24, reps=300)))
query("b_direct_bipartite_planted", f"{_screen_sql(_CHAIN_60)}, {_TWO_COLOURS}")(lambda s, d: _colour_result(baselines.direct_colorable(planted(s, d, 800, 60, 0.35, 0.0), 2, reps=300)))
for _method in ("branch", "subsets"):
    query(f"b_sketch_3color_{_method}", f"{_screen_sql(_FOURS)}, {_K_COLOURS.format(core=sql.cored(3))}")(lambda s, d, m=_method: _colour_result(subgraph.sketch_coloring(planted_blocks(s, d, 800, 48, 4, 0.35), 3, 0.9, reps=300, method=m)))
query("b_direct_3color_planted", f"{_screen_sql(_FOURS)}, {_K_COLOURS.format(core=sql.cored(3))}")(lambda s, d: _colour_result(baselines.direct_colorable(planted_blocks(s, d, 800, 48, 4, 0.35), 3, reps=300)))
query("b_sketch_3color_triangles", f"{_screen_sql(_TRIANGLES)}, {_K_COLOURS.format(core=sql.cored(3))}")(lambda s, d: _colour_result(subgraph.sketch_coloring(planted_blocks(s, d, 800, 48, 3, 0.35), 3, 0.9, reps=300)))

_GIVEN = (2.0, 30)


def _given_sql(tag: str, m: int) -> str:
    sample = sql.hash_sample("(SELECT range AS v FROM range(30))", m, 0, tag)
    return f"{_FIT}, {sql.DEBIASED}, sample AS {sample}, screened AS (SELECT CAST(j AS BIGINT) AS u, CAST(k AS BIGINT) AS v FROM deb WHERE j < k AND sqrt({_N}.0) * abs(theta_debiased) > {_GIVEN[0]} AND j IN (SELECT v FROM sample) AND k IN (SELECT v FROM sample)), bound AS (SELECT {_GIVEN[0]} AS c)"


@query("b_sketch_bipartite_given", f"{_given_sql('coloring', 20)}, {_TWO_COLOURS}")
def b_sketch_bipartite_given(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bias-removed entries and a quantile are given: only sampled pairs are looked at."""
    _, m, columns = _fitted(spark, sf_dir)
    return _colour_result(subgraph.sketch_coloring_given(spark, precision.debiased_entries(columns, m), _GIVEN[0], m.n, m.d, 2, 0.5))


@query("q_sketch_clique_given", f"{_given_sql('clique', 30)}, {sql.cliques('screened')} SELECT round(max(size) / 30.0, 9)::DOUBLE AS density, CASE WHEN max(size) / 30.0 >= 0.2 - 0.12 THEN 'REJECT' ELSE 'ACCEPT' END AS decision FROM found")
def q_sketch_clique_given(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, m, columns = _fitted(spark, sf_dir)
    return subgraph.sketch_clique_given(spark, precision.debiased_entries(columns, m), _GIVEN[0], m.n, m.d, 0.2, 0.24).select(F.round("statistic", 9).alias("density"), "decision")


_ONE_CLIQUE = sql.planted_blocks(800, 48, 12, 0.3, 1)
_DENSITY = "{cliques}, top AS (SELECT coalesce(max(size), 1) AS size FROM found) SELECT {names}round(size / {m}.0, 9)::DOUBLE AS density, CASE WHEN size / {m}.0 >= {cut} THEN 'REJECT' ELSE 'ACCEPT' END AS decision FROM top{other}"


def _density(result: DataFrame) -> DataFrame:
    return result.select(F.round("statistic", 9).alias("density"), "decision")


query("q_sketch_clique_planted", f"{_screen_sql(_ONE_CLIQUE)}, " + _DENSITY.format(cliques=sql.cliques("screened"), names="", m=48, cut="0.25 - 0.12", other=""))(lambda s, d: _density(subgraph.sketch_clique(planted_blocks(s, d, 800, 48, 12, 0.3, 1), 0.25, 0.24, reps=300, report="density")))


@query("q_sketch_clique_listings", f"{_screen_sql(_ONE_CLIQUE)}, " + _DENSITY.format(cliques=sql.cliques("screened"), names="method, ", m=48, cut="0.25 - 0.12", other=", (VALUES ('plain'), ('pivot'), ('degeneracy')) v(method)"))
def q_sketch_clique_listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The test's search by listing all maximal cliques, in three ways."""
    x, out = planted_blocks(spark, sf_dir, 800, 48, 12, 0.3, 1), None
    for method in ("plain", "pivot", "degeneracy"):
        got = _density(subgraph.sketch_clique(x, 0.25, 0.24, reps=300, method=method)).select(F.lit(method).alias("method"), "density", "decision")
        out = got if out is None else out.unionAll(got)
    return out


_TERMS = f"{{matrix}}, {_STANDARD_SQL}"


def _terms_sql(d: int, quality: int | None = None) -> str:
    keep = "" if quality is None else f" WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = {quality})"
    return f"""tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents WHERE lang = 'en'), ct AS (SELECT doc_id, term, count(*) AS tf FROM tok GROUP BY ALL),
top_terms AS (SELECT term, CAST(row_number() OVER (ORDER BY count(*) DESC, term) - 1 AS INTEGER) AS var_id FROM ct GROUP BY term QUALIFY row_number() OVER (ORDER BY count(*) DESC, term) <= {d}), lens AS (SELECT doc_id, sum(tf) AS len FROM ct{keep} GROUP BY doc_id),
plain AS (SELECT l.doc_id AS row_id, t.var_id, coalesce(ln(1 + ct.tf) / ln(1 + l.len), 0.0) AS value FROM lens l CROSS JOIN top_terms t LEFT JOIN ct ON ct.doc_id = l.doc_id AND ct.term = t.term), {_STANDARD_SQL}"""


query("q_sketch_clique_terms", f"{_screen_sql(_terms_sql(40), lam=0.1, steps=800)}, " + _DENSITY.format(cliques=sql.cliques("screened"), names="", m=40, cut="0.2 - 0.12", other=""))(lambda s, d: _density(subgraph.sketch_clique(_standard(matrices.document_terms(s, d, 40)), 0.2, 0.24, lam=0.1, reps=300, report="density")))
query("q_direct_clique_terms", f"{_screen_sql(_terms_sql(40), lam=0.1, steps=800)}, {sql.cliques('screened')} SELECT round(coalesce(max(size), 1) / 40.0, 9)::DOUBLE AS density FROM found")(lambda s, d: baselines.direct_clique(_standard(matrices.document_terms(s, d, 40)), None, lam=0.1, reps=300).select(F.round("statistic", 9).alias("density")))


# ---- experiments ---------------------------------------------------------


#: Repetitions of a timed slice of the published grid; w_error_table runs the whole grid.
_REPS = 10
#: The walk over penalties ends so many behind the minimum: the same choice as the whole grid, for less work.
_PATIENCE = 8


@query("w_error_table")
def w_error_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole published grid, 100 repetitions of all methods, each tuned over all penalties, on noise from the order and part keys."""
    return metrics.error_table(experiments.run_trials_over(spark, sf_dir, experiments.simulate_trials(spark)))


@query("w_time_by_gamma")
def w_time_by_gamma(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of the sketch by the share of removed links: n = 400, d = 100, rho = 0.25, under the null."""
    trials = experiments.simulate_trials(spark, {"n": (400,), "d": (100,), "rho": (0.25,)}, _REPS, ("sketch",)).where("hypothesis = 'null'")
    return metrics.cost_table(experiments.run_trials(trials, patience=_PATIENCE), ["gamma"])


@query("w_time_by_method")
def w_time_by_method(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of all methods: n = 400, d = 100, rho = 0.25, gamma = 0.5, under the null."""
    trials = experiments.simulate_trials(spark, {"n": (400,), "d": (100,), "rho": (0.25,), "gamma": (0.5,)}, _REPS).where("hypothesis = 'null'")
    return metrics.cost_table(experiments.run_trials(trials, patience=_PATIENCE), ["method"])


@query("w_d500")
def w_d500(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketch against the witness test at d = 500, with the seconds of each."""
    x = planted(spark, sf_dir, 400, 500, 0.3, 0.05)
    x = SampleMatrix(x.rows().persist(), "rows")
    out = None
    for name, run in (("sketch", lambda: connectivity.sketch_test(x, patience=_PATIENCE)), ("witness", lambda: baselines.witness_connectivity(x))):
        seconds, result = metrics.timed(run)
        one = result.select(F.lit(name).alias("method"), "decision", "d", "regressions", F.lit(seconds).alias("seconds"))
        out = one if out is None else out.unionAll(one)
    return out


@query("w_ablations", f"WITH t(growth, reading) AS (VALUES ('lazy', 'explored'), ('eager', 'explored'), ('lazy', 'or')) SELECT growth, reading, decision FROM t, ({_walk_sql(sql.planted(400, 60, 0.3, 0.5), 60, 400, lam=0.1)})")
def w_ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ways to grow and to read neighbourhoods; they agree where components are well apart."""
    x, out = planted(spark, sf_dir, 400, 60, 0.3, 0.5), None
    for growth, symmetric in (("lazy", "explored"), ("eager", "explored"), ("lazy", "or")):
        one = connectivity.sketch_test(x, lam=0.1, growth=growth, symmetric=symmetric).select(F.lit(growth).alias("growth"), F.lit(symmetric).alias("reading"), "decision")
        out = one if out is None else out.unionAll(one)
    return out


def _recovery_matrix(spark: SparkSession, sf_dir: str, members: int) -> SampleMatrix:
    """300 observations of 823 variables (the published size), a dense group planted on every other of the first ones."""
    noise = matrices.planted_noise(spark, sf_dir, 300, 823)
    theta = np.eye(noise.d)
    at = np.arange(0, 2 * members, 2)
    theta[np.ix_(at, at)] += 0.7 * (1 - np.eye(members))
    return matrices.coloured(noise, theta)


@query("w_clique_recovery")
def w_clique_recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest cliques of two data sets with planted groups of 8 and 5, by the sketch of the published size and directly; penalty by its rate."""
    rows = []
    for group, members in (("larger", 8), ("smaller", 5)):
        x = _recovery_matrix(spark, sf_dir, members)
        x = SampleMatrix(x.rows().persist(), "rows")
        lam = fm.lambda_rate(x.n, x.d, 1.0)
        found = {}
        for name, run in (("sketch", lambda: subgraph.sketch_clique(x, None, 0.24, rule="reported", lam=lam, reps=200)), ("direct", lambda: baselines.direct_clique(x, None, lam=lam, reps=200))):  # noqa: B023
            seconds, result = metrics.timed(run)
            found[name] = (seconds, result.first())
        m = found["sketch"][1]["m"]
        sample = draw_values(list(range(x.d)), m, 0, "clique")
        share = subgraph.recovery(np.array(found["sketch"][1]["witness"]), np.array(found["direct"][1]["witness"]), np.array(sample))
        for name, (seconds, row) in found.items():
            rows.append((group, name, row["m"], len(row["witness"]), row["statistic"], share["of_sampled"], share["of_all"], seconds))
    return spark.createDataFrame(rows, "group string, method string, m int, omega int, density double, of_sampled double, of_all double, seconds double")


def _dense_graph(spark: SparkSession, sf_dir: str, d: int = 823, clique: int = 40, share: float = 0.2) -> tuple[DataFrame, DataFrame]:
    """Part keys as vertices, pairs linked by hash with probability ``share``, and a clique on the first keys."""
    parts = _table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v")).orderBy("v").limit(d)
    parts = parts.select((F.row_number().over(Window.orderBy("v")) - 1).cast("long").alias("v"))
    pairs = parts.select(F.col("v").alias("u"), F.explode(F.sequence(F.col("v") + 1, F.lit(d).cast("long"))).alias("v")).where(F.col("v") < d)
    near = unit(0, "dense", "concat(u, ':', v)") < share
    return pairs.where(near | (F.col("v") < clique)), parts


@query("w_clique_time")
def w_clique_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Search time on a dense graph of 823 vertices with a planted clique: the sketch of the published size against all vertices, each by listing the maximal cliques as printed."""
    edges, vertices = _dense_graph(spark, sf_dir)
    table = [(r["u"], r["v"]) for r in edges.collect()]
    names = sorted(r["v"] for r in vertices.collect())
    rows = []
    for name, m in (("sketch", fm.sample_size_clique(0.24, 0.05, len(names), "reported")), ("direct", len(names))):
        kept = set(draw_values(names, m, 0, "clique"))
        _, adj = search.adjacency(kept, [(u, v) for u, v in table if u in kept and v in kept])
        start = time.perf_counter()
        best = max(c.bit_count() for c in search.maximal_clique_masks(adj))
        rows.append((name, m, best, round(best / m, 9), time.perf_counter() - start))
    return spark.createDataFrame(rows, "method string, m int, omega int, density double, seconds double")


@query("w_subgraph_trials")
def w_subgraph_trials(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Type-I error and power of the colouring and clique tests on planted truths, sketched and direct."""
    done = experiments.run_subgraph_trials(experiments.subgraph_trials(spark, reps=4), sf_dir=sf_dir)
    return metrics.rejection_rate(done, ["test", "m", "hypothesis"])


@query("w_family_wise_error")
def w_family_wise_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.family_wise_error(experiments.family_wise_trials(spark, reps=16, boot=100, sf_dir=sf_dir))


@query("w_events_matrix", """WITH v AS (SELECT unnest(range((SELECT max(user_id) + 1 FROM events))) AS var_id), r AS (SELECT unnest(range(300)) AS row_id),
s AS (SELECT CAST(floor(date_diff('second', TIMESTAMP '2024-01-01', ts) / 8640) AS BIGINT) AS row_id, user_id AS var_id, value FROM events WHERE event_type IN ('click', 'view')),
t AS (SELECT row_id, var_id, sum(value) / 36 AS value FROM s WHERE row_id BETWEEN 0 AND 299 GROUP BY ALL)
SELECT r.row_id, CAST(v.var_id AS INTEGER) AS var_id, round(coalesce(t.value, 0.0), 6) + 0.0 AS value FROM r CROSS JOIN v LEFT JOIN t ON t.row_id = r.row_id AND t.var_id = v.var_id""")
def w_events_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.event_bins(spark, sf_dir).cells().select("row_id", "var_id", _r("value").alias("value"))


@query("w_doc_term_matrix", """WITH tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents WHERE lang = 'en'), c AS (SELECT doc_id, term, count(*) AS tf FROM tok GROUP BY ALL),
top AS (SELECT term, CAST(row_number() OVER (ORDER BY count(*) DESC, term) - 1 AS INTEGER) AS var_id FROM c GROUP BY term QUALIFY row_number() OVER (ORDER BY count(*) DESC, term) <= 50), len AS (SELECT doc_id, sum(tf) AS len FROM c GROUP BY doc_id)
SELECT l.doc_id AS row_id, t.var_id, round(coalesce(ln(1 + c.tf) / ln(1 + l.len), 0.0), 6) + 0.0 AS value FROM len l CROSS JOIN top t LEFT JOIN c ON c.doc_id = l.doc_id AND c.term = t.term""")
def w_doc_term_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.document_terms(spark, sf_dir, 50).cells().select("row_id", "var_id", _r("value").alias("value"))


@query("w_ship_matrix", f"WITH {sql.ship_weeks()} SELECT row_id, var_id, round(value, 2) + 0.0 AS value FROM cells")
def w_ship_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.ship_weeks(spark, sf_dir).cells().select("row_id", "var_id", _r("value", 2).alias("value"))


@query("w_ship_day_matrix", f"WITH q AS (SELECT CAST(floor({sql.SECONDS} / 86400) AS BIGINT) AS row_id, l_suppkey, sum(l_quantity) AS value FROM lineitem GROUP BY ALL), k AS (SELECT s_suppkey, CAST(row_number() OVER (ORDER BY s_suppkey) - 1 AS INTEGER) AS var_id FROM supplier) SELECT r.row_id, k.var_id, round(coalesce(q.value, 0.0), 2) + 0.0 AS value FROM (SELECT DISTINCT row_id FROM q) r CROSS JOIN k LEFT JOIN q ON q.row_id = r.row_id AND q.l_suppkey = k.s_suppkey")
def w_ship_day_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matrices.ship_days(spark, sf_dir).cells().select("row_id", "var_id", _r("value", 2).alias("value"))


def _group_sql(quality: int) -> str:
    return f"SELECT * FROM ({_screen_sql(_terms_sql(30, quality), lam=0.15, steps=600)}, {sql.cliques('screened')}, top AS (SELECT coalesce(max(size), 1) AS size FROM found) SELECT 'quality{quality}' AS \"group\", 30 AS m, CAST(size AS INTEGER) AS omega, round(size / 30.0, 9)::DOUBLE AS density FROM top)"


@query("w_group_clique_compare", f"{_group_sql(1)} UNION ALL {_group_sql(0)}")
def w_group_clique_compare(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clique density of English documents of good and of poor quality."""
    groups = {f"quality{q}": _standard(matrices.document_terms(spark, sf_dir, 30, quality=q)) for q in (1, 0)}
    return subgraph.compare_groups(groups, lam=0.15, reps=300).select("group", "m", "omega", F.round("density", 9).alias("density"))


# ---- operators around the methods ----------------------------------------


@query("o_cells_roundtrip", f"WITH {sql.EMBEDDING} SELECT var_id, count(*) AS n, {sql.rounded('sum(value)', 'total', 4)} FROM cells GROUP BY var_id")
def o_cells_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows to columns and back to cells."""
    columns = SampleMatrix(matrices.embedding_rows(spark, sf_dir).columns(), "columns")
    return columns.cells().groupBy("var_id").agg(F.count("*").alias("n"), _r(F.sum("value"), 4).alias("total"))


@query("o_asof_last_event", """WITH b AS (SELECT unnest(range(30)) AS day), u AS (SELECT DISTINCT user_id FROM events), g AS (SELECT day, user_id, TIMESTAMP '2024-01-01' + to_days(CAST(day + 1 AS INTEGER)) AS until FROM b CROSS JOIN u)
SELECT g.day, g.user_id, arg_max(e.event_id, (e.ts, e.event_id)) AS event_id FROM g JOIN events e ON e.user_id = g.user_id AND e.ts < g.until GROUP BY ALL""")
def o_asof_last_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Latest event of each user before each day's end: a running value over the union of both sides, not a range join."""
    events = _table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.lit(None).cast("long").alias("day"))
    users = events.select("user_id").distinct()
    probes = users.crossJoin(F.broadcast(spark.range(30).withColumnRenamed("id", "day"))).select("user_id", F.expr("timestampadd(DAY, CAST(day + 1 AS INT), TIMESTAMP_NTZ'2024-01-01 00:00:00')").alias("ts"), F.lit(None).cast("long").alias("event_id"), "day")
    # at equal times a probe comes before the events, which are not before its end
    w = Window.partitionBy("user_id").orderBy("ts", F.col("day").isNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return events.unionByName(probes).withColumn("last", F.last("event_id", ignorenulls=True).over(w)).where("day IS NOT NULL AND last IS NOT NULL").select("day", "user_id", F.col("last").alias("event_id"))


@query("o_session_windows", """WITH o AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOURS THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM o)
SELECT user_id, count(DISTINCT session) AS sessions, count(*) AS events FROM s GROUP BY user_id""")
def o_session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = _table(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp"))
    sessions = events.groupBy("user_id", F.session_window("at", "6 hours")).agg(F.count("*").alias("n"))
    return sessions.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


_CUBE = "SELECT event_type, CAST(user_id % 4 AS VARCHAR) AS shard, count(*) AS n, round(sum(value), 2) + 0.0 AS total FROM events GROUP BY "


@query("o_cube_events", _CUBE + "CUBE (event_type, CAST(user_id % 4 AS VARCHAR))")
def o_cube_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _table(spark, sf_dir, "events").select("event_type", (F.col("user_id") % 4).cast("string").alias("shard"), "value")
    return e.cube("event_type", "shard").agg(F.count("*").alias("n"), _r(F.sum("value"), 2).alias("total"))


@query("o_rollup_events", _CUBE + "ROLLUP (event_type, CAST(user_id % 4 AS VARCHAR))")
def o_rollup_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _table(spark, sf_dir, "events").select("event_type", (F.col("user_id") % 4).cast("string").alias("shard"), "value")
    return e.rollup("event_type", "shard").agg(F.count("*").alias("n"), _r(F.sum("value"), 2).alias("total"))


@query("o_grouping_sets", _CUBE + "GROUPING SETS ((event_type), (CAST(user_id % 4 AS VARCHAR)), ())")
def o_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _table(spark, sf_dir, "events").select("event_type", (F.col("user_id") % 4).cast("string").alias("shard"), "value")
    return e.groupingSets([[F.col("event_type")], [F.col("shard")], []], "event_type", "shard").agg(F.count("*").alias("n"), _r(F.sum("value"), 2).alias("total"))


@query("o_topk_terms", "WITH t AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents) SELECT term, count(*) AS df FROM t GROUP BY term ORDER BY df DESC, term LIMIT 50")
def o_topk_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    terms = docs.select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)))).alias("term"))
    return terms.groupBy("term").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "term").limit(50)


@query("o_edge_set_algebra", f"{_TWO} SELECT 'both' AS part, count(*) AS n FROM (SELECT * FROM e1 INTERSECT SELECT * FROM e2) UNION ALL SELECT 'first', count(*) FROM (SELECT * FROM e1 EXCEPT SELECT * FROM e2) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM e1 UNION SELECT * FROM e2)")
def o_edge_set_algebra(spark: SparkSession, sf_dir: str) -> DataFrame:
    e1, e2, _ = _two(spark, sf_dir)
    parts = {"both": e1.intersect(e2), "first": e1.exceptAll(e2), "either": e1.union(e2).distinct()}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n")
        out = one if out is None else out.unionAll(one)
    return out


@query("o_json_props", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) % 36 AS subject, count(*) AS n FROM events GROUP BY ALL")
def o_json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "events").groupBy((F.get_json_object("props", "$.k").cast("long") % 36).alias("subject")).agg(F.count("*").alias("n"))


@query("o_link_extract", f"WITH {sql.PAGES} SELECT page_id, count(*) AS links, count(DISTINCT href) AS targets FROM hrefs GROUP BY page_id")
def o_link_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    hrefs = _table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'<a[^>]*href="([^"]*)"'), F.lit(1))).alias("href"))
    return hrefs.groupBy("page_id").agg(F.count("*").alias("links"), F.countDistinct("href").alias("targets"))


@query("o_turn_lag", "SELECT conv_id, turn, role, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before FROM conversations")
def o_turn_lag(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.lag("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("before"))


@query("o_percentiles", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.95), 6) AS p95 FROM events GROUP BY event_type")
def o_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "events").groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.5)), 6).alias("p50"), F.round(F.percentile("value", F.lit(0.95)), 6).alias("p95"))


@query("o_array_functions", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 4) AS norm2, CAST(len(list_filter(embedding, lambda v: v > 0)) AS INTEGER) AS positive FROM embeddings")
def o_array_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = F.col("embedding").cast("array<double>")
    return _table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.aggregate(x, F.lit(0.0), lambda a, v: a + v * v), 4).alias("norm2"), F.size(F.filter("embedding", lambda v: v > 0)).alias("positive"))


# ---- streams -------------------------------------------------------------


@query("st_incremental_covariance", f"WITH {sql.ship_weeks()} SELECT a.var_id AS j, b.var_id AS k, round(covar_pop(a.value, b.value) / 1e6, 3) + 0.0 AS s FROM cells a JOIN cells b ON a.row_id = b.row_id AND a.var_id <= b.var_id GROUP BY ALL")
def st_incremental_covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four batches of weeks, merged one after the other; a repeated batch changes nothing."""
    rows = matrices.ship_weeks(spark, sf_dir).rows()
    state = incremental.RunningMoments(spark)
    for i in range(4):
        state.merge(rows.where(F.pmod("row_id", F.lit(4)) == i), i)
    state.merge(rows.where(F.pmod("row_id", F.lit(4)) == 3), 3)
    return state.covariance().select("j", "k", _r(F.col("s") / 1e6, 3).alias("s"))


@query("st_late_rows", """WITH e AS (SELECT event_id, date_diff('second', TIMESTAMP '1970-01-01', ts) AS sec FROM events), o AS (SELECT sec, coalesce(max(sec) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS newest FROM e)
SELECT CAST(floor(sec / 86400) AS BIGINT) AS bin, CAST(sum(CASE WHEN sec < newest - 864000 THEN 0 ELSE 1 END) AS BIGINT) AS kept, CAST(sum(CASE WHEN sec < newest - 864000 THEN 1 ELSE 0 END) AS BIGINT) AS late FROM o GROUP BY ALL""")
def st_late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return incremental.late_rows(_table(spark, sf_dir, "events"), 86_400, 864_000)


@query("st_tumbling_windows", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n, round(sum(value), 2) + 0.0 AS total FROM events GROUP BY ALL")
def st_tumbling_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream, run to the end; with complete output no row is late."""
    stream = incremental.event_stream(spark, f"{sf_dir}/events.parquet")
    w = F.window("at", "1 day")
    counted = stream.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    done = incremental.run_complete(counted.select(F.col("w.start").alias("start"), "event_type", "n", "total"), "windows")
    return done.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", _r("total", 2).alias("total"))


