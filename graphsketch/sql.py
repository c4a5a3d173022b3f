"""DuckDB SQL of the registered queries, built from shared fragments.

Each fragment is a chain of common table expressions over the raw tables, so
both sides of a comparison start from the same rows.
"""

from __future__ import annotations

import math

import numpy as np

from graphsketch.functions.hashing import key_sql, normal_sql, unit_sql
from graphsketch.sources.graphs import GADGETS, NATION, PART, REGION, SUPPLIER, URL

# ---- sample matrices -----------------------------------------------------

EMBEDDING = "cells AS (SELECT vec_id AS row_id, CAST(unnest(range(len(embedding))) AS INTEGER) AS var_id, CAST(unnest(embedding) AS DOUBLE) AS value FROM embeddings)"

SECONDS = "date_diff('second', TIMESTAMP '1992-01-01', l_shipdate)"


def ship_weeks(nations: int | None = None) -> str:
    keep = f" WHERE var_id < {nations}" if nations is not None else ""
    return f"""
sums AS (SELECT CAST(floor({SECONDS} / 604800) AS BIGINT) AS row_id, s_nationkey AS nation, sum(l_extendedprice) AS value FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL),
keys AS (SELECT * FROM (SELECT nation, CAST(row_number() OVER (ORDER BY nation) - 1 AS INTEGER) AS var_id FROM (SELECT DISTINCT s_nationkey AS nation FROM supplier)){keep}),
cells AS (SELECT r.row_id, k.var_id, coalesce(s.value, 0.0) AS value FROM (SELECT DISTINCT row_id FROM sums) r CROSS JOIN keys k LEFT JOIN sums s ON s.row_id = r.row_id AND s.nation = k.nation)"""


RETURN_WEEKS = f"""
sums AS (SELECT CAST(floor({SECONDS} / 604800) AS BIGINT) AS row_id, l_returnflag AS flag, sum(l_quantity) AS value FROM lineitem GROUP BY ALL),
keys AS (SELECT flag, CAST(row_number() OVER (ORDER BY flag) - 1 AS INTEGER) AS var_id FROM (SELECT DISTINCT flag FROM sums)),
cells AS (SELECT r.row_id, k.var_id, coalesce(s.value, 0.0) AS value FROM (SELECT DISTINCT row_id FROM sums) r CROSS JOIN keys k LEFT JOIN sums s ON s.row_id = r.row_id AND s.flag = k.flag)"""


#: ``shapes (name, n, d)`` of three matrices over the order lines.
SHAPES = f"""
one AS (SELECT count(DISTINCT floor({SECONDS} / 86400)) AS days, count(DISTINCT floor({SECONDS} / 604800)) AS weeks, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_returnflag) AS flags FROM lineitem),
shapes AS (SELECT 'ship_day_supplier' AS name, days AS n, suppliers AS d FROM one UNION ALL SELECT 'ship_day_part', days, parts FROM one UNION ALL SELECT 'ship_week_flag', weeks, flags FROM one)"""


def planted_noise(n: int, d: int, seed: int = 0) -> str:
    z = normal_sql(f"concat('{seed}:', CAST(row_id AS VARCHAR), ':', CAST(p_partkey AS VARCHAR))", "duckdb")
    return f"""
orows AS (SELECT o_orderkey AS row_id FROM orders ORDER BY 1 LIMIT {n}),
pcols AS (SELECT p_partkey, CAST(row_number() OVER (ORDER BY p_partkey) - 1 AS INTEGER) AS var_id FROM (SELECT p_partkey FROM part ORDER BY 1 LIMIT {d})),
cells AS (SELECT row_id, var_id, {z} AS value FROM orows CROSS JOIN pcols)"""


def moments(scale: bool = False) -> str:
    value = "(value - m) / sd" if scale else "value - m"
    return f"""
stats AS (SELECT var_id, avg(value) AS m, sqrt(avg(value * value) - avg(value) * avg(value)) AS sd FROM cells GROUP BY var_id),
zs AS (SELECT row_id, c.var_id, {value} AS z FROM cells c JOIN stats s ON c.var_id = s.var_id),
cov AS (SELECT a.var_id AS j, b.var_id AS k, avg(a.z * b.z) AS s FROM zs a JOIN zs b ON a.row_id = b.row_id GROUP BY ALL)"""


def rounded(expression: str, name: str, digits: int = 6) -> str:
    return f"round({expression}, {digits}) + 0.0 AS {name}"


def planted(n: int, d: int, rho: float, gamma: float) -> str:
    """Hash noise coloured along the chain: its factor by recursion over the links, then each row from its last variable to its first."""
    gone = int(gamma * (d - 1) + 0.5)
    u = unit_sql("concat('0:link:', CAST(i AS VARCHAR))", 1, "duckdb")
    return f"""{planted_noise(n, d).replace('cells AS', 'noise AS')},
links AS (SELECT i, CASE WHEN row_number() OVER (ORDER BY {u}, i) > {gone} THEN {rho!r}::DOUBLE ELSE 0.0::DOUBLE END AS c FROM range({d - 1}) t(i)),
factor AS (SELECT 0 AS i, 1.0::DOUBLE AS l, (SELECT c FROM links WHERE i = 0) AS m UNION ALL SELECT f.i + 1, sqrt(1 - f.m * f.m), coalesce(k.c, 0) / sqrt(1 - f.m * f.m) FROM factor f LEFT JOIN links k ON k.i = f.i + 1 WHERE f.i < {d - 1}),
cells AS (SELECT row_id, var_id, value / l AS value FROM noise JOIN factor ON i = var_id WHERE var_id = {d - 1}
  UNION ALL SELECT z.row_id, z.var_id, (z.value - f.m * c.value) / f.l FROM cells c JOIN noise z ON z.row_id = c.row_id AND z.var_id = c.var_id - 1 JOIN factor f ON f.i = z.var_id)"""


def planted_blocks(n: int, d: int, size: int, rho: float, blocks: int | None = None) -> str:
    """Hash noise coloured to cliques of ``size`` variables side by side; the factor of one clique's precision is a table."""
    theta = np.full((size, size), rho) + (1 - rho) * np.eye(size)
    root = np.linalg.inv(np.linalg.cholesky(theta).T)
    entries = ", ".join(f"({i}, {k}, {float(root[i, k])!r}::DOUBLE)" for i in range(size) for k in range(i, size))
    count = d // size if blocks is None else blocks
    return f"""{planted_noise(n, d).replace('cells AS', 'noise AS')},
root(i, k, w) AS (VALUES {entries}),
cells AS (SELECT z.row_id, CAST((z.var_id // {size}) * {size} + r.i AS INTEGER) AS var_id, sum(r.w * z.value) AS value FROM noise z JOIN root r ON r.k = z.var_id % {size} WHERE z.var_id < {count * size} GROUP BY ALL UNION ALL SELECT row_id, var_id, value FROM noise WHERE var_id >= {count * size})"""


# ---- penalty, regressions, bias removal ----------------------------------

_STEP = "sign({x}) * greatest(abs({x}) - {lam} / norm, 0)"


def _proximal(row: str, j: str, lam: str) -> str:
    """One coordinate (i, from 0) of a proximal step from ``b``, given the list of covariance rows ``row``."""
    x = f"b[i + 1] - (list_dot_product({row}[i + 1], b) - {row}[i + 1][{j} + 1]) / norm"
    return f"CASE WHEN i = {j} THEN 0.0::DOUBLE ELSE {_STEP.format(x='(' + x + ')', lam=lam)} END"


def cross_validation(folds: int = 10, grid: int = 50, steps: int = 300, scale: bool = False, ratio: float = 100.0) -> str:
    """``scores (fold, g, lam, mse)`` of variable 0 and ``pick (lam)``, the penalty of least mean error; folds by hash of the row id."""
    fold = f"CAST(floor({unit_sql(key_sql(0, 'fold', 'row_id').replace('AS STRING', 'AS VARCHAR'), 1, 'duckdb')} * {folds}) AS INTEGER)"
    value = "value / sd" if scale else "value"
    return f"""
cv_sd AS (SELECT var_id, sqrt(avg(value * value) - avg(value) * avg(value)) AS sd FROM cells GROUP BY var_id),
cv_x AS (SELECT c.row_id, c.var_id, {value} AS x, {fold} AS fold FROM cells c JOIN cv_sd s ON s.var_id = c.var_id),
cv_n AS (SELECT fold, count(*) AS n FROM cv_x WHERE var_id = 0 GROUP BY fold),
cv_s AS (SELECT fold, var_id, sum(x) AS s FROM cv_x GROUP BY ALL),
cv_g AS (SELECT a.fold, a.var_id AS j, b.var_id AS k, sum(a.x * b.x) AS g FROM cv_x a JOIN cv_x b ON a.row_id = b.row_id GROUP BY ALL),
cv_t AS (SELECT j, k, sum(g) AS g FROM cv_g GROUP BY ALL),
cv_u AS (SELECT var_id, sum(s) AS s FROM cv_s GROUP BY var_id),
cv_all AS (SELECT sum(n) AS n FROM cv_n),
cv_top AS (SELECT max(abs(t.g / n - a.s / n * b.s / n)) AS top FROM cv_t t, cv_all, cv_u a, cv_u b WHERE t.j = 0 AND t.k <> 0 AND a.var_id = t.j AND b.var_id = t.k),
cv_m AS (SELECT s.fold, s.var_id, (u.s - s.s) / (a.n - n.n) AS m FROM cv_s s JOIN cv_u u ON u.var_id = s.var_id JOIN cv_n n ON n.fold = s.fold, cv_all a),
cv_rest AS (SELECT g.fold, g.j, g.k, (t.g - g.g) / (a.n - n.n) - mj.m * mk.m AS c, g.g / n.n - sj.s * mk.m / n.n - mj.m * sk.s / n.n + mj.m * mk.m AS h
  FROM cv_g g JOIN cv_t t ON t.j = g.j AND t.k = g.k JOIN cv_n n ON n.fold = g.fold JOIN cv_m mj ON mj.fold = g.fold AND mj.var_id = g.j JOIN cv_m mk ON mk.fold = g.fold AND mk.var_id = g.k
  JOIN cv_s sj ON sj.fold = g.fold AND sj.var_id = g.j JOIN cv_s sk ON sk.fold = g.fold AND sk.var_id = g.k, cv_all a),
cv_rows AS (SELECT fold, j, list(c ORDER BY k) AS c, list(h ORDER BY k) AS h FROM cv_rest GROUP BY ALL),
cv_mat AS MATERIALIZED (SELECT fold, list(c ORDER BY j) AS c, list(h ORDER BY j) AS h, count(*) AS d, max(list_sum(list_transform(c, lambda v: abs(v)))) AS norm FROM cv_rows GROUP BY fold),
cv_walk AS (
  SELECT fold, g, top * pow(10, -{math.log10(ratio)!r} * g / {grid - 1}.0) AS lam, 0 AS t, list_transform(range(d), lambda i: 0.0::DOUBLE) AS b FROM cv_mat, cv_top, range({grid}) r(g)
  UNION ALL
  SELECT w.fold, w.g, w.lam, w.t + 1, list_transform(range(m.d), lambda i: {_proximal('m.c', '0', 'w.lam').replace('b[', 'w.b[').replace(', b)', ', w.b)').replace('norm', 'm.norm')}) FROM cv_walk w JOIN cv_mat m ON m.fold = w.fold WHERE w.t < {steps}),
cv_fit AS (SELECT w.fold, g, lam, h, list_transform(range(d), lambda i: CASE WHEN i = 0 THEN 1.0::DOUBLE ELSE -b[i + 1] END) AS r FROM cv_walk w JOIN cv_mat m ON m.fold = w.fold WHERE t = {steps}),
scores AS MATERIALIZED (SELECT fold, g, lam, list_dot_product(r, list_transform(h, lambda x: list_dot_product(x, r))) AS mse FROM cv_fit),
pick AS MATERIALIZED (SELECT arg_min(lam, (m, g)) AS lam FROM (SELECT g, any_value(lam) AS lam, avg(mse) AS m FROM scores GROUP BY g))"""


def regressions(steps: int = 400, lam: float | None = None, where: str = "true") -> str:
    """``theta (j, s, d, col)``: node-wise columns from ``cov`` at a fixed penalty or that of ``pick``, by proximal steps until rounding hides the rest."""
    pen = "(SELECT lam FROM pick)" if lam is None else f"{lam!r}::DOUBLE"
    return f"""
srow AS (SELECT j, list(s ORDER BY k) AS row FROM cov GROUP BY j),
smat AS MATERIALIZED (SELECT list(row ORDER BY j) AS s, count(*) AS d, max(list_sum(list_transform(row, lambda v: abs(v)))) AS norm, {pen} AS pen FROM srow),
walk AS (
  SELECT j, 0 AS t, list_transform(range(d), lambda i: 0.0::DOUBLE) AS b FROM srow, smat WHERE {where}
  UNION ALL
  SELECT w.j, w.t + 1, list_transform(range(m.d), lambda i: {_proximal('m.s', 'w.j', 'm.pen').replace('b[', 'w.b[').replace(', b)', ', w.b)').replace('norm', 'm.norm')}) FROM walk w, smat m WHERE w.t < {steps}),
fit AS (SELECT j, b, s, d, pen FROM walk, smat WHERE t = {steps}),
scaled AS (SELECT j, b, s, d, s[j + 1][j + 1] - 2 * list_dot_product(b, s[j + 1]) + list_sum(list_transform(range(d), lambda i: b[i + 1] * list_dot_product(s[i + 1], b))) + pen * list_sum(list_transform(b, lambda v: abs(v))) AS scale FROM fit),
theta AS MATERIALIZED (SELECT j, s, d, list_transform(range(d), lambda i: CASE WHEN i = j THEN 1 / scale ELSE -b[i + 1] / scale END) AS col FROM scaled)"""


#: Bias-removed entries of all ordered pairs: row products first, then one dot product a pair.
DEBIASED = """
pushed AS (SELECT j, list_transform(s, lambda r: list_dot_product(r, col)) AS v FROM theta),
deb AS (SELECT a.j AS j, b.j AS k, b.col[a.j + 1] AS theta, b.col[a.j + 1] - (list_dot_product(a.col, p.v) - a.col[b.j + 1]) / list_dot_product(a.col, a.s[a.j + 1]) AS theta_debiased
  FROM theta a, theta b JOIN pushed p ON p.j = b.j WHERE a.j <> b.j)"""


def directed_walks(d: int, n: int | str, tau: float | None = None, edges: str | None = None) -> str:
    """Decision of the connectivity sketch in closed form: what each seed reaches along its own neighbours, against the levels.

    ``edges (u, v)`` are directed; by default the entries of ``theta`` of at least the truncation rate.
    The degree is the number of non-zero entries of column 0, epsilon = 2 / (s d).
    """
    cut = f"0.5 * sqrt(ln({d}) / CAST({n} AS DOUBLE))" if tau is None else repr(tau)
    edges = edges or f"SELECT j AS u, i AS v FROM (SELECT j, unnest(range(d)) AS i, unnest(col) AS x FROM theta) WHERE i <> j AND abs(x) >= {cut}"
    levels = []
    for i in range(1, 16):
        u = unit_sql(key_sql(0, f"level{i}", "v").replace("AS STRING", "AS VARCHAR"), 1, "duckdb")
        levels.append(f"SELECT {i} AS level, v, size, row_number() OVER (ORDER BY {u}, v) AS r, least(ceil(32 * ln(4 * {d}) / ({2**i} * (2.0 / {d}))), {d}) AS m FROM reached WHERE {i} <= least(ceil(ln(4 * {d})), {d})")
    return f"""
next AS MATERIALIZED ({edges}),
reach AS (SELECT v AS root, v FROM range({d}) t(v) UNION SELECT r.root, n.v FROM reach r JOIN next n ON n.u = r.v),
reached AS MATERIALIZED (SELECT root AS v, count(*) AS size FROM reach GROUP BY root),
seeds AS ({' UNION ALL '.join(levels)}),
hits AS (SELECT * FROM seeds WHERE r <= m AND size < least(pow(2, level), {d})),
verdict AS (SELECT level, size FROM hits ORDER BY level, r LIMIT 1)"""


WALK_RESULT = "SELECT CASE WHEN count(*) = 0 THEN 'REJECT' ELSE 'ACCEPT' END AS decision, CAST(coalesce(max(level), 0) AS INTEGER) AS level_hit, CAST(coalesce(max(size), 0) AS DOUBLE) AS statistic FROM verdict"


def components_of(d: int, edges: str) -> str:
    """``home (v, component)`` of 0..d-1 under ``edges (u, v)``."""
    return f"""
linked AS MATERIALIZED ({edges}),
ways AS (SELECT u, v FROM linked UNION ALL SELECT v, u FROM linked),
spread AS (SELECT v AS root, v FROM range({d}) t(v) UNION SELECT r.root, w.v FROM spread r JOIN ways w ON w.u = r.v),
home AS (SELECT v, min(root) AS component FROM spread GROUP BY v)"""


def _mixed(name: str, source: str, keep: str) -> str:
    """Two multiply-and-shift rounds over the column ``x`` of ``source``, all modulo 2^64."""
    times = lambda c: f"CAST((CAST(x AS UHUGEINT) * CAST({c} AS UHUGEINT)) % CAST(18446744073709551616 AS UHUGEINT) AS UBIGINT)"
    return f"""
{name}1 AS (SELECT {keep}, xor(x, x >> 30) AS x FROM {source}), {name}2 AS (SELECT {keep}, {times(0xBF58476D1CE4E5B9)} AS x FROM {name}1),
{name}3 AS (SELECT {keep}, xor(x, x >> 27) AS x FROM {name}2), {name}4 AS (SELECT {keep}, {times(0x94D049BB133111EB)} AS x FROM {name}3),
{name} AS (SELECT {keep}, xor(x, x >> 31) AS x FROM {name}4)"""


def multipliers(rows: str, reps: int, seed: int = 0) -> str:
    """``gauss (row_id, b, g)``: one normal number per row of ``rows (row_id)`` and replicate, by hashes."""
    wrap = "CAST(({}) % CAST(18446744073709551616 AS UHUGEINT) AS UBIGINT)"
    first = wrap.format(f"CAST(row_id AS UHUGEINT) * CAST({0x9E3779B97F4A7C15} AS UHUGEINT) + CAST({seed * 1_000_003 + 1} + 2 * b AS UHUGEINT)")
    second = wrap.format(f"CAST(x AS UHUGEINT) + CAST(salt AS UHUGEINT)")
    return f"""
mk AS (SELECT row_id, b, {first} AS x FROM {rows}, range({reps}) t(b)), {_mixed('ma', 'mk', 'row_id, b')},
ms AS (SELECT row_id, b, which, {second} AS x FROM ma, (VALUES (0, {0x9E3779B97F4A7C15}::UBIGINT), (1, {0x3C6EF372FE94F82A}::UBIGINT)) s(which, salt)), {_mixed('mb', 'ms', 'row_id, b, which')},
mu AS (SELECT row_id, b, which, CAST(x >> 11 AS DOUBLE) / 9007199254740992.0 AS u FROM mb),
gauss AS (SELECT p.row_id, p.b, sqrt(-2 * ln(1 - p.u)) * cos(2 * pi() * q.u) AS g FROM mu p JOIN mu q ON p.row_id = q.row_id AND p.b = q.b WHERE p.which = 0 AND q.which = 1)"""


def quantile(alpha: float, reps: int, pairs: str = "a.j < b.j") -> str:
    """``tops (b, stat)`` and ``bound (c, n)``: the largest deviation over the pairs of the fitted columns, per replicate, and its quantile; ``zs`` are the centred cells."""
    return f"""
samples AS (SELECT DISTINCT row_id FROM zs), {multipliers('samples', reps)},
zl AS (SELECT row_id, list(z ORDER BY var_id) AS z FROM zs GROUP BY row_id),
pw AS MATERIALIZED (SELECT row_id, j, list_dot_product(z, col) AS w FROM zl, theta),
pairs AS MATERIALIZED (SELECT a.j, b.j AS k, list(a.w * b.w ORDER BY a.row_id) AS p FROM pw a JOIN pw b ON a.row_id = b.row_id AND {pairs} GROUP BY ALL),
middle AS (SELECT a.j, b.j AS k, list_dot_product(a.col, list_transform(b.s, lambda r: list_dot_product(r, b.col))) AS c FROM theta a, theta b),
gl AS MATERIALIZED (SELECT b, list(g ORDER BY row_id) AS g, sum(g) AS total, count(*) AS n FROM gauss GROUP BY b),
tops AS (SELECT g.b, max(abs(list_dot_product(p.p, g.g) - g.total * m.c) / sqrt(g.n)) AS stat FROM pairs p JOIN middle m ON m.j = p.j AND m.k = p.k, gl g GROUP BY g.b),
bound AS MATERIALIZED (SELECT quantile_cont(stat, {1 - alpha!r}) AS c, (SELECT count(*) FROM samples) AS n FROM tops),
screened AS MATERIALIZED (SELECT CAST(j AS BIGINT) AS u, CAST(k AS BIGINT) AS v FROM deb, bound WHERE j < k AND sqrt(n) * abs(theta_debiased) > c)"""


def cored(k: int, turns: int = 40) -> str:
    """``core (u, v)``: what is left of ``screened`` after vertices of degree below k are peeled; ``colourings`` of its vertices with k colours, one by one in id order."""
    return f"""
es AS (SELECT coalesce(list([u, v]), []) AS es FROM screened),
peel AS (SELECT es, 0 AS t FROM es UNION ALL SELECT list_filter(es, lambda e: len(list_filter(es, lambda f: f[1] = e[1] OR f[2] = e[1])) >= {k} AND len(list_filter(es, lambda f: f[1] = e[2] OR f[2] = e[2])) >= {k}), t + 1 FROM peel WHERE t < {turns}),
core AS (SELECT e[1] AS u, e[2] AS v FROM (SELECT unnest(es) AS e FROM peel WHERE t = {turns})),
cv AS (SELECT v, row_number() OVER (ORDER BY v) AS i FROM (SELECT u AS v FROM core UNION SELECT v FROM core)),
ce AS (SELECT a.i AS i, list(b.i) AS earlier FROM (SELECT u, v FROM core UNION ALL SELECT v, u FROM core) c JOIN cv a ON a.v = c.u JOIN cv b ON b.v = c.v AND b.i < a.i GROUP BY a.i),
painted AS (SELECT CAST([] AS INTEGER[]) AS colours UNION ALL SELECT list_append(p.colours, k) FROM painted p JOIN cv ON cv.i = len(p.colours) + 1 LEFT JOIN ce ON ce.i = cv.i, range({k}) t(k) WHERE k <= coalesce(list_max(p.colours), -1) + 1 AND len(list_filter(coalesce(ce.earlier, []), lambda e: p.colours[e] = k)) = 0)"""


# ---- graphs --------------------------------------------------------------

GEO = f"""
vertices AS (SELECT CAST(r_regionkey + {REGION} AS BIGINT) AS v FROM region UNION SELECT n_nationkey + {NATION} FROM nation UNION SELECT s_suppkey + {SUPPLIER} FROM supplier),
edges AS (SELECT CAST(n_regionkey + {REGION} AS BIGINT) AS u, CAST(n_nationkey + {NATION} AS BIGINT) AS v FROM nation UNION SELECT s_nationkey + {NATION}, s_suppkey + {SUPPLIER} FROM supplier)"""

PART_SUPP = f"""
edges AS (SELECT DISTINCT CAST(l_suppkey + {SUPPLIER} AS BIGINT) AS u, CAST(l_partkey + {PART} AS BIGINT) AS v FROM lineitem),
vertices AS (SELECT u AS v FROM edges UNION SELECT v FROM edges)"""


def key_chain(table: str = "lineitem", key: str = "l_partkey") -> str:
    """``links (u, v)`` between keys ``ks (v)`` of consecutive numbers."""
    return f"ks AS (SELECT DISTINCT {key} AS v FROM {table}), links AS (SELECT a.v AS u, b.v AS v FROM ks a JOIN ks b ON b.v = a.v + 1)"


def co_purchase(weight: int) -> str:
    return f"""
lines AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem),
edges AS (SELECT CAST(a.l_partkey AS BIGINT) AS u, CAST(b.l_partkey AS BIGINT) AS v FROM lines a JOIN lines b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY ALL HAVING count(*) >= {weight}),
vertices AS (SELECT u AS v FROM edges UNION SELECT v FROM edges)"""


def turn_chain(gamma: float | None = None, seed: int = 0) -> str:
    ids = "ids AS (SELECT DISTINCT conv_id * 1000 + turn AS v, conv_id, turn FROM conversations), vertices AS (SELECT v FROM ids),"
    inner = "SELECT a.v AS u, b.v AS v FROM ids a JOIN ids b ON a.conv_id = b.conv_id AND a.turn + 1 = b.turn"
    if gamma is None:
        return f"{ids} edges AS ({inner})"
    u = unit_sql(key_sql(seed, "turn", "u").replace("AS STRING", "AS VARCHAR"), 1, "duckdb")
    return f"""{ids}
spans AS (SELECT conv_id, min(v) AS first, max(v) AS last FROM ids GROUP BY conv_id),
linked AS ({inner} UNION ALL SELECT a.last, b.first FROM spans a JOIN spans b ON a.conv_id + 1 = b.conv_id),
edges AS (SELECT DISTINCT u, v FROM linked WHERE {u} >= {gamma!r})"""


def nation_trade(weight: int) -> str:
    return f"""
counts AS (SELECT c_nationkey AS a, s_nationkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL HAVING count(*) >= {weight} AND a <> b),
edges AS (SELECT DISTINCT CAST(least(a, b) AS BIGINT) AS u, CAST(greatest(a, b) AS BIGINT) AS v FROM counts),
vertices AS (SELECT CAST(n_nationkey AS BIGINT) AS v FROM nation)"""


#: Order lines between nations, and of counted pairs those with at least as many lines as the mean pair of their group.
TRADE_LINES = "trade AS (SELECT c_mktsegment AS segment, c_nationkey AS a, s_nationkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey)"


def busy_pairs(source: str, by: str = "") -> str:
    head, group = (f"{by}, ", f"PARTITION BY {by}") if by else ("", "")
    return f"SELECT {head}u, v FROM (SELECT *, sum(w) OVER ({group}) AS total, count(*) OVER ({group}) AS pairs FROM (SELECT {head}CAST(least(a, b) AS BIGINT) AS u, CAST(greatest(a, b) AS BIGINT) AS v, count(*) AS w FROM {source} GROUP BY ALL)) WHERE w * pairs >= total"


PAGES = f"""
hrefs AS (SELECT page_id, unnest(regexp_extract_all(html, '<a[^>]*href="([^"]*)"', 1)) AS href FROM pages),
edges AS (SELECT DISTINCT page_id AS u, CAST('0x' || substr(md5(href), 1, 13) AS BIGINT) + {URL} AS v FROM hrefs),
vertices AS (SELECT u AS v FROM edges UNION SELECT v FROM edges)"""

GADGET_ROWS = "gadget(graph, u, v) AS (VALUES " + ", ".join(f"('{g}', {min(e)}, {max(e)})" for g, (_, es) in GADGETS.items() for e in es) + ")"

BOTH = "both_ways AS (SELECT u, v FROM edges UNION ALL SELECT v, u FROM edges)"

#: Least vertex that each vertex reaches; for graphs whose components are not large.
COMPONENTS = f"""{BOTH},
reach AS (SELECT v AS root, v FROM vertices UNION SELECT r.root, b.v FROM reach r JOIN both_ways b ON r.v = b.u),
home AS (SELECT v, min(root) AS component FROM reach GROUP BY v)"""

#: Vertices reached from the least one of each component along walks of even and odd length.
PARITY = f"""{BOTH},
step AS (SELECT v AS root, v, 0 AS parity FROM vertices UNION SELECT s.root, b.v, 1 - s.parity FROM step s JOIN both_ways b ON s.v = b.u)"""


def hash_sample(table: str, m: int, seed: int, tag: str) -> str:
    u = unit_sql(key_sql(seed, tag, "v").replace("AS STRING", "AS VARCHAR"), 1, "duckdb")
    return f"(SELECT v FROM {table} ORDER BY {u}, v LIMIT {m})"


def cliques(edge_table: str = "edges") -> str:
    """All cliques of two or more vertices as ascending lists; the candidates of a clique are its common later neighbours."""
    return f"""
later AS (SELECT u, list(v ORDER BY v) AS nbrs FROM {edge_table} GROUP BY u),
grown AS (
  SELECT [u] AS clique, nbrs AS cand FROM later
  UNION ALL
  SELECT list_append(g.clique, g.v), list_intersect(g.cand, coalesce(l.nbrs, CAST([] AS BIGINT[]))) FROM (SELECT clique, cand, unnest(cand) AS v FROM grown) g LEFT JOIN later l ON l.u = g.v),
found AS (SELECT clique, len(clique) AS size FROM grown WHERE len(clique) > 1)"""
