"""Precision columns, bias removal, edge selection and their checks."""

from __future__ import annotations

import math
from collections.abc import Iterator
from statistics import NormalDist

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.functions import estimators as est
from graphsketch.functions.hashing import hash_normals
from graphsketch.operators.components import components
from graphsketch.operators.moments import Moments, covariance, fold_grams
from graphsketch.plans.durable import materialize
from graphsketch.sources.matrices import SampleMatrix

COLUMNS = "j int, support array<int>, coef array<double>, lambda double, iterations int, kkt_gap double"
#: Cells of the projected samples that may be broadcast to all replicates.
BROADCAST_CELLS = 50_000_000


def _columns(ids: np.ndarray, theta: np.ndarray, lam: float, sweeps: np.ndarray, gap: np.ndarray) -> pd.DataFrame:
    support = [np.flatnonzero(theta[:, c]).astype(np.int32) for c in range(len(ids))]
    return pd.DataFrame({"j": ids.astype(np.int32), "support": support, "coef": [theta[s, c] for c, s in enumerate(support)], "lambda": lam, "iterations": sweeps.astype(np.int32), "kkt_gap": gap})


def fit_columns(spark: SparkSession, moments: Moments, lam: float, ids: list[int] | None = None, estimator: str = "nodewise", tasks: int | None = None, **kw: object) -> DataFrame:
    """Columns of the estimate as tasks over a broadcast covariance.

    ``nodewise`` and ``clime`` fit columns on their own, so only ``ids`` cost
    anything; ``glasso`` is symmetric and solves block by block.
    """
    wanted = np.arange(moments.d) if ids is None else np.unique(ids)
    if estimator == "glasso":
        return fit_glasso(spark, moments, lam).where(F.col("j").isin(*wanted.tolist()) if ids is not None else F.lit(True))
    if estimator not in ("nodewise", "clime"):
        raise ValueError(f"no estimator {estimator!r}")
    cov = spark.sparkContext.broadcast(moments.cov)

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            at = frame["id"].to_numpy(int)
            if estimator == "nodewise":
                yield _columns(at, *(lambda t, s, g: (t, lam, s, g))(*est.nodewise_precision(cov.value, at, lam, **kw)))
            else:
                theta, taken = est.clime_precision(cov.value, at, lam)
                unit = np.zeros_like(theta)
                unit[at, np.arange(len(at))] = 1
                yield _columns(at, theta, lam, taken, np.maximum(np.abs(cov.value @ theta - unit).max(axis=0) - lam, 0))

    parts = max(1, min(tasks or spark.sparkContext.defaultParallelism, len(wanted)))
    return spark.createDataFrame(pd.DataFrame({"id": wanted}), "id int").repartition(parts, "id").mapInPandas(kernel, COLUMNS)


def fit_glasso(spark: SparkSession, moments: Moments, lam: float) -> DataFrame:
    """Graphical lasso, split exactly into the components of large covariances; one task per block."""
    j, k = np.nonzero(np.triu(np.abs(moments.cov) > lam, 1))
    links = spark.createDataFrame(pd.DataFrame({"u": j.astype(np.int64), "v": k.astype(np.int64)}), "u long, v long")
    blocks = components(links, spark.range(moments.d).withColumnRenamed("id", "v"))
    cov = spark.sparkContext.broadcast(moments.cov)

    def block(rows: pd.DataFrame) -> pd.DataFrame:
        at = np.sort(rows["v"].to_numpy(int))
        sub, turns = est.glasso_precision(cov.value[np.ix_(at, at)], lam)
        theta = np.zeros((len(cov.value), len(at)))
        theta[at] = sub
        return _columns(at, theta, lam, np.full(len(at), turns), np.zeros(len(at)))

    return blocks.groupBy("component").applyInPandas(block, COLUMNS)


def fit_columns_wide(x: SampleMatrix, lam: float, ids: list[int], max_rounds: int = 30) -> DataFrame:
    """Node-wise columns where d-by-d moments cannot exist: the column layout, one response set at a time.

    Each round computes, in one pass, all inner products of the columns with
    the current residuals; variables above the penalty become active, the
    active ones are gathered (their number is bounded by the sparsity) and
    solved; it ends when no inactive variable violates optimality.
    """
    spark = x.spark
    cols = x.columns()

    def gather(which: list[int]) -> dict[int, np.ndarray]:
        got = cols.where(F.col("var_id").isin(*which)).toPandas()
        return {int(v): np.asarray(a, float) - np.mean(a) for v, a in zip(got["var_id"], got["x"], strict=True)}

    held = gather(ids)
    n = len(next(iter(held.values())))
    active = {j: [] for j in ids}
    solved = {j: (np.zeros(0), held[j]) for j in ids}
    for rounds in range(1, max_rounds + 1):
        names = spark.sparkContext.broadcast((np.array(ids), np.stack([solved[j][1] for j in ids])))

        def screen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            who, residual = names.value
            for batch in batches:
                right = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
                score = np.abs(residual @ (right - right.mean(axis=1, keepdims=True)).T) / right.shape[1]
                k = batch.column(0).to_numpy(zero_copy_only=False)
                r, c = np.nonzero(score > lam * (1 + 1e-9) + 1e-12)
                yield pa.RecordBatch.from_arrays([pa.array(who[r].astype(np.int32)), pa.array(k[c].astype(np.int32))], ["j", "k"])

        fresh = cols.mapInArrow(screen, "j int, k int").where("j <> k").toPandas()
        new = {j: sorted(set(g["k"]) - set(active[j])) for j, g in fresh.groupby("j")}
        new = {j: ks for j, ks in new.items() if ks}
        if not new:
            break
        held |= gather(sorted({int(k) for ks in new.values() for k in ks} - held.keys()))
        for j, ks in new.items():
            active[j] = sorted({*active[j], *map(int, ks)})
            z = np.stack([held[k] for k in [*active[j], j]])
            b, _ = est.lasso_columns(z @ z.T / n, np.array([len(active[j])]), lam)
            solved[j] = (b[:-1, 0], held[j] - b[:-1, 0] @ z[:-1])
    rows = []
    for j in ids:
        b, residual = solved[j]
        scale = residual @ residual / n + lam * np.abs(b).sum()
        entries = sorted([(j, 1 / scale), *((k, -v / scale) for k, v in zip(active[j], b, strict=True) if v)])
        rows.append((j, [e[0] for e in entries], [float(e[1]) for e in entries], lam, rounds, 0.0))
    return spark.createDataFrame(rows, COLUMNS)


def fit_columns_ml(x: SampleMatrix, lam: float, ids: list[int]) -> dict[int, np.ndarray]:
    """Regression coefficients by the built-in elastic net, as a cross-check for small d."""
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.regression import LinearRegression

    out = {}
    for j in ids:
        rest = F.filter("x", lambda _, i: i != j)
        data = x.rows().select(F.element_at("x", j + 1).alias("label"), array_to_vector(rest).alias("features"))
        model = LinearRegression(elasticNetParam=1.0, regParam=lam, standardization=False, tol=1e-10, maxIter=500, solver="l-bfgs").fit(data)
        out[j] = np.insert(model.coefficients.toArray(), j, 0.0)
    return out


def fit_columns_binary(spark: SparkSession, x: SampleMatrix, lam: float, ids: list[int] | None = None) -> DataFrame:
    """Logistic neighbourhoods of 0/1 variables; the rows, whose number is checked, are broadcast."""
    n, d = x.n, x.d
    if n * d > BROADCAST_CELLS:
        raise ValueError(f"{n} x {d} cells are too many to broadcast; take fewer rows")
    data = np.stack([np.asarray(v, float) for v in x.rows().orderBy("row_id").toPandas()["x"]])
    if not np.isin(data, (0, 1)).all():
        raise ValueError("the binary family needs values 0 and 1")
    sent = spark.sparkContext.broadcast(data)

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            at = frame["id"].to_numpy(int)
            b = est.logistic_columns(sent.value, at, lam)
            yield _columns(at, b, lam, np.zeros(len(at)), np.zeros(len(at)))

    wanted = list(range(d)) if ids is None else ids
    return spark.createDataFrame([(int(i),) for i in wanted], "id int").repartition(max(1, min(len(wanted), spark.sparkContext.defaultParallelism)), "id").mapInPandas(kernel, COLUMNS)


def dense_columns(columns: DataFrame, d: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids, d x ids matrix) from column rows; the sparse rows are bounded by ids and sparsity."""
    got = columns.select("j", "support", "coef").toPandas().sort_values("j")
    theta = np.zeros((d, len(got)))
    for c, (s, v) in enumerate(zip(got["support"], got["coef"], strict=True)):
        theta[np.asarray(s, int), c] = v
    return got["j"].to_numpy(int), theta


# ---- tuning --------------------------------------------------------------


def lambda_grid(cov: np.ndarray, vertex: int, size: int = 50, ratio: float = 100.0) -> np.ndarray:
    top = np.abs(np.delete(cov[:, vertex], vertex)).max(initial=0.0)
    return top * np.logspace(0, -math.log10(ratio), size)


def cv_scores(grams: list[Moments], vertex: int, grid: np.ndarray, center: bool = True, patience: int | None = None) -> np.ndarray:
    """Mean squared prediction error of ``vertex``, per fold and penalty, from fold moments alone.

    The grid is walked from the largest penalty on, all folds at once, to its
    end, along each fold's path of optima; where a path ends early, by steps from
    the last optimum.  With ``patience`` the walk ends once the least mean lies so many
    penalties back, and the scores of the smaller penalties are infinite.
    """
    from graphsketch.operators.moments import combined

    rests = [combined([g for i, g in enumerate(grams) if i != f], center) for f in range(len(grams))]
    covs = np.stack([r.cov for r in rests])
    means = np.stack([r.mean if center else np.zeros_like(r.mean) for r in rests])
    seconds = np.stack([h.cov / h.n - np.outer(h.mean, m) / h.n - np.outer(m, h.mean) / h.n + np.outer(m, m) for h, m in zip(grams, means, strict=True)])
    out = np.full((len(grams), len(grid)), np.inf)
    b, top = np.zeros(covs.shape[:2]), np.linalg.eigvalsh(covs)[:, -1:]
    paths = [est.LassoPath(c, vertex) for c in covs]
    for g, lam in enumerate(grid):
        for f, path in enumerate(paths):
            fit = path.to(float(lam))
            b[f] = est.lasso_over_folds(covs[f : f + 1], vertex, float(lam), b[f : f + 1], top=top[f : f + 1])[0] if fit is None else fit
        r = -b
        r[:, vertex] = 1.0
        out[:, g] = np.einsum("fk,fkl,fl->f", r, seconds, r)
        if patience is not None and g - int(out[:, : g + 1].mean(axis=0).argmin()) >= patience:
            break
    return out


def lambda_by_cv(x: SampleMatrix, vertex: int = 0, folds: int = 10, grid: int = 50, rule: str = "min", seed: int = 0, patience: int | None = None) -> float:
    """Penalty by cross-validation of one variable's regression: one scan gives the moments of all folds."""
    return choose_lambda(fold_grams(x, folds, seed), vertex, grid, rule, patience)


def choose_lambda(grams: list[Moments], vertex: int = 0, grid: int = 50, rule: str = "min", patience: int | None = None) -> float:
    from graphsketch.operators.moments import combined

    grams = [g for g in grams if g.n]
    lams = lambda_grid(combined(grams).cov, vertex, grid)
    scores = cv_scores(grams, vertex, lams, patience=patience)
    mean = scores.mean(axis=0)
    best = int(mean.argmin())
    if rule == "1se":
        best = int(np.flatnonzero(mean <= mean[best] + scores[:, best].std(ddof=1) / math.sqrt(len(grams)))[0])
    return float(lams[best])


def degree_of_column(theta: np.ndarray, count_diagonal: bool = True) -> int:
    return max(1, int(np.count_nonzero(theta)) - (not count_diagonal))


# ---- bias removal and thresholds -----------------------------------------


def debiased_entries(columns: DataFrame, moments: Moments, pairs: DataFrame | None = None, symmetrize: str = "none", beyond: float | None = None, fitted: tuple[np.ndarray, np.ndarray] | None = None) -> DataFrame:
    """``(j, k, theta, theta_debiased)`` for ``pairs (j, k)``, whose columns must both be in ``columns``.

    Without ``pairs``: all j < k among the columns, as one blocked product per
    task, so no table of pairs exists; with ``beyond`` only entries of larger
    magnitude leave the tasks.  ``symmetrize`` combines both directions of a
    pair by ``mean`` or ``min`` (of magnitudes).
    """
    spark, d = columns.sparkSession, moments.d
    schema = "j int, k int, theta double, theta_debiased double"
    if pairs is None:
        ids, theta = dense_columns(columns, d) if fitted is None else fitted
        sent = spark.sparkContext.broadcast((ids, theta, moments.cov))

        def blocks(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            names, t, cov = sent.value
            scale = (t * cov[:, names]).sum(axis=0)
            for frame in frames:
                for lo in range(0, len(frame), 64):
                    at = frame["id"].to_numpy(int)[lo : lo + 64]
                    part = t[:, at]
                    clean = part[names] - (t.T @ (cov @ part) - t[names[at]].T) / scale[:, None]
                    if symmetrize != "none":
                        back = (t[names[at]] - (part.T @ (cov @ t) - part[names].T) / scale[at][:, None]).T
                        clean = (clean + back) / 2 if symmetrize == "mean" else np.where(np.abs(clean) <= np.abs(back), clean, back)
                    keep = np.arange(len(names))[:, None] < at
                    if beyond is not None:
                        keep &= np.abs(clean) > beyond
                    r, c = np.nonzero(keep)
                    yield pd.DataFrame({"j": names[r], "k": names[at[c]], "theta": part[names[r], c], "theta_debiased": clean[r, c]})

        tasks = max(1, min(len(ids), 4 * spark.sparkContext.defaultParallelism))
        return spark.range(len(ids)).repartition(tasks, "id").mapInPandas(blocks, schema)
    left = columns.select("j", F.col("support").alias("sj"), F.col("coef").alias("cj"))
    right = columns.select(F.col("j").alias("k"), F.col("support").alias("sk"), F.col("coef").alias("ck"))
    cov = spark.sparkContext.broadcast(moments.cov)

    def kernel(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for lo in range(0, len(frame), 4096):
                f = frame.iloc[lo : lo + 4096]
                tj, tk = np.zeros((d, len(f))), np.zeros((d, len(f)))
                for c, (sj, cj, sk, ck) in enumerate(zip(f["sj"], f["cj"], f["sk"], f["ck"], strict=True)):
                    tj[np.asarray(sj, int), c], tk[np.asarray(sk, int), c] = cj, ck
                j, k = f["j"].to_numpy(int), f["k"].to_numpy(int)
                yield pd.DataFrame({"j": f["j"], "k": f["k"], "theta": tk[j, np.arange(len(f))], "theta_debiased": est.debiased(tj, tk, cov.value, j, k)})

    directed = pairs.select("j", "k")
    if symmetrize != "none":
        directed = directed.unionAll(pairs.select(F.col("k").alias("j"), F.col("j").alias("k")))
    got = directed.join(left, "j").join(right, "k").select("j", "k", "sj", "cj", "sk", "ck").mapInPandas(kernel, schema)
    if symmetrize != "none":
        lo, hi = F.least("j", "k").alias("j"), F.greatest("j", "k").alias("k")
        one = F.avg if symmetrize == "mean" else lambda c: F.min_by(c, F.abs(c))
        got = got.groupBy(lo, hi).agg(one("theta").alias("theta"), one("theta_debiased").alias("theta_debiased"))
    return got if beyond is None else got.where(F.abs("theta_debiased") > beyond)


def statistic_max(sums: np.ndarray, n: int, pairs: tuple[np.ndarray, np.ndarray] | None, scale: np.ndarray | float, two_sided: bool) -> float:
    """Largest scaled entry of a replicate's sums over the pairs, or over all pairs of a symmetric matrix."""
    if pairs is not None:
        return est.multiplier_maximum(sums, n, *pairs, scale, two_sided)
    x = sums / np.sqrt(n) / scale
    np.fill_diagonal(x, 0.0 if two_sided else -np.inf)
    return float(max(np.abs(x).max() if two_sided else x.max(), 0.0)) if len(x) > 1 else 0.0


def multiplier_quantile(x: SampleMatrix, columns: DataFrame, moments: Moments, pairs: DataFrame | None, alpha: float, reps: int = 500, seed: int = 0, two_sided: bool = True, studentize: bool = False, engine: str = "auto", fitted: tuple[np.ndarray, np.ndarray] | None = None) -> float:
    """Quantile of the largest deviation over ``pairs`` by Gaussian multiplier replicates; over all pairs of the columns for None.

    ``broadcast`` sends the projected samples (n times sampled columns, checked
    against a bound) to tasks of whole replicates; ``rows`` leaves the samples
    where they are, and partitions send sums per replicate.  Multipliers are
    hashes of row and replicate, so both engines and every partitioning agree.
    Listed pairs go to the driver; their number is checked against the same bound.
    """
    if not 0 < alpha < 1:
        raise ValueError(f"alpha must lie in (0, 1), not {alpha}")
    spark = columns.sparkSession
    ids, theta = dense_columns(columns, moments.d) if fitted is None else fitted
    places = None
    if pairs is not None:
        at = {int(v): i for i, v in enumerate(ids)}
        listed = pairs.select("j", "k").limit(BROADCAST_CELLS + 1).toPandas()
        if len(listed) > BROADCAST_CELLS:
            raise ValueError("too many listed pairs: pass None for all pairs of the columns")
        places = listed["j"].map(at).to_numpy(int), listed["k"].map(at).to_numpy(int)
    if len(ids) < 2 or (places is not None and not len(places[0])):
        return 0.0
    center = theta.T @ moments.cov @ theta
    spread = est.pair_spread(center) if studentize else 1.0
    scale = spread[places] if studentize and places is not None else spread
    sent = spark.sparkContext.broadcast((theta, moments.mean))

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t, mean = sent.value
        for batch in batches:
            z = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1) - mean
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(z @ t), pa.list_(pa.float64()))], ["row_id", "w"])

    projected = x.rows().mapInArrow(project, "row_id long, w array<double>")
    if engine == "auto":
        engine = "broadcast" if moments.n * len(ids) <= BROADCAST_CELLS else "rows"
    fixed = spark.sparkContext.broadcast((center, places, scale))
    if engine == "broadcast":
        got = projected.toPandas().sort_values("row_id")
        w = spark.sparkContext.broadcast((got["row_id"].to_numpy(), np.stack(got["w"])))

        def replicate(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            (names, z), (middle, where, unit) = w.value, fixed.value
            for frame in frames:
                found = []
                for b in frame["id"]:
                    g = hash_normals(names, seed, int(b))
                    found.append(statistic_max((z * g[:, None]).T @ z - g.sum() * middle, len(z), where, unit, two_sided))
                yield pd.DataFrame({"stat": found})

        stats = spark.range(reps).repartition(max(1, min(reps, spark.sparkContext.defaultParallelism))).mapInPandas(replicate, "stat double")
    else:
        m = len(ids)

        def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names, parts = [], []
            for batch in batches:
                names.append(batch.column(0).to_numpy(zero_copy_only=False))
                parts.append(batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, m))
            if names:
                who, z = np.concatenate(names), np.concatenate(parts)
                for b in range(reps):
                    g = hash_normals(who, seed, b)
                    yield pa.RecordBatch.from_pydict({"b": pa.array([b], pa.int32()), "sums": [((z * g[:, None]).T @ z - g.sum() * fixed.value[0]).tobytes()]})

        def largest(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
            total = sum(np.frombuffer(v) for v in frame["sums"]).reshape(m, m)
            return pd.DataFrame({"stat": [statistic_max(total, moments.n, *fixed.value[1:], two_sided)]})

        stats = projected.mapInArrow(sums, "b int, sums binary").groupBy("b").applyInPandas(largest, "stat double")
    return float(stats.agg(F.percentile("stat", F.lit(1 - alpha))).first()[0])


def bonferroni_quantile(pairs: int, alpha: float, two_sided: bool = True, exact: bool = False) -> float:
    """Threshold of a studentised maximum over ``pairs`` by the normal approximation."""
    share = 1 - (1 - alpha) ** (1 / max(pairs, 1)) if exact else alpha / max(pairs, 1)
    return -NormalDist().inv_cdf(share / (2 if two_sided else 1))


def p_values(entries: DataFrame, columns: DataFrame, n: int) -> DataFrame:
    """Adds ``z`` and ``p`` from the asymptotic spread of the bias-removed entries.

    The normal tail is a rational approximation: its relative error is 0.05 %
    at z = 4 and 2 % at z = 10.
    """
    diag = columns.select("j", F.element_at("coef", F.array_position("support", F.col("j")).cast("int")).alias("djj"))
    joined = entries.join(diag, "j").join(diag.select(F.col("j").alias("k"), F.col("djj").alias("dkk")), "k")
    z = F.sqrt(F.lit(float(n))) * F.col("theta_debiased") / F.sqrt(F.col("djj") * F.col("dkk") + F.col("theta") * F.col("theta"))
    # two-sided normal tail by a rational approximation of the error function
    t = 1 / (1 + F.lit(0.3275911) * F.abs(F.col("z")) / np.sqrt(2))
    tail = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429)))) * F.exp(-F.col("z") * F.col("z") / 2)
    return joined.withColumn("z", z).withColumn("p", F.least(F.lit(1.0), tail)).select(*entries.columns, "z", "p")


def select_edges(x: SampleMatrix, moments: Moments, columns: DataFrame, pairs: DataFrame | None = None, alpha: float = 0.05, **kw: object) -> DataFrame:
    """Pairs whose entries exceed the simultaneous quantile: family-wise error at most ``alpha`` in the limit."""
    fitted = dense_columns(columns, moments.d)
    c = multiplier_quantile(x, columns, moments, pairs, alpha, fitted=fitted, **kw)
    return debiased_entries(columns, moments, pairs, beyond=c / math.sqrt(moments.n), fitted=fitted).select("j", "k", "theta_debiased")


def select_edges_fdr(entries: DataFrame, columns: DataFrame, n: int, q: float = 0.05) -> DataFrame:
    """Step-up selection at false discovery rate ``q`` over the pairs of ``entries``.

    The number selected is the largest r with r p-values up to ``q r / m``.
    From r = m down, r is replaced by the count of p-values up to its bound until
    it stays; each turn is a count, so no task ranks all pairs.
    """
    tested = materialize(p_values(entries, columns, n), "fdr")
    m = r = tested.count()
    while r:
        below = tested.where(F.col("p") <= F.lit(q) * r / m).count()
        if below == r:
            break
        r = below
    return tested.where(F.col("p") <= F.lit(q) * r / max(m, 1) if r else F.lit(False)).select("j", "k", "theta_debiased", "p")


# ---- checks --------------------------------------------------------------


def parameter_space(theta: np.ndarray, c: float, bound: float, s: int) -> dict[str, float | bool]:
    """Whether a precision matrix lies in the model: symmetry, eigenvalues, l1 norm, column sparsity."""
    least = float(np.linalg.eigvalsh((theta + theta.T) / 2)[0])
    norm, degree = float(np.abs(theta).sum(axis=0).max()), int((theta != 0).sum(axis=0).max())
    symmetric = bool(np.allclose(theta, theta.T))
    return {"symmetric": symmetric, "least_eigenvalue": least, "l1_norm": norm, "column_sparsity": degree, "inside": symmetric and least >= 1 / c and norm <= bound and degree <= s}


def growth_terms(n: int, d: int, s: int) -> dict[str, float]:
    """The two terms that must vanish for the quantile to be valid in the limit."""
    return {"dimension": math.log(d * n) ** 7 / n, "sparsity": s * s * math.log(d * n) ** 4 / n}


def standard_moments(x: SampleMatrix, scale: bool = True) -> Moments:
    return covariance(x, scale=scale)
