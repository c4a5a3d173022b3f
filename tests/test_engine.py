"""Spark stages against each other, against numpy, and against small truths."""

import numpy as np
import pandas as pd
import pytest

from graphsketch.catalogue import planted
from graphsketch.functions import estimators as est
from graphsketch.functions import search
from graphsketch.functions.hashing import draw, draw_values
from graphsketch.operators import baselines, connectivity, distance, experiments, metrics, moments, precision, subgraph
from graphsketch.operators import graph as g
from graphsketch.operators.components import components
from graphsketch.plans import ir
from graphsketch.sources import graphs, matrices
from graphsketch.sources.matrices import SampleMatrix


def matrix(spark, x):
    return SampleMatrix(spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(x)], "row_id long, x array<double>"), "rows")


def chain(n=300, d=8, rho=0.3, seed=0, gone=None):
    return est.colour_noise(np.random.default_rng(seed).standard_normal((n, d)), est.chain_precision(d, rho, gone))


def edges_of(spark, pairs):
    return spark.createDataFrame([(int(a), int(b)) for a, b in pairs], "u long, v long")


def test_layouts_and_engines_give_one_covariance(spark):
    x = chain()
    rows = matrix(spark, x)
    want = np.cov(x.T, bias=True)
    assert np.allclose(moments.covariance(rows).cov, want, atol=1e-10)
    for other in (SampleMatrix(rows.cells()), SampleMatrix(rows.columns(), "columns")):
        assert np.allclose(moments.covariance(other).cov, want, atol=1e-10)
    frame = moments.from_frame(moments.covariance_frame(rows), len(x)).cov
    assert np.allclose(frame, want, atol=1e-10)
    cross = moments.cross_columns(rows, [2, 5]).toPandas()
    assert np.allclose(cross["s"], want[cross["j"], cross["k"]], atol=1e-10)
    folds = moments.fold_grams(rows, 3)
    assert sum(f.n for f in folds) == len(x)
    assert np.allclose(moments.combined(folds).cov, want, atol=1e-10)


@pytest.mark.parametrize("parts", [1, 4, 16])
def test_results_do_not_hang_on_partitions(spark, parts):
    x = matrix(spark, chain())
    spread = SampleMatrix(x.df.repartition(parts), "rows")
    got = connectivity.sketch_test(spread, lam=0.1, seed=1).collect()
    assert got == connectivity.sketch_test(x, lam=0.1, seed=1).collect()


def test_missing_values(spark):
    df = spark.createDataFrame([(0, [1.0, None]), (1, [2.0, float("nan")]), (2, [3.0, 5.0]), (3, [4.0, 7.0])], "row_id long, x array<double>")
    with pytest.raises(Exception, match="null"):
        moments.covariance(SampleMatrix(df, "rows"))
    assert np.isclose(moments.covariance(SampleMatrix(df, "rows", "zero")).mean[1], 3.0)
    assert np.isclose(moments.covariance(SampleMatrix(df, "rows", "mean")).mean[1], 6.0)
    assert moments.covariance(SampleMatrix(df, "rows", "drop_row")).n == 2
    ragged = spark.createDataFrame([(0, [1.0]), (1, [2.0, 3.0])], "row_id long, x array<double>")
    with pytest.raises(Exception, match="ragged"):
        moments.covariance(SampleMatrix(ragged, "rows"))
    flat = matrix(spark, np.c_[np.arange(5.0), np.ones(5)])
    with pytest.raises(ValueError, match="constant"):
        moments.covariance(flat)
    assert moments.covariance(flat, constant="drop").d == 1


def test_rank_correlation_ignores_monotone_maps(spark):
    x = chain(80, 4)
    a = moments.rank_correlation(matrix(spark, x)).orderBy("j", "k").toPandas()
    b = moments.rank_correlation(matrix(spark, np.exp(x))).orderBy("j", "k").toPandas()
    assert np.allclose(a["s"], b["s"])
    c = moments.rank_correlation(matrix(spark, x), "kendall").orderBy("j", "k").toPandas()
    assert np.abs(a["s"] - c["s"]).max() < 0.25


def test_columns_as_tasks_equal_the_kernel_and_the_wide_engine(spark):
    x = chain()
    m = moments.covariance(matrix(spark, x))
    ids, theta = precision.dense_columns(precision.fit_columns(spark, m, 0.05, [1, 4], tol=1e-12), m.d)
    want, _, _ = est.nodewise_precision(m.cov, np.array([1, 4]), 0.05, tol=1e-12)
    assert ids.tolist() == [1, 4] and np.allclose(theta, want)
    _, wide = precision.dense_columns(precision.fit_columns_wide(matrix(spark, x), 0.05, [1, 4]), m.d)
    assert np.allclose(wide, want, atol=1e-6)


def test_built_in_elastic_net_agrees(spark):
    x = chain(200, 5)
    m = moments.covariance(matrix(spark, x))
    b, _ = est.lasso_columns(m.cov, np.array([2]), 0.05, tol=1e-12)
    assert np.allclose(precision.fit_columns_ml(matrix(spark, x), 0.05, [2])[2], b[:, 0], atol=1e-4)


def test_sampled_columns_give_the_edges_of_all_columns(spark):
    x = matrix(spark, chain(400, 10, 0.35))
    kw = {"lam": 0.05, "reps": 60, "seed": 2}
    a = subgraph.screen(x, [0, 1, 2, 5, 6], 0.025, estimate="sample", **kw)
    b = subgraph.screen(x, [0, 1, 2, 5, 6], 0.025, estimate="all", **kw)
    assert a.edges == b.edges and a.quantile == b.quantile and a.regressions < b.regressions


def test_bootstrap_engines_agree_and_behave(spark):
    x = matrix(spark, chain())
    m = moments.covariance(x)
    cols = precision.fit_columns(spark, m, 0.05).persist()
    few = spark.createDataFrame([(0, 1), (2, 3)], "j int, k int")
    many = None
    q = lambda pairs, alpha, engine="broadcast": precision.multiplier_quantile(x, cols, m, pairs, alpha, 80, engine=engine)
    assert np.isclose(q(few, 0.1), q(few, 0.1, "rows"))
    assert q(many, 0.1) >= q(few, 0.1) and q(few, 0.05) >= q(few, 0.3)
    assert precision.bonferroni_quantile(10, 0.05) > precision.bonferroni_quantile(10, 0.05, exact=True)


def test_components_against_union_find(spark):
    rng = np.random.default_rng(0)
    for pairs in ([(i, i + 1) for i in range(60)], rng.integers(0, 200, (150, 2)).tolist(), [(0, i) for i in range(1, 50)], []):
        parent = list(range(400))

        def find(v):
            while parent[v] != v:
                v = parent[v]
            return v

        for a, b in pairs:
            parent[max(find(a), find(b))] = min(find(a), find(b))
        got = components(edges_of(spark, pairs), spark.range(200).withColumnRenamed("id", "v")).toPandas()
        assert len(got) == 200 and all(find(v) == c for v, c in zip(got["v"], got["component"], strict=True))


def test_known_graph_closed_form_equals_walks(spark):
    pairs = [(i, i + 1) for i in range(40) if i % 11]
    edges, vertices = edges_of(spark, pairs), spark.range(41).withColumnRenamed("id", "v")
    eps = 0.02
    got = connectivity.sketch_test_graph(edges, vertices, 2, eps).first()
    _, adj = search.adjacency(range(41), pairs)
    hit = None
    for level, m, cap in connectivity.fm.level_plan(eps, 2, 41):
        for s in draw_values(list(range(41)), m, 0, f"level{level}"):
            found, _ = search.bounded_walk(s, lambda v: search.bits(adj[v]), cap)
            if hit is None and len(found) < min(cap, 41):
                hit = level
    assert got["level_hit"] == hit and got["decision"] == ("ACCEPT" if hit else "REJECT")
    whole = edges_of(spark, [(i, i + 1) for i in range(40)])
    for seed in range(3):
        assert connectivity.sketch_test_graph(whole, vertices, 2, eps, seed).first()["decision"] == "REJECT"


def test_walks_cores_and_colours(spark):
    edges = g.canonical(edges_of(spark, [(1, 0), (0, 1), (1, 2), (2, 2), (2, 0), (3, 4)]))
    assert edges.count() == 4
    reach = g.bounded_bfs(edges, spark.createDataFrame([(0,), (3,)], "v long"), cap=10).toPandas()
    assert set(reach[reach["seed"] == 3]["v"]) == {3, 4} and len(reach) == 5
    assert {tuple(r) for r in g.k_core(edges, 2).collect()} == {(0, 1), (1, 2), (0, 2)}
    assert not g.is_bipartite(edges) and g.is_bipartite(edges.where("u = 3"))
    assert [tuple(r) for r in g.triangles(edges).orderBy("v").collect()] == [(0, 1), (1, 1), (2, 1)]
    assert subgraph.max_clique(edges) == [0, 1, 2] and subgraph.colorable(edges, 3) and not subgraph.colorable(edges, 2)
    assert subgraph.chromatic_number(edges, graphs.ends(edges)) == 3
    assert g.degrees(edges, spark.range(6).withColumnRenamed("id", "v")).count() == 6


def test_max_spanning_tree(spark):
    rng = np.random.default_rng(3)
    w = np.triu(rng.integers(1, 50, (9, 9)), 1)
    rows = [(i, j, float(w[i, j])) for i in range(9) for j in range(i + 1, 9)]
    tree = g.max_spanning_tree(spark.createDataFrame(rows, "u long, v long, w double")).toPandas()
    assert len(tree) == 8 and tree["w"].sum() == sum((w + w.T)[a, b] for a, b in baselines.spanning_tree((w + w.T).astype(float)))


def test_symmetrize(spark):
    cells = spark.createDataFrame([(0, 1, 2.0), (1, 0, -1.0), (0, 2, 3.0)], "j int, k int, value double")
    got = {rule: {(r["j"], r["k"]): r["value"] for r in g.symmetrize(cells, rule).collect()} for rule in ("or", "and", "min", "mean")}
    assert got["or"] == {(0, 1): 2.0, (0, 2): 3.0} and got["and"] == {(0, 1): -1.0, (0, 2): 0.0}
    assert got["mean"] == {(0, 1): 0.5, (0, 2): 1.5} and got["min"] == got["and"]


def test_distance_axioms(spark):
    a, b = edges_of(spark, [(0, 1), (1, 2)]), edges_of(spark, [(0, 1), (2, 3)])
    value = lambda x, y, form: distance.graph_distance(x, y, 2, 4, form).first()["dist"]
    for form in distance.FORMS:
        assert value(a, a, form) == 0 and value(a, b, form) == value(b, a, form) and 0 <= value(a, b, form) <= 1
    assert value(a, b, "slot_min") <= value(a, b, "slot")
    got = distance.to_connected(b, spark.range(4).withColumnRenamed("id", "v"), 2).first()
    assert got["components"] == 2 and got["dist_lb"] == 0.25


def test_estimated_tests_on_planted_data(spark, sf01):
    assert connectivity.sketch_test(planted(spark, sf01, 800, 30, 0.35, 0.5)).first()["decision"] == "ACCEPT"
    assert connectivity.sketch_test(planted(spark, sf01, 800, 30, 0.35, 0.0)).first()["decision"] == "REJECT"
    one = connectivity.sketch_test(matrix(spark, chain(200, 8)), lam=10.0).first()
    assert one["decision"] == "ACCEPT" and one["level_hit"] == 1 and len(one["witness"]) == 1
    assert subgraph.sketch_coloring(planted(spark, sf01, 400, 12, 0.35, 0.0), 2, 0.9, reps=60, lam=0.05).first()["decision"] == "ACCEPT"
    local, tasks = (connectivity.sketch_test(matrix(spark, chain()), lam=0.1, engine=e).first() for e in ("local", "spark"))
    assert local == tasks


def test_modes_and_growth(spark):
    x = matrix(spark, chain(400, 12, 0.3, gone=np.array([5])))
    for mode in connectivity.MODES:
        for symmetric in ("explored", "and", "or"):
            row = connectivity.sketch_test(x, lam=0.1, mode=mode, symmetric=symmetric).first()
            assert row["decision"] in ("ACCEPT", "REJECT") and row["regressions"] <= 12
    lazy, eager = (connectivity.sketch_test(x, lam=0.1, growth=gr).first()["decision"] for gr in ("lazy", "eager"))
    assert lazy == eager


def test_given_estimate_and_edge_rules(spark):
    entries = spark.createDataFrame([(0, 1, 1.0), (1, 2, 1.0), (0, 2, 1.0), (2, 3, 0.01)], "j int, k int, theta_debiased double")
    assert subgraph.sketch_coloring_given(spark, entries, 2.0, 100, 4, 2, 0.9, m=4).first()["decision"] == "REJECT"
    assert subgraph.sketch_coloring_given(spark, entries, 10.0, 100, 4, 2, 0.9, m=4).first()["decision"] == "ACCEPT", "equal to the quantile is not above it"
    assert subgraph.sketch_clique_given(spark, entries, 2.0, 100, 4, 0.75, 0.1, m=4).first()["decision"] == "REJECT"
    with pytest.raises(ValueError):
        subgraph.check_density(0.1, 0.2)


def test_sampling_on_frames_equals_values(spark):
    df = spark.range(40).withColumnRenamed("id", "v")
    assert [r["v"] for r in draw(df, 7, 2, "t").collect()] == draw_values(list(range(40)), 7, 2, "t")


def test_plans_are_rewritten_and_run(spark):
    p = ir.plan_for("clique", 300, 823, 0.24)
    assert p.fit.ids == "sample" and p.structure.reduce and p.draw.m == 442
    assert ir.plan_for("clique", 300, 100, 0.24).draw.m is None
    c = ir.plan_for("connectivity", 400, 100, 0.01)
    assert c.fit.memo and c.structure.early_exit and c.debias.mode == "support" and "memoize" in c.explain()
    x = matrix(spark, chain(200, 8))
    assert ir.run(c, x, lam=0.1).count() == 1
    assert ir.run(ir.plan_for("coloring", 200, 8, 0.9), x, eps=0.9, lam=0.1, reps=40).first()["test"] == "sketch_coloring"


def test_trials_and_measures(spark):
    trials = experiments.simulate_trials(spark, {"n": (200,), "d": (20,), "rho": (0.35,), "gamma": (0.5,)}, reps=2)
    out = experiments.run_trials(trials, folds=3, grid=8).persist()
    assert out.count() == 16 and metrics.error_table(out).count() == 4
    assert metrics.error_cube(out).count() > 4
    table = metrics.rejection_rate(out, ["method", "hypothesis"]).toPandas()
    assert ((table["low"] <= table["rate"]) & (table["rate"] <= table["high"] + 1e-12)).all()
    nul = out.where("method = 'direct_clime' AND hypothesis = 'null'").toPandas()
    assert (nul["decision"] == "ACCEPT").all()
    a, b = edges_of(spark, [(0, 1), (1, 2)]), edges_of(spark, [(0, 1), (2, 3), (3, 4)])
    row = metrics.edge_confusion(a, b).first()
    assert (row["hits"], row["false_edges"]) == (1, 1) and row["precision"] == 0.5
    assert subgraph.recovery(np.array([1, 2]), np.array([2, 3]), np.array([1, 2]))["of_sampled"] == 1.0
    seconds, frame = metrics.timed(lambda: spark.range(10))
    assert seconds > 0 and frame.count() == 10
    assert metrics.min_signal(est.chain_precision(5, 0.3)) == 0.3


def test_subgraph_trials_tell_null_from_alternative(spark):
    done = experiments.run_subgraph_trials(experiments.subgraph_trials(spark, sizes=(48,), reps=2)).toPandas()
    assert len(done) == 12 and (done["seconds"] > 0).all()
    assert (done[done["hypothesis"] == "alternative"]["decision"] == "REJECT").all()
    assert (done[done["hypothesis"] == "null"]["decision"] == "ACCEPT").mean() >= 0.8
    rings = experiments.planted_graph("rings", 12, 6)
    assert (rings.sum(axis=0) == 2).all() and np.linalg.eigvalsh(np.eye(12) + 0.3 * rings)[0] > 0.3


def test_family_wise_error_is_low(spark):
    row = metrics.family_wise_error(experiments.family_wise_trials(spark, n=400, d=8, reps=24, boot=100)).first()
    assert row["reps"] == 24 and row["fwer"] <= 0.25


def test_false_discovery_selection_contains_strong_edges(spark):
    x = chain(600, 8, 0.35)
    m = moments.covariance(matrix(spark, x))
    cols = precision.fit_columns(spark, m, 0.05)
    pairs = None
    got = {(r["j"], r["k"]) for r in precision.select_edges_fdr(precision.debiased_entries(cols, m, pairs), cols, m.n, 0.1).collect()}
    assert {(i, i + 1) for i in range(7)} <= got and len(got) <= 10


def test_fixture_matrices(spark, sf):
    for name in matrices.FIXTURES:
        options = {"n": 20, "d": 10} if name == "planted_noise" else {"d": 10} if name == "doc_terms" else {}
        x = matrices.load_matrix(spark, sf, name, **options)
        assert x.n > 0 and x.d > 0 and x.cells().count() == x.n * x.d, name
    with pytest.raises(ValueError):
        matrices.load_matrix(spark, sf, "none")
    with pytest.raises(ValueError):
        SampleMatrix(spark.range(1), "rows")


def test_running_moments_ignore_a_repeated_batch(spark):
    from graphsketch.streaming.incremental import RunningMoments

    x = chain(40, 3)
    state = RunningMoments(spark)
    for i in range(2):
        state.merge(matrix(spark, x[20 * i : 20 * i + 20]).df, i)
    state.merge(matrix(spark, x[20:]).df, 1)
    got = state.covariance().toPandas()
    assert np.allclose(got["s"], np.cov(x.T, bias=True)[got["j"], got["k"]])


def test_subset_of_queries_against_sql(spark, sf):
    duckdb = pytest.importorskip("duckdb")
    from graphsketch.catalogue import ORACLE_SQL, QUERIES

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name in ("g_components_geo", "t_sample_sizes", "d_slot_distance", "o_edge_set_algebra", "k_debiased_entries", "c_sketch_connectivity_turns"):
        a = QUERIES[name](spark, sf).toPandas()
        b = con.execute(ORACLE_SQL[name]).fetchdf()
        assert sorted(a.columns) == sorted(b.columns), name
        cols = sorted(a.columns)
        left, right = (df[cols].astype(str).sort_values(cols).reset_index(drop=True) for df in (a, b))
        pd.testing.assert_frame_equal(left, right, check_dtype=False)
