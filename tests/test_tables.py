"""Queries that once made their data up: they read a given table, and agree with their SQL."""

import glob
import os
from collections import Counter
from itertools import product

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from graphsketch.functions.hashing import key_normals, normal_sql
from graphsketch.operators import experiments

MOVED = (
    "d_to_class",
    "d_to_properties",
    "s_chain_smallest_eigen",
    "t_cost_model",
    "t_level_plan",
    "t_sample_sizes",
    "t_theory_bounds",
    "s_chain_precision",
    "s_planted_chain_edges",
    "w_error_table",
    "w_family_wise_error",
    "w_subgraph_trials",
)


@pytest.mark.parametrize("name", MOVED)
def test_query_reads_a_table_and_equals_its_sql(spark, sf01, name):
    got = entry.queries()[name](spark, sf01)
    assert got.inputFiles()
    if name not in entry.oracle_sql():
        assert got.count() > 0
        return
    con = duckdb.connect()
    for path in glob.glob(f"{sf01}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(path).removesuffix('.parquet')} AS SELECT * FROM '{path}'")
    want = con.execute(entry.oracle_sql()[name])
    assert got.columns == [c[0] for c in want.description]
    rows = want.fetchall()
    assert rows and Counter(map(tuple, got.collect())) == Counter(rows)


def test_error_table_covers_the_whole_published_grid(spark, sf, monkeypatch):
    asked = {}
    monkeypatch.setattr(experiments, "run_trials_over", lambda spark, sf_dir, trials, **options: asked.update(trials=trials, **options) or trials.selectExpr("*", "'ACCEPT' AS decision", "0.0D AS seconds", "0L AS regressions"))
    got = entry.queries()["w_error_table"](spark, sf).collect()
    assert asked.get("patience") is None and asked["trials"].distinct().count() == 28_800
    cells = {(r["n"], r["d"], r["rho"], r["gamma"], r["method"]) for r in got}
    assert cells == set(product(*(experiments.GRID[c] for c in ("n", "d", "rho", "gamma")), experiments.METHODS))
    assert {r["trials"] for r in got} == {200}


def test_noise_of_a_trial_is_that_of_its_keys(spark):
    rows, cols = np.array([1, 7, 1 << 40]), np.array([2, 33])
    got = key_normals("400:0.3:null", rows, cols)
    z = normal_sql("concat('400:0.3:null:', CAST(r AS STRING), ':', CAST(c AS STRING))")
    for i, r in enumerate(rows):
        for j, c in enumerate(cols):
            assert abs(spark.sql(f"SELECT {z} AS z FROM (SELECT {r}L AS r, {c}L AS c)").first()["z"] - got[i, j]) < 1e-12
