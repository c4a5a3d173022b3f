"""SQL functions, sources, sinks and the entry points."""

import numpy as np
import pandas as pd
import pytest

import graphsketch
from graphsketch.sources import files


def test_sql_functions(spark):
    graphsketch.register(spark)
    row = spark.sql("SELECT levels(0.01D, 2, 100) AS l, sample_size_clique(0.24D, 0.05D, 823) AS m, soft_threshold(-3.0D, 1.0D) AS t").first()
    assert (row["l"], row["m"], row["t"]) == (6, 442, -2.0)
    b = spark.sql("SELECT lasso_column(array(1.0D, 0.5D, 0.5D, 1.0D), 0, 0.1D) AS b").first()["b"]
    assert np.allclose(b, [0, 0.4])
    g = spark.sql("SELECT gram_sum(x) AS g FROM VALUES (array(1.0D, 2.0D)), (array(0.0D, 1.0D)) AS t(x)").first()["g"]
    assert g == [1.0, 2.0, 2.0, 5.0]


def test_table_functions(spark):
    graphsketch.register(spark)
    edges = "array(named_struct('u', 0L, 'v', 1L), named_struct('u', 1L, 'v', 2L), named_struct('u', 0L, 'v', 2L), named_struct('u', 3L, 'v', 4L))"
    assert sorted(r["clique"] for r in spark.sql(f"SELECT * FROM maximal_cliques({edges})").collect()) == [[0, 1, 2], [3, 4]]
    assert [r["v"] for r in spark.sql(f"SELECT * FROM bounded_walk({edges}, 3L, 9)").collect()] == [3, 4]
    assert spark.sql("SELECT * FROM simulate_rows(7, 3, 0.3D, 1)").count() == 7


def test_simulation_source_does_not_hang_on_partitions(spark):
    graphsketch.register(spark)
    read = lambda p: spark.read.format("graphsketch_sim").option("n", 20).option("d", 4).option("partitions", p).load().orderBy("row_id").collect()
    assert read(1) == read(3) and len(read(2)) == 20


def test_edge_lists_and_matrices_on_disk(spark, tmp_path):
    df = spark.createDataFrame([(2, 1), (1, 2), (3, 3), (4, 1)], "u long, v long")
    for kind in ("parquet", "csv", "json"):
        path = str(tmp_path / kind)
        writer = df.write.option("header", "true") if kind == "csv" else df.write
        writer.format(kind).save(path)
        assert {tuple(r) for r in files.read_edges(spark, path, kind).collect()} == {(1, 2), (1, 4)}
    with pytest.raises(ValueError):
        files.read_edges(spark, "x", "xml")
    x = files.from_pandas(spark, pd.DataFrame(np.arange(12.0).reshape(4, 3) ** 1.5))
    files.write_columns(x, str(tmp_path / "cols"), 2)
    back = files.read_matrix(spark, str(tmp_path / "cols"), "columns")
    assert np.allclose(graphsketch.covariance(back).cov, graphsketch.covariance(x).cov)
    files.write_results(df.selectExpr("u", "'a' AS method"), str(tmp_path / "res"))
    assert spark.read.parquet(str(tmp_path / "res")).where("method = 'a'").count() == 4


def test_entry_and_registration(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1
    assert set(e.oracle_sql()) <= set(e.queries())
    assert all(callable(q) for q in e.queries().values())


def test_no_part_of_the_engine_needs_the_optional_subpackage():
    import pathlib

    root = pathlib.Path(graphsketch.__file__).parent
    for path in root.rglob("*.py"):
        if "llm" not in path.parts:
            assert "graphsketch.llm" not in path.read_text(), path
