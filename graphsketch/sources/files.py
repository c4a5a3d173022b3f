"""Files in and out: edge lists, matrices, results; and a data source for simulated rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from graphsketch.functions import estimators as est
from graphsketch.operators.graph import canonical
from graphsketch.sources.matrices import SampleMatrix

EDGES = "u long, v long"


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options: str) -> DataFrame:
    """A canonical edge table from Parquet, CSV or JSON with columns ``u`` and ``v``; the schema is fixed, not inferred."""
    if kind not in ("parquet", "csv", "json"):
        raise ValueError(f"no edge list format {kind!r}")
    return canonical(spark.read.schema(EDGES).options(**({"header": "true"} | options if kind == "csv" else options)).format(kind).load(path))


def read_matrix(spark: SparkSession, path: str, layout: str = "cells", missing: str = "error") -> SampleMatrix:
    schema = {"cells": "row_id long, var_id int, value double", "rows": "row_id long, x array<double>", "columns": "var_id int, x array<double>"}[layout]
    return SampleMatrix(spark.read.schema(schema).parquet(path), layout, missing)


def from_pandas(spark: SparkSession, frame: pd.DataFrame) -> SampleMatrix:
    """Rows of a numeric pandas frame, as one array each: d never becomes a number of columns."""
    x = frame.to_numpy(float)
    return SampleMatrix(spark.createDataFrame(((i, row.tolist()) for i, row in enumerate(x)), "row_id long, x array<double>"), "rows")


def write_columns(matrix: SampleMatrix, path: str, buckets: int = 64) -> None:
    """The column layout on disk, clustered by variable so that a few columns are read without the rest."""
    matrix.columns().repartitionByRange(buckets, "var_id").sortWithinPartitions("var_id").write.parquet(path)


def write_results(results: DataFrame, path: str, by: tuple[str, ...] = ("method",), kind: str = "parquet") -> None:
    """Trial results, partitioned for reports; or JSON lines."""
    writer = results.write.mode("overwrite")
    writer.json(path) if kind == "json" else writer.partitionBy(*by).parquet(path)


class _Block(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _SimulationReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.d, self.parts = int(options.get("n", 400)), int(options.get("d", 100)), int(options.get("partitions", 4))
        self.rho, self.seed = float(options.get("rho", 0.3)), int(options.get("seed", 0))

    def partitions(self) -> list[_Block]:
        cuts = np.linspace(0, self.n, self.parts + 1).astype(int)
        return [_Block(int(a), int(b)) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition: _Block) -> Iterator[tuple]:
        root = np.linalg.cholesky(est.chain_precision(self.d, self.rho)).T
        for i in range(partition.first, partition.last):
            # one generator per row: the rows do not hang on the partitioning
            yield i, np.linalg.solve(root, np.random.default_rng([self.seed, i]).standard_normal(self.d)).tolist()


class ChainSimulation(DataSource):
    """``spark.read.format("graphsketch_sim").option("n", ...)``: rows of the chain model."""

    @classmethod
    def name(cls) -> str:
        return "graphsketch_sim"

    def schema(self) -> str:
        return "row_id long, x array<double>"

    def reader(self, schema: object) -> DataSourceReader:
        return _SimulationReader(self.options)


def register_source(spark: SparkSession) -> None:
    spark.dataSource.register(ChainSimulation)
