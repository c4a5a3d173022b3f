"""Durable intermediate tables.

Iterative jobs cut their lineage by writing Parquet to the folder that the
cluster names in ``spark.checkpoint.dir``: every executor sees it, so the loss
of an executor never loses an intermediate result.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder for intermediate tables.

    ``spark.checkpoint.dir`` where it is set; else the checkpoint folder set on
    the context; else, in local mode only, a new temporary folder; else a
    folder below the warehouse, which all executors share, if one was named.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    current = sc._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if sc.master.startswith("local[") or sc.master == "local":
        made = "file://" + tempfile.mkdtemp(prefix="graphsketch-")
    else:
        warehouse = sc.getConf().get("spark.sql.warehouse.dir")
        if not warehouse:
            raise RuntimeError("no folder that all executors share: set spark.checkpoint.dir or spark.sql.warehouse.dir")
        made = warehouse.rstrip("/") + "/_intermediate"
    sc.setCheckpointDir(made)
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A path that no other call gets, below :func:`shared_dir`."""
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back."""
    return stored(df, tag)[0]


def stored(df: DataFrame, tag: str) -> tuple[DataFrame, str]:
    """As :func:`materialize`, with the path, for a later :func:`release`."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def release_all(spark: SparkSession) -> None:
    """Delete every intermediate table of this application; results that read one must have been written before."""
    release(spark, f"{shared_dir(spark)}/{spark.sparkContext.applicationId}")


def release(spark: SparkSession, path: str) -> None:
    """Delete a table that nothing will read again."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
