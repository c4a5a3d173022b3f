"""Moments of a stream of events, kept up to date bin by bin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.plans.durable import scratch_path, stored

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, name: str = "events.parquet", files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream; ``ts`` is turned into the session's time for watermarks."""
    stream = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true")
    return stream.parquet(folder).withColumn("at", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Feed all there is to a durable table and return it."""
    spark = stream.sparkSession
    out, state = scratch_path(spark, name), scratch_path(spark, f"{name}-state")
    query = stream.writeStream.outputMode(mode).format("parquet").option("checkpointLocation", state).option("path", out).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def run_complete(stream: DataFrame, name: str) -> DataFrame:
    """As :func:`run_to_end` for an aggregate that is complete after every batch: the last batch's table stays."""
    spark = stream.sparkSession
    out, state = scratch_path(spark, name), scratch_path(spark, f"{name}-state")
    query = stream.writeStream.outputMode("complete").foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).option("checkpointLocation", state).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Sum and count per window and type; rows later than ``late`` behind the newest are dropped."""
    w = F.window("at", width)
    return stream.withWatermark("at", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = F.window("at", width, step)
    return stream.withWatermark("at", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(stream: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    w = F.session_window("at", gap)
    return stream.withWatermark("at", late).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


class RunningMoments:
    """Count, sums and sums of products of the variables, merged batch by batch.

    The state is a durable table of partial sums ``(j, k, n, sj, sk, sjk)``,
    written anew for each batch under its own path, so a batch that is run
    again after a failure replaces nothing that it needs.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.state, self.done = spark, None, -1

    def merge(self, rows: DataFrame, batch_id: int) -> None:
        """``rows (row_id, x)``: whole observations; a batch id that was merged already is left out."""
        if batch_id <= self.done:
            return
        z = rows.select("row_id", F.posexplode("x").alias("j", "xj"))
        other = z.select("row_id", F.col("j").alias("k"), F.col("xj").alias("xk"))
        part = z.join(other, "row_id").where("j <= k").groupBy("j", "k").agg(F.count("*").alias("n"), F.sum("xj").alias("sj"), F.sum("xk").alias("sk"), F.sum(F.col("xj") * F.col("xk")).alias("sjk"))
        if self.state is not None:
            part = part.unionByName(self.state).groupBy("j", "k").agg(*[F.sum(c).alias(c) for c in ("n", "sj", "sk", "sjk")])
        self.state, _ = stored(part, "running-moments")
        self.done = batch_id

    def covariance(self) -> DataFrame:
        return self.state.select("j", "k", (F.col("sjk") / F.col("n") - F.col("sj") * F.col("sk") / (F.col("n") * F.col("n"))).alias("s"))

    def attach(self, stream: DataFrame, name: str = "moments"):
        """Start merging every micro-batch of ``stream (row_id, x)``."""
        return stream.writeStream.foreachBatch(self.merge).option("checkpointLocation", scratch_path(self.spark, f"{name}-state")).trigger(availableNow=True).start()


def _earlier(tops: DataFrame, level: int, most_levels: int = 3) -> DataFrame:
    """``(block, earlier)``: the largest ``top`` of all blocks before each, by running maxima inside groups of 4,096 blocks and the same over the groups.

    At the last level one task holds what is left: a row for 4,096 ** 4 rows.
    """
    from pyspark.sql import Window

    if level == most_levels:
        return tops.withColumn("earlier", F.max("top").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1))).drop("top")
    inside = Window.partitionBy("group").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    grouped = tops.withColumn("group", F.floor(F.col("block") / 4096))
    above = _earlier(grouped.groupBy(F.col("group").alias("block")).agg(F.max("top").alias("top")), level + 1, most_levels)
    joined = grouped.withColumn("inside", F.max("top").over(inside)).join(above.select(F.col("block").alias("group"), F.col("earlier").alias("outside")), "group")
    return joined.select("block", F.greatest(F.col("inside"), F.col("outside")).alias("earlier"))


def late_rows(events: DataFrame, width_seconds: int, allowed_seconds: int) -> DataFrame:
    """``(bin, kept, late)`` under arrival by event_id: a row is late if it is more than the allowance behind the newest before it.

    The batch form of what a watermark does when every row is its own batch.
    """
    from pyspark.sql import Window

    second = F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")
    day = F.floor(F.col("sec") / 86400)
    # newest before each row: running maximum inside days of arrival, then over days
    before = Window.partitionBy("block").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = events.select("event_id", second.alias("sec")).withColumn("block", F.floor(F.col("event_id") / 4096))
    tops = rows.groupBy("block").agg(F.max("sec").alias("top"))
    tops = _earlier(tops, 0)
    seen = rows.withColumn("inner", F.max("sec").over(before)).join(tops, "block").withColumn("newest", F.greatest(F.coalesce("inner", F.lit(-1)), F.coalesce("earlier", F.lit(-1))))
    late = F.col("sec") < F.col("newest") - allowed_seconds
    return seen.withColumn("day", day).groupBy(F.floor(F.col("sec") / width_seconds).alias("bin")).agg(F.sum(F.when(late, 0).otherwise(1)).alias("kept"), F.sum(F.when(late, 1).otherwise(0)).alias("late"))
