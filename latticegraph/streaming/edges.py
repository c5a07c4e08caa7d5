"""Edges that arrive over time: windows, states, joins and appending to blocks."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from latticegraph.session import fresh_path

LATE = "1 hour"


def replay(spark: SparkSession, path: str, schema: StructType) -> DataFrame:
    """A stream over the files of a folder or one file, its times as timestamps."""
    folder, _, name = path.rpartition("/")
    stream = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All of a stream's results so far, through a file or memory sink, as a batch frame."""
    spark = stream.sparkSession
    if mode == "append":
        out = fresh_path(spark, "stream")
        stream.writeStream.format("parquet").option("checkpointLocation", fresh_path(spark, "stream-state")).option("path", out).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    out = fresh_path(spark, "stream")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/last")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", fresh_path(spark, "stream-state")).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/last")


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def distinct_edges(events: DataFrame, within: str | None = None) -> DataFrame:
    """The first event of every (user, topic) edge. State holds a row for every edge there is; given ``within``, only for
    those seen in that time before the watermark, and an edge that rests longer comes again."""
    keyed = events.withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    if within is None:
        return keyed.select("user_id", "k").dropDuplicates(["user_id", "k"])
    return keyed.withWatermark("ts", within).dropDuplicatesWithinWatermark(["user_id", "k"]).select("user_id", "k")


def out_degrees(events: DataFrame) -> DataFrame:
    """Running out-degree of every user."""
    return events.groupBy("user_id").agg(F.count("*").alias("outdeg"))


def with_static(events: DataFrame, table: DataFrame, on: str) -> DataFrame:
    """Events with the columns of a table; Spark broadcasts the table where it is small enough."""
    return events.join(table, on)


def click_to_purchase(events: DataFrame, first: str, then: str, within: str = "12 hours") -> DataFrame:
    """Pairs of events of one user, the second at most ``within`` after the first; both sides drop state by watermark."""
    a = events.where(F.col("event_type") == first).select("user_id", F.col("ts").alias("ts1"), F.col("event_id").alias("first_id")).withWatermark("ts1", LATE)
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("ts").alias("ts2"), F.col("event_id").alias("second_id")).withWatermark("ts2", LATE)
    return a.join(b, F.expr(f"user_id = u2 and ts2 >= ts1 and ts2 <= ts1 + interval {within}")).select("user_id", "first_id", "second_id")


def append_to_blocks(events: DataFrame, cut: Callable[[DataFrame], DataFrame], path: str) -> DataFrame:
    """Arriving edges cut into blocks and appended below ``path``, one folder per batch, so a repeated batch replaces itself."""
    spark = events.sparkSession

    def add(batch: DataFrame, batch_id: int) -> None:
        cut(batch).write.mode("overwrite").partitionBy("strip_id").parquet(f"{path}/batch={batch_id}")

    events.writeStream.foreachBatch(add).option("checkpointLocation", fresh_path(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("basePath", path).parquet(f"{path}/batch=*")
