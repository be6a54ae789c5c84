"""Streaming forms of the event analyses. Each runs to the end of its input and returns what it wrote."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.workspace import materialize, new_path
from ..sources.tables import SCHEMAS


def event_stream(spark: SparkSession, sf_dir: str, repeat: int = 1) -> DataFrame:
    """The events as a stream. Its file holds timestamps without a zone; a watermark needs them with one (UTC)."""
    path = f"{sf_dir}/events.parquet"
    stream = spark.readStream.schema(SCHEMAS["events"]).parquet(path) if _is_dir(spark, path) else spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    out = stream.withColumn("ts", F.col("ts").cast("timestamp"))
    return out if repeat == 1 else out.withColumn("again", F.explode(F.sequence(F.lit(1), F.lit(repeat)))).drop("again")


def _is_dir(spark: SparkSession, path: str) -> bool:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()


def by_day(spark: SparkSession, sf_dir: str, shuffled: bool = False) -> DataFrame:
    """Events dealt into files by day, as a stream of one file a trigger; ``shuffled``: old days come after new ones."""
    path = new_path(spark, "event-days")
    events = spark.read.schema(SCHEMAS["events"]).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    # one file for each third of the month; their write order is the stream's order
    third = F.least(F.floor((F.dayofmonth("ts") - 1) / 10), F.lit(2))
    for k in (2, 0, 1) if shuffled else (0, 1, 2):
        events.filter(third == k).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a query to the end of its input into files and read them back. Complete mode keeps the last trigger's rows."""
    spark, out, state = stream.sparkSession, new_path(stream.sparkSession, "stream-out"), new_path(stream.sparkSession, "stream-state")

    def put(batch: DataFrame, epoch: int) -> None:
        # a batch that is tried again replaces its own files, so nothing is doubled
        batch.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")

    run = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start()
    run.awaitTermination()
    found = spark.read.schema(_with_epoch(stream)).parquet(out)
    if mode == "complete":
        found = found.filter(F.col("epoch") == found.agg(F.max("epoch")).first()[0])
    return found.drop("epoch") if mode != "update" else found


def _with_epoch(df: DataFrame):
    from pyspark.sql import types as T

    return T.StructType([*df.schema.fields, T.StructField("epoch", T.LongType())])


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")


def clicks_to_purchases(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases of a user up to ``within`` after a click: both sides' state is bounded by watermarks and the range."""
    c = clicks.filter("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("ct"), F.col("event_id").alias("click_id")).withWatermark("ct", within)
    p = purchases.filter("event_type = 'purchase'").select(F.col("user_id").alias("pu"), F.col("ts").alias("pt"), F.col("event_id").alias("purchase_id")).withWatermark("pt", within)
    return c.join(p, F.expr(f"cu = pu AND pt >= ct AND pt <= ct + interval {within}")).select("click_id", "purchase_id")


def running_counts(events: DataFrame) -> DataFrame:
    """Counts per event type in keyed state; an update for every trigger in which the type occurred."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n]})

    return events.groupBy("event_type").applyInPandasWithState(update, "event_type string, n long", "n long", "update", GroupStateTimeout.NoTimeout)


def feed_delta(events: DataFrame, table, key: str = "event_id") -> None:
    """Append every trigger's rows to a delta table; a batch that is tried again is recognised by its epoch."""
    state = new_path(events.sparkSession, "feed-state")
    take: Callable = lambda batch, epoch: table.append(batch, stream=state, epoch=epoch)
    events.writeStream.foreachBatch(take).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def restarted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts after a stop between two deliveries: the second run starts at the checkpoint and reads only what is new."""
    source, state, out = (new_path(spark, n) for n in ("restart-in", "restart-state", "restart-out"))
    events = spark.read.schema(SCHEMAS["events"]).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for part in (0, 1):
        events.filter(F.col("event_id") % 2 == part).write.mode("append").parquet(source)
        stream = spark.readStream.schema(events.schema).parquet(source)
        stream.select("event_id").writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return materialize(spark.read.parquet(out), "restarted").agg(F.count("*").alias("rows"), F.count_distinct("event_id").alias("events"))
