"""Streams over the events: windows, duplicates, joins, delta groups and keyed state."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import Files, scratch


def events_stream(spark: SparkSession, sf_dir: str, files_per_batch: int | None = None, glob: str = "events.parquet") -> DataFrame:
    """The events files as a stream; event times become instants, which watermarks need."""
    schema = spark.read.option("pathGlobFilter", glob).parquet(sf_dir).schema
    reader = spark.readStream.schema(schema).option("pathGlobFilter", glob)
    raw = (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", key: list[str] | None = None) -> DataFrame:
    """Run a stream over what is there and return its result as a table in the shared folder.

    Append results go to files.  A complete result is the last batch's.  An update result names the
    rows that changed, so for each ``key`` the row of the last batch that has it counts.
    """
    spark = stream.sparkSession
    folder = scratch(spark, "streams")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state")
        q.outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")
    if mode == "update" and not key:
        raise ValueError("an update result needs the key of its rows")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={number}")

    q = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{folder}/state").outputMode(mode)
    q.trigger(availableNow=True).start().awaitTermination()
    done = sorted(int(f.split("=")[1]) for f in Files(spark).folders(f"{folder}/out") if f.startswith("batch="))
    if not done:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{folder}/out/batch={done[-1]}")
    every = spark.read.schema(stream.schema).parquet(*[f"{folder}/out/batch={n}" for n in done])
    number = F.regexp_extract(F.col("_metadata.file_path"), "/batch=([0-9]+)/", 1).cast("long")
    rest = [c for c in stream.columns if c not in key]
    last = every.withColumn("_gw_batch", number).groupBy(*key).agg(F.max_by(F.struct(*rest), "_gw_batch").alias("_gw_row"))
    return last.select(*key, "_gw_row.*").select(*stream.columns)


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    w = events.withWatermark("ts", "1 day").groupBy(F.window("ts", width), "event_type")
    return w.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("value").cast("decimal(18,4)")).alias("total")).select(
        F.col("window.start").alias("window_start"), "event_type", "n", "total"
    )


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    w = events.withWatermark("ts", "1 day").groupBy(F.window("ts", width, step), "event_type")
    return w.agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("window_start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    w = events.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id")
    return w.agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("window_start"), "user_id", "n")


def deduplicated(events: DataFrame) -> DataFrame:
    """One event per user, kind and day; state goes once the watermark has passed the day."""
    day = events.withColumn("day", F.date_trunc("day", "ts"))
    return day.withWatermark("day", "2 days").dropDuplicates(["user_id", "event_type", "day"]).select("user_id", "event_type", "day")


def clicks_then_purchases(clicks: DataFrame, purchases: DataFrame, hours: int = 1) -> DataFrame:
    """Two streams joined within an interval; both sides' watermarks bound the state."""
    a = clicks.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("ct")).withWatermark("ct", "1 hour")
    b = purchases.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("pu"), F.col("ts").alias("pt")).withWatermark("pt", "1 hour")
    near = F.expr(f"cu = pu AND pt > ct AND pt <= ct + interval {hours} hours")
    return a.join(b, near).select("click_id", "purchase_id")


def enriched(events: DataFrame, customers: DataFrame) -> DataFrame:
    """A stream joined with a static table."""
    return events.join(customers, F.col("user_id") == F.col("c_custkey")).select("event_id", "user_id", "c_mktsegment")


def delta_group(spark: SparkSession, events: DataFrame, folder: str, key: str = "user_id") -> DataFrame:
    """Each micro-batch becomes a sorted delta, named by its batch id; a batch sent twice is written once."""
    files = Files(spark)

    def write(batch: DataFrame, number: int) -> None:
        path = f"{folder}/delta={number}"
        if not files.exists(f"{path}/_SUCCESS"):
            batch.repartition(F.col(key)).sortWithinPartitions(key, "event_id").write.mode("overwrite").parquet(path)

    q = events.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/_state").trigger(availableNow=True)
    q.start().awaitTermination()
    return spark.read.parquet(*[f"{folder}/{d}" for d in files.folders(folder) if d.startswith("delta=")])


def running_totals(events: DataFrame) -> DataFrame:
    """Per user: events so far and the largest value, kept in state across batches."""

    def step(key, batches, state: GroupState):
        n, top = state.get if state.exists else (0, float("-inf"))
        for b in batches:
            n, top = n + len(b), max(top, float(b["value"].max()))
        state.update((n, top))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "top": [top]})

    return events.groupBy("user_id").applyInPandasWithState(
        step, "user_id long, n long, top double", "n long, top double", "update", GroupStateTimeout.NoTimeout
    )
