"""Event streams: windows, sessions, distinct faves and joins, replayed with an available-now trigger."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankscope.plans.staging import shared_dir

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream of its files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parquet*")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need instants


def drained(stream: DataFrame, mode: str = "append", base: str | None = None) -> DataFrame:
    """Runs stream over all that is there, and returns what it has put out; results go to Parquet in the shared folder, or to memory for complete mode. With the base of an earlier run it goes on there."""
    spark = stream.sparkSession
    base = base or f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/state")
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    name = f"out_{uuid.uuid4().hex}"
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def tumbling(events: DataFrame, size: str = "1 hour") -> DataFrame:
    """Events and value by type and window."""
    w = F.window("ts", size)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, size: str = "2 hours", slide: str = "1 hour") -> DataFrame:
    """Share of purchases among the events of each sliding window."""
    w = F.window("ts", size, slide)
    return events.groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "purchase").alias("faves")).select(F.col("w.start").alias("start"), "n", "faves", F.round(F.col("faves") / F.col("n"), 6).alias("share"))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Searches as sessions of a user."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


#: No event comes so late; behind it every session is over.
LAST = "9999-01-01"


def closed_sessions(events: DataFrame, gap: str = "6 hours", late: str = "40 days") -> DataFrame:
    """All sessions of a stream that has an end, put out once by the tasks, not gathered on the driver.

    When the events are through, the query goes on with one more row far ahead, so that the
    watermark passes all sessions. That row's own session stays open.
    """
    spark = events.sparkSession
    base = f"{shared_dir(spark)}/sessions-{uuid.uuid4().hex}"
    place = spark._jvm.org.apache.hadoop.fs.Path(f"{base}/end")
    place.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(place)
    end = spark.readStream.schema(events.schema).parquet(f"{base}/end")
    found = sessions(events.unionByName(end).withWatermark("ts", late), gap)
    drained(found, base=base)
    row = [F.lit(LAST if f.name == "ts" else None).cast(f.dataType).alias(f.name) for f in events.schema]
    spark.range(1).select(*row).write.mode("append").parquet(f"{base}/end")
    return drained(found, base=base).where(F.col("start") < LAST)


def distinct_faves(events: DataFrame, late: str = "40 days") -> DataFrame:
    """One fave a user, day and position, however often it is sent."""
    faves = events.where("event_type = 'purchase'").select("ts", "user_id", F.to_date("ts").alias("day"), F.get_json_object("props", "$.k").cast("int").alias("k"))
    keyed = faves.withWatermark("ts", late) if faves.isStreaming else faves
    drop = keyed.dropDuplicatesWithinWatermark if faves.isStreaming else keyed.dropDuplicates
    return drop(["user_id", "day", "k"]).select("user_id", "day", "k")


def faves_after_views(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Purchases with a view of the same user at most `within` before: an interval join of two streams."""
    v = events.where("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("ts").alias("viewed"))
    f = events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    if events.isStreaming:
        v, f = v.withWatermark("viewed", late), f.withWatermark("ts", late)
    near = F.expr(f"viewed <= ts and viewed >= ts - interval {within}")
    return f.join(v, (F.col("user_id") == F.col("viewer")) & near).select("event_id", "viewed", "ts")


def with_labels(events: DataFrame, static: DataFrame) -> DataFrame:
    """A stream joined with a table."""
    return events.join(static, "event_type").select("event_id", "event_type", "weight")


def late_stream(events: DataFrame, middle: str) -> DataFrame:
    """The events as a stream of three files, the later half first in two of them: what lies before the middle comes late.

    Two come first because a batch drops what the batch before it would have called late.
    """
    import time

    spark = events.sparkSession
    path = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    later = events.where(F.col("ts") >= middle)
    for part in (later.where("event_id % 2 = 0"), later.where("event_id % 2 <> 0"), events.where(F.col("ts") < middle)):
        part.coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def counted_in_time(events: DataFrame, late: str, size: str = "1 hour") -> DataFrame:
    """Events by window, each put out once its window lies behind the watermark; rows behind the watermark of the batch before are dropped."""
    w = F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
