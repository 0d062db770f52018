"""Lock requests as a stream: source, repeated requests, contention by window, sessions, and a sink that can be replayed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def requests(spark: SparkSession, folder: str, late: str = "1 hour") -> DataFrame:
    """Lock requests (event_id, ts, user_id, k, mode) of events as files arrive; rows later than `late` are dropped downstream."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events*").parquet(folder)
    return shaped(rows).withWatermark("ts", late)


def shaped(events: DataFrame) -> DataFrame:
    """The same for any events, batch or stream."""
    mode = F.when(F.col("event_type").isin("signup", "purchase"), "X").otherwise("S")
    return events.where("event_type <> 'error'").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", F.get_json_object("props", "$.k").cast("int").alias("k"), mode.alias("mode"))


def once(stream: DataFrame) -> DataFrame:
    """Repeated requests within the watermark count once."""
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def contention(stream: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Requests, exclusive ones and about how many keys, by tumbling or sliding window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    n = stream.groupBy(w).agg(F.count("*").alias("requests"), F.count_if(F.col("mode") == "X").alias("exclusive"), F.approx_count_distinct("k").alias("n_keys"))
    return n.select(F.col("window.start").alias("start"), "requests", "exclusive", "n_keys")


def sessions(stream: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Transactions as sessions of a user; a session still open at the last watermark isn't out yet."""
    return stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("requests")).select("user_id", F.col("w.start").alias("begin_ts"), "requests")


def replayable(path: str):
    """For foreachBatch: a batch overwrites its own folder, so that a repeated one leaves the same rows."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write
