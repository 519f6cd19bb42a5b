"""Edge streams: deltas, windowed link counts, and incremental degrees."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import shared_dir


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events as a stream with a proper event time."""
    schema = spark.read.parquet(path).schema
    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def user_links(events: DataFrame) -> DataFrame:
    """(ts, src, dst): user to the key of each event."""
    return events.select("ts", F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("src"), F.concat(F.lit("k"), F.get_json_object("props", "$.k")).alias("dst")).filter("src is not null and dst is not null")


def windowed_links(links: DataFrame, window: str = "1 day", late: str = "40 days") -> DataFrame:
    """Link counts by window; rows later than ``late`` are dropped once the watermark has passed."""
    w = links.withWatermark("ts", late).groupBy(F.window("ts", window).alias("w"), "src", "dst").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("start"), "src", "dst", "n")


def new_links(links: DataFrame, late: str = "40 days") -> DataFrame:
    """First sight of each link: deduplication with state bounded by the watermark."""
    return links.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def run_available(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Process all that is there now and return the sink's rows; progress and sink lie in the shared folder."""
    import uuid

    spark, base = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/progress").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    last = f"{base}/last"

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{last}/{n % 2}")
        keep.at = n % 2

    keep.at = 0
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/progress").trigger(availableNow=True).foreachBatch(keep).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{last}/{keep.at}")


def follow_ups(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """(user_id, at, later): events of kind ``then`` within an interval after one of kind ``first``, both as streams.

    Watermarks on both sides and the interval bound the state of the join.
    """
    a = events.filter(F.col("event_type") == first).select(F.col("user_id").alias("u1"), F.col("ts").alias("at")).withWatermark("at", late)
    b = events.filter(F.col("event_type") == then).select("user_id", F.col("ts").alias("later")).withWatermark("later", late)
    return a.join(b, F.expr(f"u1 = user_id AND later >= at AND later <= at + INTERVAL {within}")).select("user_id", "at", "later")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, start, end, n): runs of a user's events with no longer pause than ``gap``."""
    s = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def key_transitions(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """(user_id, src, dst): each user's key and the one before it, over a stream, by one remembered key a user.

    Events of a batch are taken in the order of (ts, event_id); the state is one row a user and is dropped where a user
    stays away for longer than ``late``.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def follow(key, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        last, out = state.get[0] if state.exists else None, []
        for k in rows["k"]:
            if last is not None and last != k:
                out.append((key[0], last, k))
            last = k
        state.update((last,))
        state.setTimeoutTimestamp(max(int(rows["ts"].max().timestamp() * 1000), state.getCurrentWatermarkMs()) + 7_200_000)
        yield pd.DataFrame(out, columns=["user_id", "src", "dst"])

    keyed = events.select("user_id", "event_id", "ts", F.get_json_object("props", "$.k").alias("k")).filter("k is not null").withWatermark("ts", late)
    return keyed.groupBy("user_id").applyInPandasWithState(follow, "user_id long, src string, dst string", "last string", "append", GroupStateTimeout.EventTimeTimeout)


def sliding_links(links: DataFrame, window: str = "1 day", every: str = "6 hours", late: str = "40 days") -> DataFrame:
    """Link counts by overlapping windows."""
    w = links.withWatermark("ts", late).groupBy(F.window("ts", window, every).alias("w"), "src", "dst").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("start"), "src", "dst", "n")
