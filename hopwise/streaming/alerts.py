"""Streams of edges: cycle alerts, rates, sessions, expiry, two-edge cycles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import clean_edges
from ..plans.guided import cycles_closed_by


def edge_stream(spark: SparkSession, folder: str, schema: str = "event_id bigint, src bigint, dst bigint, ts timestamp", files: int = 1) -> DataFrame:
    """Edges that arrive as Parquet files, some files a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def stream_cycle_alerts(stream: DataFrame, base: DataFrame, cycle_hops: int, sink: str, checkpoint: str):
    """For each arriving edge the cycles that it closes with the base and with edges up to its batch.

    A batch writes its edges and its alerts under its number and overwrites them if it is run
    again, so results are exact after a failure.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        arrived = batch.select(F.col("event_id").alias("edge_id"), "src", "dst").where("src <> dst")
        arrived.write.mode("overwrite").parquet(f"{sink}/edges/batch={number}")
        # Folders of later batches may be left from a run before a failure.
        seen = spark.read.schema("edge_id bigint, src bigint, dst bigint, batch int").parquet(f"{sink}/edges").where(F.col("batch") <= number)
        graph = clean_edges(base.unionByName(seen.select("src", "dst")))
        new = spark.read.parquet(f"{sink}/edges/batch={number}")
        if not new.isEmpty():
            cycles_closed_by(graph, new, cycle_hops).write.mode("overwrite").parquet(f"{sink}/alerts/batch={number}")

    return stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def edge_rate(edges: DataFrame, size: str, slide: str | None = None, late: str = "1 hour", key: str = "user_id") -> DataFrame:
    """Events per user and window; a stream or a table."""
    e = edges.withWatermark("ts", late) if edges.isStreaming else edges
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return e.groupBy(w.alias("w"), key).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), key, "n")


def sessions(edges: DataFrame, gap: str, late: str = "1 hour", key: str = "user_id") -> DataFrame:
    e = edges.withWatermark("ts", late) if edges.isStreaming else edges
    return e.groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), key, "n")


def dedup_edges(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """The first edge of each pair of ends within the watermark."""
    if not stream.isStreaming:
        return stream.dropDuplicates(["src", "dst"])
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def two_edge_cycles(stream: DataFrame, seconds: int, late: str = "1 hour") -> DataFrame:
    """Edges that come back within some seconds: an interval join of the stream with itself."""
    a, b = stream, stream
    if stream.isStreaming:
        a, b = a.withWatermark("ts", late), b.withWatermark("ts", late)
    a, b = a.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("ts").alias("out_ts")), b.select(F.col("src").alias("b2"), F.col("dst").alias("a2"), F.col("ts").alias("back_ts"))
    near = F.expr(f"b = b2 and a = a2 and back_ts > out_ts and back_ts <= out_ts + interval {seconds} seconds")
    return a.join(b, near).select("a", "b", "out_ts", "back_ts")


def expire_edges(stream: DataFrame, ttl_seconds: int):
    """The last time of each edge pair, forgotten after ttl_seconds without news: state with timeouts."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key, frames, state: GroupState):
        if state.hasTimedOut:
            last = state.get[0]
            state.remove()
            yield pd.DataFrame({"src": [key[0]], "dst": [key[1]], "last_ts": [last], "live": [False]})
            return
        last = state.get[0] if state.exists else None
        for f in frames:
            newest = int(f["ts"].max().timestamp())
            last = newest if last is None else max(last, newest)
        state.update((last,))
        state.setTimeoutTimestamp(max((last + ttl_seconds) * 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"src": [key[0]], "dst": [key[1]], "last_ts": [last], "live": [True]})

    return stream.withWatermark("ts", "1 hour").groupBy("src", "dst").applyInPandasWithState(update, "src bigint, dst bigint, last_ts bigint, live boolean", "last bigint", "append", GroupStateTimeout.EventTimeTimeout)


def drain(stream: DataFrame, sink: str, checkpoint: str) -> DataFrame:
    """Run an append stream over all that is there, into Parquet, and read it back."""
    q = stream.writeStream.format("parquet").option("path", sink).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(sink)
