"""Costs and reports: times, outcomes, memory and communication bounds, speed-ups."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


@dataclass
class Outcome:
    """A run's seconds, rows and status: ok, timeout or oom."""

    method: str
    status: str
    seconds: float
    rows: int | None


def timed(spark: SparkSession, method: str, make: Callable[[], DataFrame], limit: float = 10_000.0) -> Outcome:
    """Run to a sink that keeps nothing; cancel the job group after `limit` seconds, again and again,
    since a method of several jobs may be between two of them."""
    group = f"timed-{method}-{time.time_ns()}"
    spark.sparkContext.setJobGroup(group, method, interruptOnCancel=True)
    late, done = threading.Event(), threading.Event()

    def stop() -> None:
        done.wait(limit)
        while not done.is_set():
            late.set()
            spark.sparkContext.cancelJobGroup(group)
            done.wait(1)

    threading.Thread(target=stop, daemon=True).start()
    began, seen = time.perf_counter(), Observation()
    try:
        make().observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
        return Outcome(method, "ok", time.perf_counter() - began, seen.get["rows"])
    except Exception as e:
        if late.is_set():
            return Outcome(method, "timeout", limit, None)
        if "OutOfMemory" in str(e) or "RECURSION_ROW_LIMIT" in str(e):
            return Outcome(method, "oom", time.perf_counter() - began, None)
        raise
    finally:
        done.set()
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def mean_seconds(outcome: Outcome, queries: int) -> float:
    return outcome.seconds / max(1, queries)


def speedup(times: DataFrame, base: str) -> DataFrame:
    """times <graph, method, seconds> with `factor`: how many times the base method's time a method takes."""
    b = times.where(F.col("method") == base).select("graph", F.col("seconds").alias("base_seconds"))
    return times.join(b, "graph").select("graph", "method", "seconds", F.round(F.col("seconds") / F.col("base_seconds"), 4).alias("factor"))


def break_even_cores(times: DataFrame, reference: str) -> DataFrame:
    """times <method, cores, seconds>: per method the least cores that beat the reference's one-core time."""
    ref = times.where((F.col("method") == reference) & (F.col("cores") == 1)).select(F.col("seconds").alias("ref"))
    return times.where(F.col("method") != reference).groupBy("method").agg(F.min(F.when(F.col("seconds") < ref.scalar(), F.col("cores"))).alias("cores"))


def peak_state(counts: DataFrame) -> DataFrame:
    """Largest number of tree nodes that any shard of a query held at once."""
    return counts.where("counter = 'peak_nodes'").groupBy("query_id").agg(F.max("value").alias("peak_nodes"))


def balance_gap(probes: DataFrame) -> DataFrame:
    """<query_id, most, mean, ratio> of the shards' work; shards that made no probe are equal, ratio 1."""
    w = probes.groupBy("query_id").agg(F.max("probes").alias("most"), F.avg("probes").alias("mean"))
    return w.withColumn("ratio", F.when(F.col("most") > 0, F.round(F.col("most") / F.col("mean"), 4)).otherwise(1.0))


def comm_report(counts: DataFrame) -> DataFrame:
    """<query_id, lists_fetched, lists_cached, hit_rate> of paged runs: neighbour lists that were sent
    to a tree, and reads that its cache served."""
    c = counts.groupBy("query_id").agg(*(F.sum(F.when(F.col("counter") == n, F.col("value"))).alias(n) for n in ("lists_fetched", "lists_cached")))
    return c.withColumn("hit_rate", F.round(F.col("lists_cached") / (F.col("lists_cached") + F.col("lists_fetched")), 4))


def overhead_share(counts: DataFrame) -> DataFrame:
    """<busy_s, moving_s, share>: of the time in which shards search, unpack and hand over, the share
    that is not search."""
    t = counts.agg(*(F.coalesce(F.sum(F.when(F.col("counter") == n, F.col("value"))), F.lit(0)).alias(n) for n in ("busy_us", "moving_us")))
    return t.select((F.col("busy_us") / 1e6).alias("busy_s"), (F.col("moving_us") / 1e6).alias("moving_s"), F.round(F.col("moving_us") / F.greatest(F.col("busy_us"), F.lit(1)), 4).alias("share"))


def bound_check(counts: DataFrame, k: int, width: int, vertices: int, d_max: int) -> DataFrame:
    """Per query the observed peak and probes beside their bounds: k V + k^2 width + k width nodes of
    memory, k V d_max steps for each result (one at least)."""
    c = counts.groupBy("query_id").pivot("counter", ["peak_nodes", "probes", "paths"]).agg(F.sum("value"))
    memory, steps = k * vertices + k * k * width + k * width, F.lit(k * vertices * d_max) * F.greatest(F.col("paths"), F.lit(1))
    return c.select("query_id", "paths", "peak_nodes", F.lit(memory).cast("bigint").alias("memory_bound"), (F.col("peak_nodes") <= memory).alias("within_memory"), "probes", (F.col("probes") <= steps).alias("within_steps"))


def half_bound_check(left: DataFrame, right: DataFrame, results: DataFrame, k: int, vertices: int, d_max: int) -> DataFrame:
    """<query_id, lefts, rights, paths, within_steps> of two-sided search: halves' counters and results
    <query_id, n> against k V d_max steps for each half path, and one for each result."""
    pick = lambda c, n, name: c.where(F.col("counter") == n).groupBy("query_id").agg(F.sum("value").alias(name))
    t = results.select("query_id", F.col("n").alias("paths"))
    for c, side in ((left, "left"), (right, "right")):
        t = t.join(pick(c, "paths", f"{side}s"), "query_id", "left").join(pick(c, "probes", f"{side}_probes"), "query_id", "left")
    t = t.na.fill(0)
    return t.select("query_id", "lefts", "rights", "paths", (F.col("left_probes") + F.col("right_probes") <= F.lit(k * vertices * d_max) * (F.col("lefts") + F.col("rights")) + F.col("paths")).alias("within_steps"))


def suggest_width(memory_bytes: float, graph_bytes: float, k: int, alpha: float, beta: float = 1.0, gamma: float = 0.0) -> int:
    """The largest width whose k levels of new nodes fit what the graph leaves of the memory."""
    return max(1, int((memory_bytes - beta * graph_bytes - gamma) // (alpha * k)))


def calibrate_alpha(nodes: int = 20_000) -> float:
    """Bytes that one tree node takes, measured."""
    import tracemalloc

    from .plans.tree import Node

    tracemalloc.start()
    before = tracemalloc.get_traced_memory()[0]
    kept = [Node(i, 3, None, (0, 1, 2, i)) for i in range(nodes)]
    used = tracemalloc.get_traced_memory()[0] - before
    tracemalloc.stop()
    return used / len(kept)


# -- reports over <graph, method, k, hops, n> or <graph, method, seconds> ---------


def report_rollup(results: DataFrame) -> DataFrame:
    return results.rollup("graph", "k").agg(F.sum("n").alias("n"))


def report_cube(results: DataFrame) -> DataFrame:
    return results.cube("graph", "k").agg(F.sum("n").alias("n"))


def report_grouping(results: DataFrame) -> DataFrame:
    results.createOrReplaceTempView("hopwise_results")
    return results.sparkSession.sql("select graph, k, hops, sum(n) as n, cast(grouping_id(graph, k, hops) as int) as level from hopwise_results group by grouping sets ((graph, k), (graph, hops), ())")


def method_matrix(times: DataFrame, methods: list[str]) -> DataFrame:
    return times.groupBy("graph").pivot("method", methods).agg(F.avg("seconds"))


def latency_summary(times: DataFrame) -> DataFrame:
    return times.groupBy("method").agg(F.avg("seconds").alias("mean"), F.percentile_approx("seconds", 0.5).alias("p50"), F.percentile_approx("seconds", 0.95).alias("p95"), F.max("seconds").alias("most"))
