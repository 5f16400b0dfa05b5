"""The experiment workloads: each returns rows of figures that can be compared across methods.

Times depend on the machine; probes, partial paths, peaks and result counts do not.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import frontier, methods
from .measures import balance_gap, bound_check, comm_report, half_bound_check, overhead_share, speedup, timed
from .operators.bounds import checked_queries, distances
from .operators.graph import graph_stats
from .plans.guided import first_paths, guided_paths, half_counts, prepared, search_stats, two_sided_paths
from .plans.paged import paged_rows
from .plans.rebalance import rebalanced_rows
from .plans.resident import run_engine
from .sources.builders import GRAPHS
from .sources.generators import community_graph, skewed_graph, uniform_graph
from .storage import stored
from .workloads import walked_queries

Method = Callable[[DataFrame, DataFrame], DataFrame]


def all_methods() -> dict[str, Method]:
    return {"guided": guided_paths, "two_sided": two_sided_paths} | methods()


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def compared(spark: SparkSession, edges: DataFrame, q: DataFrame, chosen: tuple[str, ...], limit: float) -> list[tuple]:
    """(method, status, seconds, rows) of each chosen method on one batch."""
    runs = all_methods()
    return [(m, o.status, o.seconds, o.rows) for m in chosen for o in [timed(spark, m, lambda m=m: runs[m](edges, q), limit)]]


OUTCOME = "method string, status string, seconds double, paths bigint"
#: The methods that the survey's figures compare, without variants.
CHOSEN = ("guided", "two_sided", "level_sync", "direction_switch", "queue_tuned", "shared_frontier", "hub_index", "join_growth", "replay_dfs")


def bench_datasets(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = tuple(GRAPHS), n: int = 100, k: int = 4, limit: float = 600.0, chosen: tuple[str, ...] = CHOSEN) -> DataFrame:
    """<graph, OUTCOME>: every method on every graph, a batch of n queries each."""
    rows = []
    for name in graphs:
        edges = stored(GRAPHS[name][0](spark, sf_dir), "edges")
        rows += [(name, *r) for r in compared(spark, edges, stored(walked_queries(edges, n, k), "queries"), chosen, limit)]
    return _frame(spark, rows, f"graph string, {OUTCOME}")


def bench_hops(spark: SparkSession, sf_dir: str, graph: str = "trade_urgent", ks: tuple[int, ...] = (3, 4, 5, 6, 7), n: int = 20, chosen: tuple[str, ...] = ("guided", "two_sided", "level_sync", "join_growth"), limit: float = 600.0) -> DataFrame:
    """<k, OUTCOME>"""
    edges, rows = stored(GRAPHS[graph][0](spark, sf_dir), "edges"), []
    for k in ks:
        rows += [(k, *r) for r in compared(spark, edges, stored(walked_queries(edges, n, k), "queries"), chosen, limit)]
    return _frame(spark, rows, f"k int, {OUTCOME}")


def measured_speedups(spark: SparkSession, sf_dir: str, graph: str = "part_flow_bulk", n: int = 20, k: int = 5, chosen: tuple[str, ...] = CHOSEN, limit: float = 120.0) -> DataFrame:
    """<graph, method, seconds, factor>: how many times guided search's seconds each method takes."""
    edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
    rows = [(graph, m, s) for m, _, s, _ in compared(spark, edges, stored(walked_queries(edges, n, k), "queries"), chosen, limit)]
    return speedup(_frame(spark, rows, "graph string, method string, seconds double"), "guided")


def hop_work(spark: SparkSession, sf_dir: str, graph: str = "part_flow_bulk", ks: tuple[int, ...] = (3, 4, 5), n: int = 4) -> DataFrame:
    """<k, method, probes>: edges that level-sync, plain and guided search look at, as k grows."""
    edges, rows = stored(GRAPHS[graph][0](spark, sf_dir), "edges"), []
    for k in ks:
        q = stored(walked_queries(edges, n, k), "queries")
        rows.append((k, "level_sync", frontier.fruitless_share(edges, q).agg(F.sum("made")).first()[0]))
        rows.append((k, "bounded_level_sync", frontier.fruitless_share(edges, q, True).agg(F.sum("made")).first()[0]))
        for engine in ("plain_dfs", "guided"):
            rows.append((k, engine, search_stats(edges, q, engine, shards=1).where("counter = 'probes'").agg(F.sum("value")).first()[0]))
    return _frame(spark, rows, "k int, method string, probes bigint")


def bench_width(spark: SparkSession, sf_dir: str, graph: str = "part_flow", widths: tuple[int, ...] = (1, 10, 100, 1_000, 10_000, 31_623), n: int = 4, k: int = 4) -> DataFrame:
    """<width, seconds, paths, peak_nodes, probes>: the peak rises with the width, the paths do not change."""
    edges, rows = stored(GRAPHS[graph][0](spark, sf_dir), "edges"), []
    q = stored(walked_queries(edges, n, k), "queries")
    reduced = prepared(edges, checked_queries(q), True)
    for w in widths:
        o = timed(spark, f"width-{w}", lambda w=w: run_engine(reduced, q, "guided", 1, width=w))
        c = {r["counter"]: r["v"] for r in run_engine(reduced, q, "guided", 1, width=w).where("kind = 'count'").groupBy("counter").agg(F.sum("value").alias("v")).collect()}
        rows.append((w, o.seconds, c.get("paths", 0), c.get("peak_nodes", 0), c.get("probes", 0)))
    return _frame(spark, rows, "width int, seconds double, paths bigint, peak_nodes bigint, probes bigint")


def bench_balance(spark: SparkSession, sf_dir: str, graph: str = "trade", k: int = 4, shards: int = 4, slice_probes: int = 2_000, victims: tuple[str, ...] = ("all", "largest", "random")) -> DataFrame:
    """<victim, shards, most, mean, ratio, busy_s, share>: how unequal the shards' probes are without
    (victim "none") and with hand-over, how long they were busy, and the share of that which went
    into moving trees."""
    edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
    q = stored(walked_queries(edges, 1, k), "queries")
    still = search_stats(edges, q, "guided", shards=shards, width=100)
    runs = [("none", still)] + [(v, rebalanced_rows(edges, q, width=100, shards=shards, slice_probes=slice_probes, victim=v)[0]) for v in victims]
    rows = []
    for victim, counts in runs:
        probes = counts.where("counter = 'probes'").select("query_id", "shard", F.col("value").alias("probes"))
        spent = overhead_share(counts).first()
        for r in balance_gap(probes).join(probes.groupBy("query_id").agg(F.count("*").alias("shards")), "query_id").collect():
            rows.append((victim, r["shards"], r["most"], float(r["mean"]), float(r["ratio"]), float(spent["busy_s"]), float(spent["share"])))
    return _frame(spark, rows, "victim string, shards bigint, most bigint, mean double, ratio double, busy_s double, share double")


FAMILIES = {"uniform": uniform_graph, "skewed": skewed_graph, "community": community_graph}


def bench_growth(spark: SparkSession, sizes: tuple[int, ...] = (1_000, 2_000, 4_000, 8_000, 16_000), n: int = 20, k: int = 5, chosen: tuple[str, ...] = ("guided", "two_sided", "level_sync"), limit: float = 600.0) -> DataFrame:
    """<family, edges, OUTCOME>: three synthetic families, each size twice the one before."""
    rows = []
    for family, make in FAMILIES.items():
        for size in sizes:
            edges = stored(make(spark, size // 8, size), "edges")
            rows += [(family, size, *r) for r in compared(spark, edges, stored(walked_queries(edges, n, k), "queries"), chosen, limit)]
    return _frame(spark, rows, f"family string, edges int, {OUTCOME}")


def cache_ablation(spark: SparkSession, sf_dir: str, graph: str = "part_flow_bulk", n: int = 6, k: int = 4, fractions: tuple[float, ...] = (0.0, 0.3, 1.0)) -> DataFrame:
    """<cache_fraction, query_id, paths, lists_fetched, lists_cached, hit_rate> of paged runs."""
    edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
    q = stored(walked_queries(edges, n, k), "queries")
    reduced, out = prepared(edges, checked_queries(q), True), []
    for f in fractions:
        rows = paged_rows(edges, q, width=50, fetch_block=8, cache_fraction=f, reduced=reduced)
        paths = rows.where("kind = 'path'").groupBy("query_id").agg(F.count("*").alias("paths"))
        out.append(comm_report(rows.where("kind = 'count'")).join(paths, "query_id", "left").na.fill(0, ["paths"]).withColumn("cache_fraction", F.lit(f)))
    return reduce(DataFrame.unionByName, out).select("cache_fraction", "query_id", "paths", "lists_fetched", "lists_cached", "hit_rate")


def bounds_measured(edges: DataFrame, q: DataFrame, k: int, width: int = 100) -> DataFrame:
    """<query_id, vertices, edges, d_max, paths, memory_ok, steps_ok, lefts, rights, halves_ok>: what the
    graph and the runs measure, and whether the runs of guided search and of two-sided search's
    halves stay within the bounds that follow."""
    size = graph_stats(edges).first()
    v, d = size["vertices"], size["d_max"]
    guided = bound_check(search_stats(edges, q, shards=1, width=width), k, width, v, d)
    known = stored(distances(edges, checked_queries(q)), "distances")
    halves = [half_counts(edges, q, side, known, width) for side in ("left", "right")]
    results = two_sided_paths(edges, q, known=known).groupBy("query_id").agg(F.count("*").alias("n"))
    h = half_bound_check(*halves, results, k, v, d).select("query_id", "lefts", "rights", F.col("within_steps").alias("halves_ok"))
    at = guided.join(h, "query_id")
    return at.select("query_id", F.lit(v).alias("vertices"), F.lit(size["edges"]).alias("edges"), F.lit(d).alias("d_max"), "paths", F.col("within_memory").alias("memory_ok"), F.col("within_steps").alias("steps_ok"), "lefts", "rights", "halves_ok")


def bench_result_counts(spark: SparkSession, sf_dir: str, graph: str = "user_handoff_error", n: int = 30, k: int = 4) -> DataFrame:
    """<decade, queries, probes, paths>: guided search's work by the size of the result."""
    edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
    q = stored(walked_queries(edges, n, k), "queries")
    c = search_stats(edges, q, "guided", shards=1).groupBy("query_id").pivot("counter", ["paths", "probes"]).agg(F.sum("value"))
    decade = F.when(F.col("paths") == 0, 0).otherwise(F.length(F.col("paths").cast("string")))
    return c.groupBy(decade.alias("decade")).agg(F.count("*").alias("queries"), F.sum("probes").alias("probes"), F.sum("paths").alias("paths"))


def bench_first(spark: SparkSession, sf_dir: str, graph: str = "part_flow_bulk", n: int = 20, k: int = 5, limit: float = 600.0) -> DataFrame:
    """<OUTCOME>: time until each query has its first path, beside whole enumerations."""
    edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
    q = stored(walked_queries(edges, n, k), "queries")
    runs: dict[str, Method] = {"guided_first": first_paths, "two_sided": two_sided_paths, "level_sync": methods()["level_sync"]}
    rows = [(m, o.status, o.seconds, o.rows) for m, run in runs.items() for o in [timed(spark, m, lambda run=run: run(edges, q), limit)]]
    return _frame(spark, rows, OUTCOME)


def bench_cores(make_session: Callable[[int], SparkSession], sf_dir: str, cores: tuple[int, ...] = (1, 2, 4), graph: str = "part_flow_bulk", n: int = 10, k: int = 5) -> list[tuple[str, int, float]]:
    """(method, cores, seconds); every core count is a session of its own, so run each in a fresh process."""
    out = []
    for c in cores:
        spark = make_session(c)
        edges = stored(GRAPHS[graph][0](spark, sf_dir), "edges")
        q = stored(walked_queries(edges, n, k), "queries")
        for m in ("guided", "two_sided", "barrier_join", "direction_switch", "queue_tuned", "shared_frontier", "verified_dfs"):
            out.append((m, c, timed(spark, m, lambda m=m: all_methods()[m](edges, q), 600.0).seconds))
        spark.stop()
    return out
