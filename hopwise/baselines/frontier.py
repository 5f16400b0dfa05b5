"""Breadth-first path search in four styles, and with static floors.

All hold every partial path of a round. A round is one plan; its partial paths go to
the shared folder, which is what such methods exchange between machines.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.bounds import checked_queries, largest_k, reduce_graph
from ..operators.graph import adjacency, reverse_graph
from ..storage import stored

#: Partial paths that one grouped row holds at most.
GROUP = 1_000


def start(queries: DataFrame) -> DataFrame:
    return queries.where("s <> t").select("query_id", "t", "k", F.col("s").alias("v"), F.array("s").alias("path"))


def grown(partial: DataFrame, edges: DataFrame) -> DataFrame:
    """Every partial path by each out-neighbour that it does not hold."""
    step = partial.join(edges, F.col("v") == F.col("src")).where(~F.array_contains("path", F.col("dst")))
    return step.select("query_id", "t", "k", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"))


def _rounds(queries: DataFrame, k: int, step: Callable[[DataFrame, int], DataFrame], local: bool = False) -> DataFrame:
    partial, out = start(queries), None
    for j in range(1, k + 1):
        reached = step(partial.where(F.col("k") >= j), j)
        # local: all of a round on one machine's threads.
        reached = stored(reached.coalesce(reached.sparkSession.sparkContext.defaultParallelism) if local else reached, "frontier")
        found = reached.where("v = t").select("query_id", F.lit(j).alias("hops"), "path")
        out = found if out is None else out.unionByName(found)
        partial = reached.where("v <> t")
        if j < k and partial.isEmpty():
            break
    return out if out is not None else queries.sparkSession.createDataFrame([], "query_id bigint, hops int, path array<bigint>")


def level_sync_paths(edges: DataFrame, queries: DataFrame) -> DataFrame:
    q = checked_queries(queries)
    return _rounds(q, largest_k(q), lambda p, j: grown(p, edges))


def bounded_level_sync_paths(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """Level by level on the reduced graph, admitting only what the hops to t allow."""
    q = checked_queries(queries)
    reduced = stored(reduce_graph(edges, q), "reduced").withColumnRenamed("query_id", "edge_query")

    def step(p: DataFrame, j: int) -> DataFrame:
        near = p.join(reduced, (F.col("query_id") == F.col("edge_query")) & (F.col("v") == F.col("src"))).where(F.col("dt") + j <= F.col("k"))
        return near.where(~F.array_contains("path", F.col("dst"))).select("query_id", "t", "k", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"))

    return _rounds(q, largest_k(q), step)


def direction_switch_paths(edges: DataFrame, queries: DataFrame, alpha: float = 14.0, beta: float = 24.0, local: bool = False) -> DataFrame:
    """Push: the frontier looks up its out-edges. Pull: in-edges of all vertices look up the frontier,
    once the frontier's out-edges outnumber 1/alpha of the edges, until it is below 1/beta of the
    vertices. For paths a pull cannot skip edges, as it can where one visit of a vertex is enough."""
    q = checked_queries(queries)
    out_degree = stored(edges.groupBy("src").agg(F.count("*").alias("deg")), "degrees")
    totals = out_degree.agg(F.sum("deg").alias("e"), F.count("*").alias("v")).first()
    pulls = {"now": False}

    def step(p: DataFrame, j: int) -> DataFrame:
        front = p.groupBy("v").agg(F.count("*").alias("n")).join(out_degree, F.col("v") == F.col("src"))
        size = front.agg(F.coalesce(F.sum(F.col("n") * F.col("deg")), F.lit(0)).alias("work"), F.count("*").alias("v")).first()
        if pulls["now"]:
            pulls["now"] = size["v"] >= (totals["v"] or 0) / beta
        else:
            pulls["now"] = size["work"] > (totals["e"] or 0) / alpha
        if not pulls["now"]:
            return grown(p, edges)
        into = reverse_graph(edges).toDF("head", "tail")
        near = into.join(p, F.col("tail") == F.col("v")).where(~F.array_contains("path", F.col("head")))
        return near.select("query_id", "t", "k", F.col("head").alias("v"), F.array_append("path", F.col("head")).alias("path"))

    return _rounds(q, largest_k(q), step, local)


def _grouped(p: DataFrame, keys: list[str], held: list[str]) -> DataFrame:
    """Partial paths collected by key, at most GROUP in a row."""
    place = F.floor((F.row_number().over(W.partitionBy(*keys).orderBy("path")) - 1) / GROUP)
    return p.withColumn("part", place).groupBy(*keys, "part").agg(F.collect_list(F.struct(*held)).alias("held"))


def queue_tuned_paths(edges: DataFrame, queries: DataFrame, local: bool = False) -> DataFrame:
    """A query's partial paths are queued by their end, so that each neighbour list is read once a round."""
    q, adj = checked_queries(queries), stored(adjacency(edges), "adjacency")

    def step(p: DataFrame, j: int) -> DataFrame:
        near = _grouped(p, ["query_id", "t", "k", "v"], ["path"]).join(adj, F.col("v") == F.col("vid"))
        each = near.select("query_id", "t", "k", F.explode("held").alias("h"), "nbrs").select("query_id", "t", "k", F.col("h.path").alias("path"), F.explode("nbrs").alias("dst"))
        return each.where(~F.array_contains("path", F.col("dst"))).select("query_id", "t", "k", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"))

    return _rounds(q, largest_k(q), step, local)


def shared_frontier_paths(edges: DataFrame, queries: DataFrame, local: bool = False) -> DataFrame:
    """All queries share one frontier: a neighbour list is read once a round for all of them."""
    q, adj = checked_queries(queries), stored(adjacency(edges), "adjacency")

    def step(p: DataFrame, j: int) -> DataFrame:
        near = _grouped(p, ["v"], ["query_id", "t", "k", "path"]).join(adj, F.col("v") == F.col("vid"))
        each = near.select(F.explode("held").alias("h"), "nbrs").select("h.*", F.explode("nbrs").alias("dst"))
        return each.where(~F.array_contains("path", F.col("dst"))).select("query_id", "t", "k", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"))

    return _rounds(q, largest_k(q), step, local)


def level_sync_recursive_sql(edges: DataFrame, queries: DataFrame, row_limit: int = 100_000_000) -> DataFrame:
    """The same as one recursive SQL statement; its row limit is where a frontier counts as too large."""
    spark = edges.sparkSession
    checked_queries(queries).createOrReplaceTempView("hopwise_rq")
    edges.createOrReplaceTempView("hopwise_re")
    before = spark.conf.get("spark.sql.cteRecursionRowLimit")
    spark.conf.set("spark.sql.cteRecursionRowLimit", str(row_limit))
    try:
        out = spark.sql(
            """with recursive walk(query_id, t, k, v, path, hops) as (
                 select query_id, t, k, s, array(s), 0 from hopwise_rq where s <> t
                 union all
                 select w.query_id, w.t, w.k, e.dst, array_append(w.path, e.dst), w.hops + 1
                 from walk w join hopwise_re e on e.src = w.v
                 where w.hops < w.k and w.v <> w.t and not array_contains(w.path, e.dst))
               select query_id, hops, path from walk where v = t"""
        )
        return stored(out, "recursive")
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", before)


def frontier_profile(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """<query_id, hops, partial>: the partial paths, results included, that each round holds."""
    q = checked_queries(queries)
    partial, out = start(q), None
    for j in range(1, largest_k(q) + 1):
        reached = stored(grown(partial.where(F.col("k") >= j), edges), "profile")
        now = reached.groupBy("query_id").agg(F.count("*").alias("partial")).select("query_id", F.lit(j).alias("hops"), "partial")
        out = now if out is None else out.unionByName(now)
        partial = reached.where("v <> t")
    return out


def fruitless_share(edges: DataFrame, queries: DataFrame, bounded: bool = False) -> DataFrame:
    """<query_id, made, results>: partial paths made by level-sync (or its bounded form), and results."""
    q = checked_queries(queries)
    k = largest_k(q)
    if bounded:
        e = stored(reduce_graph(edges, q), "reduced").withColumnRenamed("query_id", "edge_query")
    partial, rows = start(q), None
    for j in range(1, k + 1):
        p = partial.where(F.col("k") >= j)
        if bounded:
            near = p.join(e, (F.col("query_id") == F.col("edge_query")) & (F.col("v") == F.col("src"))).where((F.col("dt") + j <= F.col("k")) & ~F.array_contains("path", F.col("dst")))
            reached = near.select("query_id", "t", "k", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"))
        else:
            reached = grown(p, edges)
        reached = stored(reached, "fruitless")
        now = reached.groupBy("query_id").agg(F.count("*").alias("made"), F.count_if(F.col("v") == F.col("t")).alias("results"))
        rows = now if rows is None else rows.unionByName(now)
        partial = reached.where("v <> t")
    return rows.groupBy("query_id").agg(F.sum("made").alias("made"), F.sum("results").alias("results"))
