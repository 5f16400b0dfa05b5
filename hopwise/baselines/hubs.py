"""Hub-index search: segments between high-degree vertices are found once and chained."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.bounds import checked_queries, largest_k
from ..operators.graph import reverse_graph, top_hubs
from ..storage import stored


def default_hubs(edges: DataFrame) -> DataFrame:
    """About as many as the square root of the vertices, 1,024 at most."""
    n = edges.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.approx_count_distinct("v").alias("n")).first()["n"]
    return top_hubs(edges, min(1_024, max(1, round(n**0.5)))).select("vid")


def _segments(start: DataFrame, edges: DataFrame, hubs: DataFrame, k: int) -> DataFrame:
    """Simple paths from <key, t, path> that stop at the first hub or at t: <key, t, path, v, at_hub>."""
    h = hubs.select(F.col("vid").alias("hub"))
    partial, out = start.withColumn("v", F.element_at("path", -1)), None
    for _ in range(k):
        step = partial.join(edges, F.col("v") == F.col("src")).where(~F.array_contains("path", F.col("dst")))
        step = step.select("key", "t", F.array_append("path", F.col("dst")).alias("path"), F.col("dst").alias("v"))
        step = stored(step.join(h, F.col("v") == F.col("hub"), "left").select("key", "t", "path", "v", F.col("hub").isNotNull().alias("at_hub")), "segments")
        ended = step.where("at_hub or v <=> t")
        out = ended if out is None else out.unionByName(ended)
        partial = step.where("not at_hub and not (v <=> t)").drop("at_hub")
    return out


def hub_index(edges: DataFrame, hubs: DataFrame, k: int) -> DataFrame:
    """<h1, h2, hops, path>: simple segments between hubs without a hub inside."""
    start = hubs.select(F.col("vid").alias("key"), F.lit(None).cast("bigint").alias("t"), F.array("vid").alias("path"))
    s = _segments(start, edges, hubs, k)
    return s.select(F.col("key").alias("h1"), F.col("v").alias("h2"), (F.size("path") - 1).alias("hops"), "path")


def hub_index_paths(edges: DataFrame, queries: DataFrame, hubs: DataFrame | None = None) -> DataFrame:
    """Hub-free paths; and a segment from s to a hub, index segments, a segment from a hub to t."""
    q = checked_queries(queries).where("s <> t")
    k = largest_k(q)
    hubs = stored(default_hubs(edges) if hubs is None else hubs.select("vid"), "hubs")
    index = stored(hub_index(edges, hubs, max(1, k - 1)).select("h1", F.col("path").alias("segment")), "hub-index")
    ends = q.select("query_id", "s", "t", "k")
    head = stored(_segments(q.select(F.col("query_id").alias("key"), "t", F.array("s").alias("path")), edges, hubs, k), "hub-heads")
    head = head.select(F.col("key").alias("query_id"), "path", "v").join(ends, "query_id").where(F.size("path") - 1 <= F.col("k"))
    # Backwards from t to the first hub; t itself may be one, then heads and index segments end there.
    tail = _segments(q.select(F.col("query_id").alias("key"), F.col("s").alias("t"), F.array("t").alias("path")), reverse_graph(edges), hubs, max(1, k - 1))
    tail = stored(tail.where("at_hub and not (v <=> t)").select(F.col("key").alias("tq"), F.reverse("path").alias("tail"), F.col("v").alias("th")), "hub-tails")
    t_hubs = q.join(hubs, q["t"] == hubs["vid"], "left_semi").select(F.col("query_id").alias("hq"))

    out = head.where("v = t").select("query_id", (F.size("path") - 1).alias("hops"), "path")
    partial = head.where("v <> t").select("query_id", "t", "k", "path", "v")
    while True:
        partial = stored(partial, "hub-chains")
        if partial.isEmpty():
            return out
        # Last segment into t, where t is no hub.
        open_t = partial.join(t_hubs, F.col("query_id") == F.col("hq"), "left_anti")
        last = open_t.join(tail, (F.col("query_id") == F.col("tq")) & (F.col("v") == F.col("th"))).where((F.size("path") + F.size("tail") - 2 <= F.col("k")) & ~F.arrays_overlap(F.slice("path", F.lit(1), F.size("path") - 1), "tail"))
        out = out.unionByName(last.select("query_id", (F.size("path") + F.size("tail") - 2).alias("hops"), F.concat("path", F.slice("tail", F.lit(2), F.size("tail"))).alias("path")))
        more = partial.join(index, F.col("v") == F.col("h1"))
        more = more.where((F.size("path") + F.size("segment") - 2 <= F.col("k")) & ~F.arrays_overlap(F.slice("path", F.lit(1), F.size("path") - 1), "segment"))
        more = more.select("query_id", "t", "k", F.concat("path", F.slice("segment", F.lit(2), F.size("segment"))).alias("path"), F.element_at("segment", -1).alias("v"), F.array_position("segment", F.col("t")).alias("t_at"), F.size("segment").alias("n"))
        # A segment may end in t but not pass it.
        more = stored(more.where("t_at = 0 or t_at = n"), "hub-chains")
        out = out.unionByName(more.where("v = t").select("query_id", (F.size("path") - 1).alias("hops"), "path"))
        partial = more.where("v <> t").select("query_id", "t", "k", "path", "v")
