"""Distances from both ends of each query, and what of the graph they leave.

Every round is one join of a frontier with the edges, written to the shared folder; all
queries and both their ends advance together. Both ends grow freely for half the hop
bound only; later rounds stay inside the other end's ball, where every vertex that can
matter lies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import stored
from .graph import reverse_graph


def checked_queries(queries: DataFrame) -> DataFrame:
    """<query_id, s, t, k> with the right types; k below 1 or null and repeated ids are errors."""
    q = queries.select(F.col("query_id").cast("bigint").alias("query_id"), F.col("s").cast("bigint").alias("s"), F.col("t").cast("bigint").alias("t"), F.col("k").cast("int").alias("k"))
    bad = q.agg(F.count(F.when(F.col("k").isNull() | (F.col("k") < 1), 1)).alias("k"), (F.count("*") - F.count_distinct("query_id")).alias("ids")).first()
    if bad["k"] or bad["ids"]:
        raise ValueError("every query needs k >= 1 and a query_id of its own")
    return q


def largest_k(queries: DataFrame) -> int:
    return queries.agg(F.max("k").alias("k")).first()["k"] or 0


#: Rounds between two looks whether anything is left to grow.
LOOK_EVERY = 3


def balls(edges: DataFrame, queries: DataFrame, whole: bool = True) -> DataFrame:
    """<query_id, side, vid, d, k>: hops from s (side 0) forwards and to t (side 1) backwards, each
    known within half of k and, with `whole`, beyond where the other end allows it."""
    ks = queries.agg(F.min("k").alias("least"), F.max("k").alias("most")).first()
    least, most = ks["least"] or 0, ks["most"] or 0
    both = edges.select(F.lit(0).alias("at"), "src", "dst").unionByName(reverse_graph(edges).select(F.lit(1).alias("at"), "src", "dst"))
    ends = queries.where("s <> t").select("query_id", "k", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("s").alias("vid")), F.struct(F.lit(1).alias("side"), F.col("t").alias("vid")))).alias("end"))
    known = front = ends.select("query_id", "end.side", "end.vid", F.lit(0).alias("d"), "k")
    free = F.floor((F.col("k") + 1 - F.col("side")) / 2)
    for j in range(1, (most if whole else -(-most // 2)) + 1):
        going = front.where((F.col("k") if whole else free) >= j)
        reached = going.join(both, (F.col("side") == F.col("at")) & (F.col("vid") == F.col("src"))).select("query_id", "side", "k", F.col("dst").alias("vid")).distinct()
        if j > least // 2 and whole:
            other = known.select(F.col("query_id").alias("oq"), (1 - F.col("side")).alias("os"), F.col("vid").alias("ov"), F.col("d").alias("od"))
            reached = reached.join(other, (F.col("oq") == F.col("query_id")) & (F.col("os") == F.col("side")) & (F.col("ov") == F.col("vid")), "left")
            reached = reached.where((free >= j) | (F.col("od") <= F.col("k") - j))
        new = reached.select("query_id", "side", "vid", "k").join(known.select("query_id", "side", "vid"), ["query_id", "side", "vid"], "left_anti")
        front = stored(new.select("query_id", "side", "vid", F.lit(j).alias("d"), "k"), "balls")
        known = known.unionByName(front)
        if j % LOOK_EVERY == 0 and front.isEmpty():
            break
    return known


def two_balls(edges: DataFrame, queries: DataFrame, whole: bool = True) -> tuple[DataFrame, DataFrame]:
    """<query_id, vid, d, k> from s forwards and to t backwards; whole=False: free halves only."""
    known = balls(edges, queries, whole)
    ds, dt = (known.where(F.col("side") == i).drop("side") for i in (0, 1))
    return ds, dt


def distances(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """<query_id, vid, ds, dt> of the vertices on walks of at most k hops from s to t."""
    d = lambda side: F.min(F.when(F.col("side") == side, F.col("d")))
    both = balls(edges, queries).groupBy("query_id", "vid", "k").agg(d(0).alias("ds"), d(1).alias("dt"))
    return both.where(F.col("ds") + F.col("dt") <= F.col("k")).select("query_id", "vid", "ds", "dt")


def static_floors(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """<query_id, vid, floor>: hops to t, a floor for every stack."""
    return distances(edges, queries).select("query_id", "vid", F.col("dt").alias("floor"))


def reduce_graph(edges: DataFrame, queries: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """<query_id, src, dst, dt>: the edges that a walk of at most k hops can use, without those into
    s and out of t, and the head's hops to t. `known`: the queries' distances(), if made already."""
    return useful_edges(edges, queries, stored(distances(edges, queries), "distances") if known is None else known).select("query_id", "src", "dst", "dt")


def useful_edges(edges: DataFrame, queries: DataFrame, d: DataFrame) -> DataFrame:
    """<query_id, src, dst, src_ds, src_dt, ds, dt>: the edges of reduce_graph(), both ends' distances."""
    q = queries.select("query_id", "s", "t", "k")
    u = d.join(q, "query_id").where("vid <> t").select("query_id", "s", "k", F.col("vid").alias("src"), F.col("ds").alias("src_ds"), F.col("dt").alias("src_dt"))
    v = d.select("query_id", F.col("vid").alias("dst"), "ds", "dt")
    near = u.join(edges, "src").where("dst <> s").join(v, ["query_id", "dst"])
    return near.where("src_ds + 1 + dt <= k").select("query_id", "src", "dst", "src_ds", "src_dt", "ds", "dt")


def reached_graph(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """As reduce_graph(), but nothing is pruned and no distance to t is known: every edge that a search
    of at most k hops from s can read, which are those whose tail lies within k - 1 hops of s."""
    known = front = queries.where("s <> t").select("query_id", F.col("s").alias("vid"), "k")
    for j in range(1, largest_k(queries)):
        reached = front.where(F.col("k") > j).join(edges, F.col("vid") == F.col("src")).select("query_id", F.col("dst").alias("vid"), "k").distinct()
        front = stored(reached.join(known.select("query_id", "vid"), ["query_id", "vid"], "left_anti").select("query_id", "vid", "k"), "reached")
        known = known.unionByName(front)
        if j % LOOK_EVERY == 0 and front.isEmpty():
            break
    return known.join(edges, F.col("vid") == F.col("src")).select("query_id", "src", "dst", F.lit(0).alias("dt"))


def midpoints_of(known: DataFrame, queries: DataFrame) -> DataFrame:
    """midpoints() by the distances() that are made already: no midpoint lies on longer walks."""
    near = known.join(queries.select("query_id", "k"), "query_id")
    return near.where((F.col("ds") <= F.ceil(F.col("k") / 2)) & (F.col("dt") <= F.floor(F.col("k") / 2))).select("query_id", "vid", "ds", "dt")


def midpoints(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """<query_id, vid, ds, dt>: within ceil(k/2) hops of s and floor(k/2) hops of t."""
    ds, dt = two_balls(edges, queries, whole=False)
    near = ds.select("query_id", "vid", F.col("d").alias("ds")).join(dt.select("query_id", "vid", F.col("d").alias("dt")), ["query_id", "vid"])
    return near.select("query_id", "vid", "ds", "dt")


def reach(edges: DataFrame, sources: DataFrame, hops: int) -> DataFrame:
    """<vid> within some hops of any source <vid>."""
    known = sources.select(F.col(sources.columns[0]).cast("bigint").alias("vid")).distinct()
    for _ in range(hops):
        known = stored(known.union(known.join(edges, F.col("vid") == F.col("src")).select("dst")).distinct().toDF("vid"), "reach")
    return known


def reach_intersect(edges: DataFrame, s: DataFrame, t: DataFrame, hops: int) -> DataFrame:
    return reach(edges, s, hops).intersect(reach(reverse_graph(edges), t, hops))


def reach_except(edges: DataFrame, s: DataFrame, hops: int) -> DataFrame:
    """The vertices that the last hop adds."""
    return reach(edges, s, hops).exceptAll(reach(edges, s, hops - 1))
