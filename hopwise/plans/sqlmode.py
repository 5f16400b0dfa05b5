"""SQL mode: the waiting nodes of all trees are a table, a round is one plan.

steer() marks each shard's deepest waiting nodes, grow() joins them with the reduced
edges, reports hits, and admits children under the static floors until the width is
used up; nodes read to their end leave the table, which is all that folding comes to
without learned floors. merge_floors() and min_child() are the relational forms of the
two folding rules, for trees that do carry floors.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.paths import admissible, path_text
from ..storage import stored
from .guided import direct_edges, effective, prepared, seed_shards

SHARD = ("query_id", "shard")


def steer(waiting: DataFrame) -> DataFrame:
    """waiting with `state`: READY at its shard's deepest level, PARKED above."""
    deepest = F.max("level").over(W.partitionBy(*SHARD))
    return waiting.withColumn("state", F.when(F.col("level") == deepest, "READY").otherwise("PARKED"))


def cap_width(candidates: DataFrame, width: int) -> DataFrame:
    """The first `width` candidates of each shard, in leaf order, then by neighbour."""
    place = F.row_number().over(W.partitionBy(*SHARD).orderBy("leaf", "dst"))
    return candidates.withColumn("place", place).where(F.col("place") <= width).drop("place")


def leaf_budget(leaves: DataFrame, width: int) -> DataFrame:
    """The leaves that a round touches: those before which fewer than `width` candidates stand."""
    before = F.coalesce(F.sum("n_cand").over(W.partitionBy(*SHARD).orderBy("leaf").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return leaves.withColumn("before", before).where(F.col("before") < width)


def split_half(roots: DataFrame) -> DataFrame:
    """Of each shard's parked roots the first half, rounded up: what is given away."""
    w = W.partitionBy(*SHARD)
    ranked = roots.withColumns({"place": F.row_number().over(w.orderBy("node_id")), "n": F.count("*").over(w)})
    return ranked.where(F.col("place") <= F.ceil(F.col("n") / 2)).drop("place", "n")


def has_active_leaf(lineages: DataFrame) -> DataFrame:
    """<query_id, shard, node_id, active>: whether a ready leaf lies below each node; lineages:
    <query_id, shard, lineage (node ids from the root on), state>."""
    at = lineages.select(*SHARD, F.explode("lineage").alias("node_id"), (F.col("state") == "READY").alias("ready"))
    return at.groupBy(*SHARD, "node_id").agg(F.bool_or("ready").alias("active"))


def min_child(children: DataFrame) -> DataFrame:
    """<parent_id, floor>: one hop more than the least floor of the folded children."""
    return children.groupBy("parent_id").agg((F.min("floor") + 1).alias("floor"))


def merge_floors(floors: DataFrame) -> DataFrame:
    """<node_id, floors>: the key-wise maximum of all floors <node_id, vid, floor> merged into a node."""
    best = floors.groupBy("node_id", "vid").agg(F.max("floor").alias("floor"))
    return best.groupBy("node_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("vid", "floor")))).alias("floors"))


def nearest_floor_agg(known: DataFrame) -> DataFrame:
    """<node_id, vid, floor>: of an ancestry's floors for a vertex that of the deepest level."""
    return known.groupBy("node_id", "vid").agg(F.max_by("floor", "level").alias("floor"))


def grow(ready: DataFrame, reduced: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """(paths found, waiting nodes afterwards) of one round; ready: <query_id, shard, t, k, trail, level, after>."""
    heads = ready.withColumn("leaf", path_text(F.col("trail"))).join(reduced, [ready["query_id"] == reduced["query_id"], F.element_at("trail", -1) == reduced["src"]]).drop(reduced["query_id"])
    unread = heads.where((F.col("dst") > F.col("after")) & ~F.array_contains("trail", F.col("dst")))
    found = unread.where("dst = t").select("query_id", F.size("trail").alias("hops"), F.array_append("trail", F.col("dst")).alias("path"))
    admitted = unread.where((F.col("dst") != F.col("t")) & (F.col("level") < F.col("k") - 1) & admissible(F.col("level"), F.col("dt"), F.col("k")))
    taken = cap_width(admitted, width)
    children = taken.select(*SHARD, "t", "k", F.array_append("trail", F.col("dst")).alias("trail"), (F.col("level") + 1).alias("level"), F.lit(-1).cast("bigint").alias("after"))
    # A node of which some candidates did not fit waits on, from its last taken neighbour.
    asked = admitted.groupBy(*SHARD, "t", "k", "trail", "level", "after").agg(F.count("*").alias("asked"))
    got = taken.groupBy(F.col("query_id").alias("gq"), F.col("shard").alias("gs"), F.col("trail").alias("gt")).agg(F.count("*").alias("got"), F.max("dst").alias("last"))
    rest = asked.join(got, (F.col("query_id") == F.col("gq")) & (F.col("shard") == F.col("gs")) & (F.col("trail") == F.col("gt")), "left").where(F.col("asked") > F.coalesce("got", F.lit(0)))
    return found, children.unionByName(rest.select(*SHARD, "t", "k", "trail", "level", F.coalesce("last", "after").alias("after")))


def sql_paths(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int = 4, bound: str = "hops") -> DataFrame:
    """<query_id, hops, path>, the search held in tables throughout."""
    q = effective(queries, bound)
    reduced = prepared(edges, q, True)
    seeds = seed_shards(reduced.select("src", "dst", "query_id").drop("query_id").distinct(), q, shards)
    near = seeds.join(reduced.select("query_id", F.col("src").alias("s0"), F.col("dst").alias("vid"), "dt"), ["query_id", "vid"]).join(q, "query_id").where("s0 = s and k > 1 and 1 + dt <= k")
    waiting = near.select(*SHARD, "t", "k", F.array("s", "vid").alias("trail"), F.lit(1).alias("level"), F.lit(-1).cast("bigint").alias("after"))
    waiting = stored(waiting, "sql-waiting")
    out = direct_edges(edges, q)
    while not waiting.isEmpty():
        marked = stored(steer(waiting), "sql-steered")
        found, after = grow(marked.where("state = 'READY'").drop("state"), reduced, width or 1 << 30)
        out = out.unionByName(stored(found, "sql-found"))
        # Without the cap a read node may report a hit again: hits of nodes that wait on are taken once.
        waiting = stored(after.unionByName(marked.where("state = 'PARKED'").drop("state")), "sql-waiting")
    return out.distinct()
