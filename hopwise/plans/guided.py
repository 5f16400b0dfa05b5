"""Guided and two-sided guided search, first paths, and the dispatcher over all methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.paths import halves_disjoint, join_halves
from ..operators.bounds import checked_queries, distances, midpoints_of, reached_graph, reduce_graph, useful_edges
from ..operators.graph import reverse_graph
from ..storage import stored
from .resident import counts_of, paths_of, run_engine


def effective(queries: DataFrame, bound: str = "hops") -> DataFrame:
    """bound="vertices" counts a path's vertices, its start aside, one short: k - 1 hops."""
    q = checked_queries(queries)
    if bound == "vertices":
        return q.withColumn("k", F.col("k") - 1).where("k >= 1")
    if bound != "hops":
        raise ValueError(f"unknown bound {bound!r}")
    return q


def prepared(edges: DataFrame, queries: DataFrame, reduce: bool, known: DataFrame | None = None) -> DataFrame:
    return stored(reduce_graph(edges, queries, known) if reduce else reached_graph(edges, queries), "reduced")


def seed_shards(edges: DataFrame, queries: DataFrame, shards: int) -> DataFrame:
    """<query_id, shard, vid>: the source's out-neighbours dealt evenly, in order of id; a direct edge
    to t is a path, not a seed."""
    q = queries.where("s <> t")
    seeds = q.join(edges, q["s"] == edges["src"]).where("dst <> t").select("query_id", F.col("dst").alias("vid"))
    place = F.row_number().over(W.partitionBy("query_id").orderBy("vid")) - 1
    return seeds.select("query_id", (place % shards).cast("int").alias("shard"), "vid")


def init_tree(seeds: DataFrame) -> DataFrame:
    """<query_id, shard, live_kids>: each shard's root with its number of waiting children."""
    return seeds.groupBy("query_id", "shard").agg(F.count("*").alias("live_kids"))


def guided_rows(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int | None = None, bound: str = "hops", reduce: bool = True, relax: bool = True, reduced: DataFrame | None = None) -> DataFrame:
    q = effective(queries, bound)
    return run_engine(prepared(edges, q, reduce) if reduced is None else reduced, q, "guided", shards, static=reduce, width=width, relax=relax)


def guided_paths(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int | None = None, mode: str = "resident", bound: str = "hops", reduce: bool = True, relax: bool = True, rebalance: bool | str = False, reduced: DataFrame | None = None, **more) -> DataFrame:
    """<query_id, hops, path> of all simple paths of at most k hops, by guided search.

    mode: "resident" (a task holds its query's reduced graph), "paged" (neighbour lists are
    fetched round by round), "sql" (the tree is a table); rebalance: time slices with hand-over.
    `shards`: trees that a query's first hops are dealt to, by default as many as fill the cores.
    `reduced`: the queries' reduced graph, where it is made already (resident and paged mode).
    """
    if rebalance or mode != "resident":
        shards = shards or 4
    if rebalance:
        from .rebalance import rebalanced_paths

        return rebalanced_paths(edges, queries, width=width, shards=shards, bound=bound, wait=rebalance == "wait", **more)
    if mode == "paged":
        from .paged import paged_paths

        return paged_paths(edges, queries, width=width, shards=shards, bound=bound, reduce=reduce, reduced=reduced, **more)
    if mode == "sql":
        from .sqlmode import sql_paths

        return sql_paths(edges, queries, width=width, shards=shards, bound=bound, **more)
    return paths_of(guided_rows(edges, queries, width, shards, bound, reduce, relax, reduced))


def search_stats(edges: DataFrame, queries: DataFrame, engine: str = "guided", shards: int = 4, reduce: bool = True, **options) -> DataFrame:
    """<query_id, shard, counter, value> of a run: probes, refusals by trail and by floor, nodes, rounds."""
    q = checked_queries(queries)
    return counts_of(run_engine(prepared(edges, q, reduce), q, engine, shards, static=reduce, **options))


def direct_edges(edges: DataFrame, queries: DataFrame) -> DataFrame:
    q = queries.where("s <> t")
    return q.join(edges, (q["s"] == edges["src"]) & (q["t"] == edges["dst"])).select("query_id", F.lit(1).alias("hops"), F.array("s", "t").alias("path"))


def half_edges(useful: DataFrame, queries: DataFrame, side: str) -> DataFrame:
    """<query_id, src, dst, dt> of the half towards the midpoints, reversed for side="right"; dt is a
    floor of the hops to the nearest midpoint, since every midpoint is near the other end."""
    left, right = F.ceil(F.col("k") / 2).cast("int"), F.floor(F.col("k") / 2).cast("int")
    e = useful.join(queries.select("query_id", "s", "t", "k"), "query_id")
    if side == "left":
        return e.where((F.col("dst") != F.col("t")) & (F.col("src_ds") < left)).select("query_id", "src", "dst", F.greatest(F.lit(0), F.col("dt") - right).alias("dt"))
    back = e.where((F.col("src") != F.col("s")) & (F.col("dt") < right))
    return back.select("query_id", F.col("dst").alias("src"), F.col("src").alias("dst"), F.greatest(F.lit(0), F.col("src_ds") - left).alias("dt"))


def half_rows(edges: DataFrame, queries: DataFrame, side: str, width: int | None = 10_000, shards: int | None = None, known: DataFrame | None = None) -> DataFrame:
    """ROWS of one half: from s (side="left", ceil(k/2) hops) or, on the reverse graph, from t
    (side="right", floor(k/2) hops) to every midpoint, through midpoints but never through the
    other end."""
    q = checked_queries(queries)
    d = stored(distances(edges, q), "distances") if known is None else known
    m = midpoints_of(d, q).join(q.select("query_id", "s", "t"), "query_id").where("vid <> s and vid <> t").select("query_id", "vid")
    turned = q.withColumn("k", F.ceil(F.col("k") / 2).cast("int"))
    if side == "right":
        turned = q.select("query_id", F.col("t").alias("s"), F.col("s").alias("t"), F.floor(F.col("k") / 2).cast("int").alias("k")).where("k >= 1")
    return run_engine(half_edges(useful_edges(edges, q, d), q, side), turned, "guided", shards, True, m, width=width, through=True)


def half_paths(edges: DataFrame, queries: DataFrame, side: str, width: int | None = 10_000, shards: int | None = None, known: DataFrame | None = None) -> DataFrame:
    """<query_id, hops, path> of one half."""
    return paths_of(half_rows(edges, queries, side, width, shards, known))


def half_counts(edges: DataFrame, queries: DataFrame, side: str, known: DataFrame | None = None, width: int | None = 10_000) -> DataFrame:
    """<query_id, shard, counter, value> of one half, in one shard."""
    return counts_of(half_rows(edges, queries, side, width, 1, known))


def stitch(left: DataFrame, right: DataFrame) -> DataFrame:
    """Whole paths from halves that meet: the left half is as long as the right one or one hop longer,
    so that every path has exactly one midpoint, and they share no other vertex."""
    a = left.select("query_id", F.element_at("path", -1).alias("mid"), F.col("path").alias("l"), F.col("hops").alias("l_hops"))
    a = a.withColumn("r_hops", F.explode(F.array(F.col("l_hops"), F.col("l_hops") - 1)))
    b = right.select("query_id", F.element_at("path", -1).alias("mid"), F.reverse("path").alias("r"), F.col("hops").alias("r_hops"))
    both = a.join(b, ["query_id", "mid", "r_hops"]).where(halves_disjoint(F.col("l"), F.col("r")))
    return both.select("query_id", (F.col("l_hops") + F.col("r_hops")).alias("hops"), join_halves(F.col("l"), F.col("r")).alias("path"))


def two_sided_paths(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int | None = None, bound: str = "hops", known: DataFrame | None = None) -> DataFrame:
    """All simple paths of at most k hops, by halves that meet at midpoints. `known`: the queries'
    distances(), if made already."""
    q = effective(queries, bound)
    d = stored(distances(edges, q), "distances") if known is None else known
    halves = [half_paths(edges, q, side, width, shards, d) for side in ("left", "right")]
    return direct_edges(edges, q).unionByName(stitch(*halves))


def first_paths(edges: DataFrame, queries: DataFrame, n: int = 1, width: int = 1) -> DataFrame:
    """At most n paths of each query, found by a narrow search that stops once it has them."""
    q = checked_queries(queries)
    rows = run_engine(prepared(edges, q, True), q, "guided_first", 1, width=width, most=n)
    return paths_of(rows)


def enumerate_paths(edges: DataFrame, queries: DataFrame, method: str = "auto", task_bytes: int = 2 << 30, **options) -> DataFrame:
    """All simple s-t paths of at most k hops, by any method of the library; "auto" reduces the graph
    and chooses method, mode and width by what a task of `task_bytes` holds, where not given."""
    from .. import baselines
    from .planner import choose

    if method == "auto":
        if options.keys() & {"mode", "reduce", "relax", "rebalance"}:
            # Options of guided search that say how to run it.
            return guided_paths(edges, queries, **options)
        q = effective(queries, options.get("bound", "hops"))
        known = stored(distances(edges, q), "distances")
        reduced = prepared(edges, q, True, known)
        choice = choose(reduced, q, task_bytes)
        options = {"width": choice.width} | options
        if choice.mode == "paged":
            return guided_paths(edges, queries, mode="paged", reduced=reduced, **options)
        method = choice.method
        options |= {"known": known} if method == "two_sided" else {"reduced": reduced}
    methods = {"guided": guided_paths, "two_sided": two_sided_paths} | baselines.methods()
    return methods[method](edges, queries, **options)


def cycles_closed_by(edges: DataFrame, new_edges: DataFrame, cycle_hops: int) -> DataFrame:
    """<query_id, src, dst, hops, path>: the simple cycles of at most cycle_hops hops that each new edge
    (edge_id, src, dst) closes; the path runs from the edge's head back to its tail."""
    n = new_edges.select(F.col("edge_id").cast("bigint").alias("query_id"), "src", "dst")
    q = n.select("query_id", F.col("dst").alias("s"), F.col("src").alias("t"), F.lit(cycle_hops - 1).alias("k"))
    return enumerate_paths(edges, q).join(n, "query_id").select("query_id", "src", "dst", "hops", "path")


def labelled(paths: DataFrame, edges: DataFrame) -> DataFrame:
    """<query_id, path, labels>: each path with the labels along it, once for each choice of labels."""
    steps = paths.withColumn("path_id", F.concat_ws(">", F.col("path").cast("array<string>"))).select(
        "query_id", "path_id", "path", F.posexplode(F.zip_with(F.slice("path", F.lit(1), F.size("path") - 1), F.slice("path", F.lit(2), F.size("path") - 1), lambda a, b: F.struct(a.alias("src"), b.alias("dst")))).alias("at", "e")
    )
    named = steps.join(edges, (F.col("e.src") == edges["src"]) & (F.col("e.dst") == edges["dst"])).select("query_id", "path_id", "path", "at", "label")
    per_step = named.groupBy("query_id", "path_id", "path", "at").agg(F.sort_array(F.collect_set("label")).alias("choices"))
    rows = per_step.groupBy("query_id", "path_id", "path").agg(F.transform(F.sort_array(F.collect_list(F.struct("at", "choices"))), lambda x: x["choices"]).alias("choices"))
    grown = F.aggregate("choices", F.array(F.array().cast("array<string>")), lambda sofar, more: F.flatten(F.transform(sofar, lambda one: F.transform(more, lambda label: F.array_append(one, label)))))
    return rows.select("query_id", "path", F.explode(grown).alias("labels"))


def path_features(labelled_edges: DataFrame, queries: DataFrame, **options) -> DataFrame:
    """<query_id, labels, n>: how many paths carry each sequence of labels."""
    paths = enumerate_paths(labelled_edges.select("src", "dst").distinct(), queries, **options)
    return labelled(paths, labelled_edges).groupBy("query_id", F.array_join("labels", ".").alias("labels")).agg(F.count("*").alias("n"))


def pathways(labelled_edges: DataFrame, queries: DataFrame, allow: list[str] | None = None, **options) -> DataFrame:
    """<query_id, hops, path>: chains between two entities, over edges of allowed labels."""
    e = labelled_edges if allow is None else labelled_edges.where(F.col("label").isin(allow))
    return enumerate_paths(e.select("src", "dst").distinct(), queries, **options)
