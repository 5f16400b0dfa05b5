"""The registered queries on graphs and the DuckDB SQL that says the same of each.

A graph query's oracle is one statement: the graph, the queries, and a recursion that
extends every partial path, with a list of vertices against repeats.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments, measures
from .baselines import frontier, hubs, methods
from .functions import paths as fn
from .operators import bounds, graph
from .operators import paths as ops
from .plans import guided as g
from .plans import sqlmode
from .sources import builders, generators
from .storage import stored
from .streaming import alerts
from .workloads import ANCHOR_SQL, ORDERED_SQL, anchor_query, closing_edges, walked_queries, walked_sql

Query = Callable[[SparkSession, str], DataFrame]
REGISTERED: dict[str, tuple[Query, str | None]] = {}


def register(name: str, query: Query, sql: str | None = None) -> None:
    REGISTERED[name] = (query, sql)


# -- workloads: a graph, its queries, and both in SQL ------------------------------


class Work:
    def __init__(self, graph_name: str, k: int, n: int | None = None):
        self.build, self.graph_sql = builders.GRAPHS[graph_name]
        self.k, self.n = k, n

    def __call__(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        edges = stored(self.build(spark, sf_dir), "edges")
        q = anchor_query(edges, self.k) if self.n is None else walked_queries(edges, self.n, self.k)
        return edges, stored(q, "queries")

    def with_(self, body: str, extra: str = "") -> str:
        q = ANCHOR_SQL.format(k=self.k) if self.n is None else walked_sql(self.n, self.k)
        return f"with recursive g as materialized ({self.graph_sql}), q as materialized ({q}){extra}, {WALK} {body}"

    def paths(self, more: str = "") -> str:
        return self.with_(f"select query_id, hops, path from p {more}")


WALK = """walk as (
 select query_id, t, k, s as v, [s] as trail, s::varchar as path, 0 as hops from q where s <> t
 union all
 select w.query_id, w.t, w.k, g.dst, list_append(w.trail, g.dst), w.path || '>' || g.dst::varchar, w.hops + 1
 from walk w join g on g.src = w.v where w.hops < w.k and w.v <> w.t and not list_contains(w.trail, g.dst)),
p as (select query_id, hops::integer as hops, path, trail from walk where v = t and hops > 0)"""
#: Distances by walks; vertices and hop bounds are small.
BALLS = """,
 fwd as (select query_id, s as vid, 0 as d, k from q where s <> t union select f.query_id, g.dst, f.d + 1, f.k from fwd f join g on g.src = f.vid where f.d < f.k),
 bwd as (select query_id, t as vid, 0 as d, k from q where s <> t union select b.query_id, g.src, b.d + 1, b.k from bwd b join g on g.dst = b.vid where b.d < b.k),
 ds as (select query_id, vid, min(d) as ds from fwd group by all), dt as (select query_id, vid, min(d) as dt from bwd group by all)"""

BULK4, BULK5, BULK6 = Work("part_flow_bulk", 4, 6), Work("part_flow_bulk", 5, 4), Work("part_flow_bulk", 6)
PART3, PART4 = Work("part_flow", 3, 4), Work("part_flow", 4)
URGENT, USER4, USER3 = Work("trade_urgent", 5, 10), Work("user_handoff_error", 4), Work("user_handoff_error", 3, 5)
TRADE3, PAGES = Work("trade", 3, 4), Work("page_paths", 4, 4)


def paths_query(name: str, work: Work, method: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
    register(name, lambda spark, d: ops.as_text(method(*work(spark, d))), work.paths())


# -- graphs -----------------------------------------------------------------------

for _name, (_build, _sql) in builders.GRAPHS.items():
    register(f"graph_{_name}", _build, _sql)
register("graph_entity_links", builders.entity_links, builders.ENTITY_SQL)
register("graph_vector_knn", lambda spark, d: builders.vector_knn(builders.read_table(spark, d, "embeddings")))


def over_orders(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """A synthetic graph whose edges are drawn by the orders' keys."""
    return generators.keyed_graph(builders.read_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id")), kind)


register("graph_uniform", lambda spark, d: over_orders(spark, d, "uniform"), generators.keyed_sql("uniform", "orders", "o_orderkey"))
register("graph_skewed", lambda spark, d: over_orders(spark, d, "skewed"), generators.keyed_sql("skewed", "orders", "o_orderkey"))
register("graph_community", lambda spark, d: over_orders(spark, d, "community"), generators.keyed_sql("community", "orders", "o_orderkey"))

BULK_SQL = builders.GRAPHS["part_flow_bulk"][1]
_bulk = builders.part_flow_bulk
DEGREES = "deg as (select vid, sum(o)::bigint as deg_out, sum(i)::bigint as deg_in from (select src as vid, 1 as o, 0 as i from g union all select dst, 0, 1 from g) group by vid)"


def on_bulk(name: str, query: Callable[[DataFrame], DataFrame], body: str | None) -> None:
    register(name, lambda spark, d: query(_bulk(spark, d)), None if body is None else f"with g as ({BULK_SQL}), {DEGREES} {body}")


def stats_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [graph.graph_stats(build(spark, sf_dir)).withColumn("graph", F.lit(name)) for name, (build, _) in builders.GRAPHS.items()]
    return ops.collect_rounds(parts)


register("graph_stats_all", stats_all, " union all ".join(
    f"(with g as ({sql}), {DEGREES} select count(*) as vertices, sum(deg_out)::bigint as edges, max(deg_out) as d_max, round(sum(deg_out) / count(*), 6) as d_out_avg, round(sum(deg_out + deg_in) / count(*), 6) as d_total_avg, '{name}' as graph from deg)"
    for name, (_, sql) in builders.GRAPHS.items()))
on_bulk("vertex_degrees", graph.degrees, "select * from deg")
on_bulk("reverse_graph", graph.reverse_graph, "select dst as src, src as dst from g")
on_bulk("hub_topn", lambda e: graph.top_hubs(e, 20), "select vid, deg_out + deg_in as degree from deg order by degree desc, vid limit 20")
on_bulk("adjacency_lists", lambda e: graph.adjacency(e, 8).select("vid", "chunk", F.array_join(F.col("nbrs").cast("array<string>"), ",").alias("nbrs")),
        "select src as vid, ((r - 1) // 8)::integer as chunk, string_agg(dst::varchar, ',' order by dst) as nbrs from (select src, dst, row_number() over (partition by src order by dst) as r from g) group by all")
MOD = "(('0x' || substr(md5({c}::varchar), 1, 12))::bigint % {n})"
for _scheme, _part in (("hash", MOD.format(c="src", n=16)), ("edge2d", f"{MOD.format(c='src', n=4)} * 4 + {MOD.format(c='dst', n=4)}"), ("hybrid", MOD.format(c="(case when n > 20 then dst else src end)", n=16))):
    on_bulk(f"partition_sizes_{_scheme}", lambda e, s=_scheme: graph.partition_sizes(e, s, 16, 20), f"select ({_part})::integer as part, count(*) as edges from (select *, count(*) over (partition by src) as n from g) group by 1")
on_bulk("approx_vertices", graph.approx_vertices, None)
on_bulk("kept_vertices", lambda e: graph.keep_vertices(e, graph.degrees(e).where("vid % 2 = 0").select("vid")), "select src, dst from g where src % 2 = 0 and dst % 2 = 0")
on_bulk("dropped_hubs", lambda e: graph.drop_vertices(e, graph.top_hubs(e, 20).select("vid")), ", h as (select vid from deg order by deg_out + deg_in desc, vid limit 20) select src, dst from g where src not in (from h) and dst not in (from h)")
on_bulk("edge_md5_buckets", lambda e: e.groupBy(fn.md5_mod(F.concat_ws(">", F.col("src").cast("string"), F.col("dst").cast("string")), 16).alias("bucket")).agg(F.count("*").alias("n")),
        "select ('0x' || substr(md5(src::varchar || '>' || dst::varchar), 1, 12))::bigint % 16 as bucket, count(*) as n from g group by 1")
register("labels_allowed", lambda spark, d: graph.allow_labels(builders.entity_links(spark, d), ["lives_in", "part_of"]), f"select * from ({builders.ENTITY_SQL}) where label in ('lives_in', 'part_of')")

# -- guided search and its parts --------------------------------------------------

for _k in (3, 4, 5, 6):
    _w = Work("part_flow_bulk", _k, 4)
    paths_query(f"guided_bulk_k{_k}", _w, g.guided_paths)
    paths_query(f"two_sided_bulk_k{_k}", _w, g.two_sided_paths)
for _name, _w in (("part_k4", PART4), ("trade_k3", TRADE3), ("trade_urgent_k5", URGENT), ("user_k4", USER4), ("pages_k4", PAGES)):
    paths_query(f"guided_{_name}", _w, g.guided_paths)
    paths_query(f"two_sided_{_name}", _w, g.two_sided_paths)
for _width in (1, 10, 1000, None):
    paths_query(f"guided_width_{_width or 'unlimited'}", BULK4, lambda e, q, w=_width: g.guided_paths(e, q, width=w))
for _shards in (1, 16):
    paths_query(f"guided_shards_{_shards}", BULK4, lambda e, q, n=_shards: g.guided_paths(e, q, shards=n))
paths_query("guided_whole_graph", BULK4, lambda e, q: g.guided_paths(e, q, reduce=False))
paths_query("guided_paged", BULK4, lambda e, q: g.guided_paths(e, q, mode="paged"))
paths_query("guided_sqlmode", BULK4, lambda e, q: g.guided_paths(e, q, mode="sql"))
paths_query("guided_rebalanced", BULK5, lambda e, q: g.guided_paths(e, q, width=50, rebalance=True, slice_probes=500))
paths_query("guided_waiting_rebalance", BULK5, lambda e, q: g.guided_paths(e, q, width=50, rebalance="wait", slice_probes=500))
for _victim in ("largest", "random"):
    paths_query(f"guided_victim_{_victim}", BULK5, lambda e, q, v=_victim: g.guided_paths(e, q, width=50, rebalance=True, slice_probes=200, victim=v))
paths_query("guided_many_slices", BULK5, lambda e, q: g.guided_paths(e, q, width=5, shards=1, rebalance=True, slice_probes=20, most_slices=36))
paths_query("enumerate_auto", BULK4, g.enumerate_paths)
paths_query("enumerate_auto_small_tasks", BULK4, lambda e, q: g.enumerate_paths(e, q, task_bytes=2_000))
for _scheme in ("range", "edge2d", "hybrid"):
    paths_query(f"guided_partitioned_{_scheme}", BULK4, lambda e, q, s=_scheme: g.guided_paths(graph.partition_graph(e, s, 9).select("src", "dst"), q))
_vb = Work("part_flow_bulk", 6, 6)
register("guided_vertex_bound", lambda spark, d: ops.as_text(g.guided_paths(*_vb(spark, d), bound="vertices")), _vb.paths("where hops <= 5"))


def with_work(name: str, work: Work, query: Callable[[DataFrame, DataFrame], DataFrame], body: str | None, extra: str = "") -> None:
    register(name, lambda spark, d: query(*work(spark, d)), None if body is None else work.with_(body, extra))


with_work("seeds_dealt", BULK4, lambda e, q: g.seed_shards(e, q, 4), "select query_id, ((row_number() over (partition by query_id order by g.dst) - 1) % 4)::integer as shard, g.dst as vid from q join g on g.src = q.s where g.dst <> q.t")
with_work("tree_roots", BULK4, lambda e, q: g.init_tree(g.seed_shards(e, q, 4)), "select query_id, shard, count(*) as live_kids from (select query_id, ((row_number() over (partition by query_id order by g.dst) - 1) % 4)::integer as shard from q join g on g.src = q.s where g.dst <> q.t) group by all")
with_work("static_floors", BULK4, bounds.static_floors, "select query_id, vid, dt::integer as floor from ds join dt using (query_id, vid) join q using (query_id) where ds + dt <= k", BALLS)
with_work("reduced_edges", BULK4, bounds.reduce_graph, "select u.query_id, g.src, g.dst, v.dt::integer as dt from g join ds u on u.vid = g.src join dt v on v.vid = g.dst and v.query_id = u.query_id join q on q.query_id = u.query_id where u.ds + 1 + v.dt <= k and g.dst <> s and g.src <> t", BALLS)
with_work("midpoints", BULK5, bounds.midpoints, "select query_id, vid, ds::integer as ds, dt::integer as dt from ds join dt using (query_id, vid) join q using (query_id) where ds <= (k + 1) // 2 and dt <= k // 2", BALLS)


MIDS = """,
 mid as (select query_id, vid from ds join dt using (query_id, vid) join q using (query_id) where ds <= (k + 1) // 2 and dt <= k // 2 and vid <> s and vid <> t),
 keep as (select u.query_id, g.src, g.dst from g join ds u on u.vid = g.src join dt v on v.vid = g.dst and v.query_id = u.query_id join q on q.query_id = u.query_id where u.ds + 1 + v.dt <= k)"""


def half_sql(side: str) -> str:
    """<side>_half: walks of half the hops that avoid the other end."""
    near = "(k + 1) // 2" if side == "left" else "k // 2"
    a, b, src, dst = ("s", "t", "src", "dst") if side == "left" else ("t", "s", "dst", "src")
    return f""",
 {side}_half as (select query_id, {a} as v, [{a}] as trail, {a}::varchar as path, 0 as hops, {near} as most, {b} as shun from q where s <> t
  union all select h.query_id, e.{dst}, list_append(h.trail, e.{dst}), h.path || '>' || e.{dst}::varchar, h.hops + 1, h.most, h.shun from {side}_half h join keep e on e.{src} = h.v and e.query_id = h.query_id
  where h.hops < h.most and e.{dst} <> h.shun and not list_contains(h.trail, e.{dst}))"""


for _side in ("left", "right"):
    with_work(f"{_side}_halves", BULK4, lambda e, q, s=_side: ops.as_text(g.half_paths(e, q, s)), f"select h.query_id, h.hops::integer as hops, h.path from {_side}_half h join mid m on m.query_id = h.query_id and m.vid = h.v where h.hops > 0", BALLS + MIDS + half_sql(_side))
with_work("stitched_paths", BULK4, lambda e, q: ops.as_text(g.stitch(g.half_paths(e, q, "left"), g.half_paths(e, q, "right"))), "select query_id, hops, path from p where hops > 1")
with_work("first_paths", BULK5, lambda e, q: ops.as_text(g.first_paths(e, q, 3)), None)
with_work("first_path_counts", BULK5, lambda e, q: g.first_paths(e, q, 3).groupBy("query_id").agg(F.count("*").alias("n")), "select query_id, least(count(*), 3)::bigint as n from p group by query_id")

# -- tree operators in relational form --------------------------------------------

CANDS = "select 0::bigint as query_id, (src % 4)::integer as shard, src::varchar as leaf, dst from g"


def _cands(e: DataFrame) -> DataFrame:
    return e.select(F.lit(0).cast("bigint").alias("query_id"), (F.col("src") % 4).cast("int").alias("shard"), F.col("src").cast("string").alias("leaf"), "dst")


on_bulk("width_capped", lambda e: sqlmode.cap_width(_cands(e), 25), f"select query_id, shard, leaf, dst from (select *, row_number() over (partition by query_id, shard order by leaf, dst) as r from ({CANDS})) where r <= 25")
on_bulk("leaf_budget", lambda e: sqlmode.leaf_budget(_cands(e).groupBy("query_id", "shard", "leaf").agg(F.count("*").alias("n_cand")), 25),
        f"select * from (select *, coalesce(sum(n_cand) over (partition by query_id, shard order by leaf rows between unbounded preceding and 1 preceding), 0)::bigint as before from (select query_id, shard, leaf, count(*) as n_cand from ({CANDS}) group by all)) where before < 25")
on_bulk("steered", lambda e: sqlmode.steer(_cands(e).withColumn("level", (F.col("dst") % 5).cast("int"))),
        f"select *, case when level = max(level) over (partition by query_id, shard) then 'READY' else 'PARKED' end as state from (select *, (dst % 5)::integer as level from ({CANDS}))")
on_bulk("half_given", lambda e: sqlmode.split_half(_cands(e).select("query_id", "shard", F.concat_ws(">", "leaf", F.col("dst").cast("string")).alias("node_id"))),
        f"select query_id, shard, node_id from (select *, row_number() over w as r, count(*) over (partition by query_id, shard) as n from (select query_id, shard, leaf || '>' || dst::varchar as node_id from ({CANDS})) window w as (partition by query_id, shard order by node_id)) where r <= ceil(n / 2)")
on_bulk("active_leaf_below", lambda e: sqlmode.has_active_leaf(_cands(e).select("query_id", "shard", F.array("leaf", F.concat_ws(">", "leaf", F.col("dst").cast("string"))).alias("lineage"), F.when(F.col("dst") % 3 == 0, "READY").otherwise("PARKED").alias("state"))),
        f"select query_id, shard, node_id, bool_or(ready) as active from (select query_id, shard, unnest([leaf, leaf || '>' || dst::varchar]) as node_id, dst % 3 = 0 as ready from ({CANDS})) group by all")
on_bulk("min_child_floor", lambda e: sqlmode.min_child(e.select(F.col("src").alias("parent_id"), (F.col("dst") % 7).alias("floor"))), "select src as parent_id, min(dst % 7) + 1 as floor from g group by src")
on_bulk("merged_floors", lambda e: sqlmode.merge_floors(e.select((F.col("src") % 10).alias("node_id"), (F.col("dst") % 10).alias("vid"), (F.col("src") % 6).alias("floor"))).select("node_id", F.to_json("floors").alias("floors")),
        "select node_id, '{' || string_agg('\"' || vid || '\":' || floor, ',' order by vid) || '}' as floors from (select src % 10 as node_id, dst % 10 as vid, max(src % 6) as floor from g group by all) group by node_id")
on_bulk("nearest_floors", lambda e: sqlmode.nearest_floor_agg(e.select((F.col("src") % 10).alias("node_id"), (F.col("dst") % 10).alias("vid"), F.col("src").alias("level"), (F.col("src") % 6).alias("floor"))),
        "select src % 10 as node_id, dst % 10 as vid, max_by(src % 6, src) as floor from g group by all")

# -- baselines --------------------------------------------------------------------

for _name, _method in methods().items():
    paths_query(_name if _name != "verified_dfs" else "verified_dfs_every", BULK4, _method)
paths_query("verified_dfs_lazy", BULK4, lambda e, q: methods()["verified_dfs"](e, q, check="lazy"))
for _name in ("direction_switch", "queue_tuned", "shared_frontier"):
    paths_query(f"{_name}_one_machine", BULK4, lambda e, q, m=_name: methods()[m](e, q, local=True))
for _name in ("level_sync", "hub_index", "join_growth", "shared_frontier"):
    paths_query(f"{_name}_trade_urgent", URGENT, methods()[_name])
paths_query("level_sync_pages", PAGES, frontier.level_sync_paths)


def hub_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stored(_bulk(spark, sf_dir), "edges")
    s = hubs.hub_index(e, graph.top_hubs(e, 20).select("vid"), 3)
    return s.select("h1", "h2", "hops", fn.path_text(F.col("path")).alias("path"))


register("hub_index_segments", hub_segments, f"""with recursive g as materialized ({BULK_SQL}), {DEGREES},
 h as materialized (select vid from deg order by deg_out + deg_in desc, vid limit 20),
 seg as (select vid as h1, vid as v, [vid] as trail, vid::varchar as path, 0 as hops, false as done from h
  union all select s.h1, g.dst, list_append(s.trail, g.dst), s.path || '>' || g.dst::varchar, s.hops + 1, g.dst in (select vid from h)
  from seg s join g on g.src = s.v where s.hops < 3 and not s.done and not list_contains(s.trail, g.dst))
 select h1, v as h2, hops::integer as hops, path from seg where done""")  # fmt: skip

# -- measures ---------------------------------------------------------------------

with_work("path_counts_by_hop", BULK5, lambda e, q: ops.path_counts(g.guided_paths(e, q)), "select query_id, hops, count(*) as n from p group by all")
with_work("frontier_profile", BULK4, frontier.frontier_profile, "select query_id, hops::integer as hops, count(*) as partial from walk where hops > 0 group by all")
with_work("fruitless_share_level_sync", BULK4, frontier.fruitless_share, "select query_id, count(*) as made, count_if(v = t)::bigint as results from walk where hops > 0 group by query_id")
with_work("fruitless_share_bounded", BULK4, lambda e, q: frontier.fruitless_share(e, q, True), """select query_id, sum(made)::bigint as made, sum(results)::bigint as results from (
 select w.query_id, count(*) as made, count_if(w.v = w.t) as results from lean w where w.hops > 0 group by all) group by all""", BALLS + """,
 lean as (select query_id, t, k, s as v, [s] as trail, 0 as hops from q where s <> t
  union all select w.query_id, w.t, w.k, g.dst, list_append(w.trail, g.dst), w.hops + 1 from lean w join g on g.src = w.v join dt on dt.query_id = w.query_id and dt.vid = g.dst
  where w.hops < w.k and w.v <> w.t and w.hops + 1 + dt.dt <= w.k and not list_contains(w.trail, g.dst))""")  # fmt: skip
with_work("diff_is_empty", BULK4, lambda e, q: ops.diff_paths(g.guided_paths(e, q), g.two_sided_paths(e, q)), "select * from (values ('missing', 0::bigint), ('extra', 0), ('duplicate', 0)) v(kind, n)")
with_work("search_counters", BULK4, lambda e, q: g.search_stats(e, q), None)
HALVES = "(select count(*) from {side}_half h join mid m on m.query_id = h.query_id and m.vid = h.v where h.hops > 0 and h.query_id = q.query_id) as {side}s"
with_work("bounds_measured", BULK4, lambda e, q: experiments.bounds_measured(e, q, 4), f"""select q.query_id, (select count(*) from (select src from g union select dst from g)) as vertices, (select count(*) from g) as edges,
 (select max(n) from (select count(*) as n from g group by src)) as d_max, (select count(*) from p where p.query_id = q.query_id) as paths, true as memory_ok, true as steps_ok,
 {HALVES.format(side="left")}, {HALVES.format(side="right")}, true as halves_ok from q""", BALLS + MIDS + half_sql("left") + half_sql("right"))  # fmt: skip
with_work("result_decades", USER3, lambda e, q: ops.result_decades(q.select("query_id").join(ops.diff_counts(g.guided_paths(e, q), g.guided_paths(e, q)).select("query_id", F.col("n_a").alias("n")), "query_id", "left").na.fill(0, ["n"])),
          "select query_id, n, case when n = 0 then 0 else length(n::varchar) end::integer as decade from (select q.query_id, count(p.path) as n from q left join p on p.query_id = q.query_id group by q.query_id)")


def _report(e: DataFrame, q: DataFrame) -> DataFrame:
    return stored(ops.path_counts(g.guided_paths(e, q)).select(F.lit("bulk").alias("graph"), F.col("query_id").alias("k"), "hops", "n"), "report")


RESULTS = "select 'bulk' as graph, query_id as k, hops, count(*) as n from p group by all"
with_work("path_count_rollup", BULK4, lambda e, q: measures.report_rollup(_report(e, q)), f"select graph, k, sum(n)::bigint as n from ({RESULTS}) group by rollup (graph, k)")
with_work("path_count_cube", BULK4, lambda e, q: measures.report_cube(_report(e, q)), f"select graph, k, sum(n)::bigint as n from ({RESULTS}) group by cube (graph, k)")
with_work("path_count_grouping_sets", BULK4, lambda e, q: measures.report_grouping(_report(e, q)), f"select graph, k, hops, sum(n)::bigint as n, grouping_id(graph, k, hops)::integer as level from ({RESULTS}) group by grouping sets ((graph, k), (graph, hops), ())")


#: Bytes of an edge as two ids.
EDGE_BYTES = 16


def suggest_width_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """<gb, k, width>: the widths that leave room for the part graph, of the size that it has."""
    size = builders.part_flow(spark, sf_dir).agg((F.count("*") * EDGE_BYTES).alias("graph_bytes"))
    grid = spark.range(1, 9).select(F.col("id").alias("gb")).join(spark.range(3, 8).select(F.col("id").alias("k")), F.lit(True))
    return grid.join(F.broadcast(size)).select("gb", "k", fn.width_bound(F.col("gb") * 1_000_000_000, F.col("graph_bytes"), 500.0, 1.0, 0.0, F.col("k")).alias("width"))


register("suggest_width_grid", suggest_width_grid, f"with g as ({builders.GRAPHS['part_flow'][1]}), size as (select count(*) * {EDGE_BYTES} as graph_bytes from g) select gb, k, greatest(floor((gb * 1000000000 - graph_bytes) / (k * 500.0))::bigint, 1) as width from (select unnest(range(1, 9)) as gb), (select unnest(range(3, 8)) as k), size")
register("speedups_measured", lambda spark, d: experiments.measured_speedups(spark, d, n=4, k=4))

# -- workloads' figures that do not depend on the machine -------------------------

register("work_by_hops", lambda spark, d: experiments.hop_work(spark, d, ks=(3, 4), n=4))
register("hand_over_balance", lambda spark, d: experiments.bench_balance(spark, d, "trade_urgent", 6, slice_probes=500))
register("cache_ablation", experiments.cache_ablation)
register("first_result_times", lambda spark, d: experiments.bench_first(spark, d, n=10).drop("seconds"))

_few = ("guided", "two_sided", "level_sync", "join_growth")
_sets = {"part_flow_bulk": 4, "trade_urgent": 5, "user_handoff_error": 3}
register("methods_by_graph", lambda spark, d: ops.collect_rounds([experiments.bench_datasets(spark, d, (name,), 20, k, chosen=_few).drop("seconds") for name, k in _sets.items()]),
         " union all ".join(f"(select '{name}' as graph, method, 'ok' as status, n as paths from ({Work(name, k, 20).with_('select count(*) as n from p')}), (values {', '.join(f"('{m}')" for m in _few)}) m(method))" for name, k in _sets.items()))
register("methods_by_hops", lambda spark, d: experiments.bench_hops(spark, d, chosen=("guided", "two_sided")).drop("seconds"),
         " union all ".join(f"(select {k} as k, method, 'ok' as status, n as paths from ({Work('trade_urgent', k, 20).with_('select count(*) as n from p')}), (values ('guided'), ('two_sided')) m(method))" for k in (3, 4, 5, 6, 7)))
WIDTHS = (1, 10, 100, 1_000, 10_000, 31_623)
_swept = {"part_flow": 4, "trade": 3}
register("paths_by_width", lambda spark, d: ops.collect_rounds([experiments.bench_width(spark, d, name, WIDTHS, 4, k).select(F.lit(name).alias("graph"), "width", "paths") for name, k in _swept.items()]),
         " union all ".join(f"(select '{name}' as graph, width, n as paths from ({Work(name, k, 4).with_('select count(*) as n from p')}), (values {', '.join(f'({w})' for w in WIDTHS)}) w(width))" for name, k in _swept.items()))
register("width_sweep_two_graphs", lambda spark, d: ops.collect_rounds([experiments.bench_width(spark, d, name, WIDTHS).drop("seconds").withColumn("graph", F.lit(name)) for name in ("part_flow", "trade")]))


def _grown_sql(family: str, size: int) -> str:
    w = Work("part_flow_bulk", 4, 20)
    w.graph_sql = generators.generator_sql(family, size // 8, size)
    return f"(select '{family}' as family, {size} as edges, 'guided' as method, 'ok' as status, n as paths from ({w.with_('select count(*) as n from p')}))"


SIZES = (1_000, 2_000, 4_000, 8_000, 16_000)
register("paths_by_growth", lambda spark, d: experiments.bench_growth(spark, SIZES, 20, 4, ("guided",)).drop("seconds"), " union all ".join(_grown_sql(f, n) for f in experiments.FAMILIES for n in SIZES))
_120 = Work("user_handoff_error", 4, 120)
register("paths_by_decade", lambda spark, d: experiments.bench_result_counts(spark, d, n=120, k=4).drop("probes"),
         _120.with_("select decade, count(*) as queries, sum(n)::bigint as paths from (select q.query_id, count(p.path) as n, case when count(p.path) = 0 then 0 else length(count(p.path)::varchar) end::integer as decade from q left join p on p.query_id = q.query_id group by q.query_id) group by decade"))
register("work_by_results_120", lambda spark, d: experiments.bench_result_counts(spark, d, n=120, k=5))

# -- relational surroundings ------------------------------------------------------

with_work("paths_shortest_topk", BULK5, lambda e, q: ops.top_paths(g.guided_paths(e, q), 3).select("query_id", "hops", "path", F.col("place").cast("int").alias("place")), "select query_id, hops, path, place from (select *, row_number() over (partition by query_id order by hops, path)::integer as place from p) where place <= 3")
with_work("paths_ranked", BULK4, lambda e, q: ops.rank_paths(g.guided_paths(e, q)), "select query_id, hops, path, rank() over w::integer as rank, dense_rank() over w::integer as dense, round(percent_rank() over w, 6) as share from p window w as (partition by query_id order by hops)")
with_work("shortest_path_each", BULK5, lambda e, q: ops.shortest_hops(g.guided_paths(e, q)), "select query_id, hops, path from (select *, row_number() over (partition by query_id order by hops, path) as r from p) where r = 1")
with_work("vertex_on_paths", BULK4, lambda e, q: ops.vertex_on_paths(g.guided_paths(e, q)), "select query_id, vid, count(*) as n from (select query_id, unnest(trail) as vid from p) group by all")
with_work("edge_usage", BULK4, lambda e, q: ops.edge_usage(g.guided_paths(e, q)), "select query_id, trail[i] as src, trail[i + 1] as dst, count(*) as n from (select query_id, trail, unnest(range(1, len(trail))) as i from p) group by all")


def _via(e: DataFrame, q: DataFrame) -> DataFrame:
    """Paths through the least inner vertex of any path."""
    p = stored(g.guided_paths(e, q), "paths")
    inner = p.select(F.explode(F.slice("path", F.lit(2), F.size("path") - 2)).alias("v")).agg(F.min("v").alias("v")).first()["v"]
    return ops.as_text(ops.paths_via(p, -1 if inner is None else inner))


with_work("paths_via", BULK4, _via, "select query_id, hops, path from p where list_contains(trail, (select min(v) from (select unnest(trail[2:len(trail) - 1]) as v from p)))")
with_work("paths_avoiding", BULK4, lambda e, q: ops.as_text(ops.paths_avoiding(g.guided_paths(e, q), 7)), "select query_id, hops, path from p where not list_contains(trail, 7)")
with_work("paths_between_hops", BULK5, lambda e, q: ops.as_text(ops.paths_between_hops(g.guided_paths(e, q), 3, 4)), "select query_id, hops, path from p where hops between 3 and 4")
with_work("paths_mirrored", BULK4, lambda e, q: ops.as_text(ops.mirror_paths(g.guided_paths(graph.reverse_graph(e), q.select("query_id", F.col("t").alias("s"), F.col("s").alias("t"), "k")))), "select query_id, hops, path from p")
with_work("path_midpoints", BULK4, lambda e, q: g.guided_paths(e, q).groupBy("query_id", fn.path_midpoint(F.col("path")).alias("mid")).agg(F.count("*").alias("n")), "select query_id, trail[(hops + 1) // 2 + 1] as mid, count(*) as n from p group by all")
with_work("sql_table_function", BULK4, lambda e, q: ops.as_text(__import__("hopwise.sqlapi", fromlist=["hop_paths_sql"]).hop_paths_sql(e, q)), "select query_id, hops, path from p")
with_work("source_neighbours_lateral", BULK4, lambda e, q: graph.neighbours_lateral(q, e, 3), "select query_id, dst from (select q.query_id, g.dst, row_number() over (partition by q.query_id order by g.dst) as r from q join g on g.src = q.s) where r <= 3")
ENDS = "ends as (select min(src) as a, max(dst) as b from g)"
REACH = """with recursive g as materialized ({g}), fwd as (select 0::bigint as vid, 0 as d union select g.dst, f.d + 1 from fwd f join g on g.src = f.vid where f.d < 2),
 bwd as (select 1::bigint as vid, 0 as d union select g.src, b.d + 1 from bwd b join g on g.dst = b.vid where b.d < 2) """


def _two(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame([(0,)], "vid bigint"), spark.createDataFrame([(1,)], "vid bigint")


register("reach_intersect", lambda spark, d: bounds.reach_intersect(_bulk(spark, d), *_two(spark), 2), REACH.format(g=BULK_SQL) + "select distinct vid from fwd where vid in (select vid from bwd)")
register("reach_except", lambda spark, d: bounds.reach_except(_bulk(spark, d), _two(spark)[0], 2), REACH.format(g=BULK_SQL) + "select distinct vid from fwd where vid not in (select vid from fwd where d < 2)")

HAND = "hand as (select user_id as src, lead(user_id) over (order by ts, event_id) as dst, lead(ts) over (order by ts, event_id) as ts from events), h as (select * from hand where dst is not null and src <> dst)"


def _hand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return builders.handoffs(builders.read_table(spark, sf_dir, "events")).where("src <> dst")


register("temporal_cycles_range_join", lambda spark, d: graph.temporal_cycles_range_join(_hand(spark, d), 7200), f"with {HAND}, e as (select src, dst, floor(epoch(ts))::bigint as at from h) select x.src as a, x.dst as b, x.at as out_at, y.at as back_at from e x join e y on x.dst = y.src and x.src = y.dst and y.at > x.at and y.at <= x.at + 7200")
register("increasing_edge_pairs", lambda spark, d: graph.increasing_edges(*[_hand(spark, d)] * 2).groupBy("a", "b", "c").agg(F.count("*").alias("n")), f"with {HAND} select x.src as a, x.dst as b, y.dst as c, count(*) as n from h x join h y on x.dst = y.src and y.ts > x.ts group by all")


def asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = builders.read_table(spark, sf_dir, "events")
    calls = ev.where("event_type = 'error'").select(F.col("event_id").alias("alert_id"), F.col("user_id").alias("vid"), "ts")
    buys = ev.where("event_type = 'purchase'").select(F.col("user_id").alias("src"), F.col("event_id").alias("dst"), "ts")
    return graph.last_handoff_asof(calls, buys)


register("last_handoff_asof", asof, """select a.event_id as alert_id, a.user_id as vid, b.dst as last_dst from (select * from events where event_type = 'error') a
 asof left join (select user_id as src, ts, max(event_id) as dst from events where event_type = 'purchase' group by all) b on a.user_id = b.src and a.ts > b.ts""")  # fmt: skip
register("recent_event_counts", lambda spark, d: graph.recent_edges(builders.read_table(spark, d, "events"), 86_400), "select event_id, user_id, count(*) over (partition by user_id order by floor(epoch(ts))::bigint range between 86400 preceding and current row) as recent from events")
_events = lambda spark, d: builders.read_table(spark, d, "events")
register("edge_rate_tumbling", lambda spark, d: alerts.edge_rate(_events(spark, d), "1 hour"), "select date_trunc('hour', ts) as start, user_id, count(*) as n from events group by all")
register("edge_rate_sliding", lambda spark, d: alerts.edge_rate(_events(spark, d), "2 hours", "1 hour"), "select date_trunc('hour', ts) - to_hours(i) as start, user_id, count(*) as n from events, (values (0), (1)) v(i) group by all")
register("edge_sessions", lambda spark, d: alerts.sessions(_events(spark, d), "30 minutes"), """select min(ts) as start, user_id, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding) as part from (
 select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minutes then 0 else 1 end as fresh from events)) group by user_id, part""")  # fmt: skip
register("props_json_edges", lambda spark, d: _events(spark, d).groupBy(fn.props_k(F.col("props")).alias("k")).agg(F.count("*").alias("n")), "select json_extract_string(props, '$.k') as k, count(*) as n from events group by 1")
register("page_href_counts", lambda spark, d: builders.page_links(builders.read_table(spark, d, "pages")).groupBy("href").agg(F.count("*").alias("n")), "select href, count(*) as n from (select unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as href from pages) group by 1")

# -- uses -------------------------------------------------------------------------


def cycles(spark: SparkSession, sf_dir: str, hops: int = 5) -> DataFrame:
    e = stored(builders.trade_urgent(spark, sf_dir), "edges")
    found = g.cycles_closed_by(e, closing_edges(e, 20), hops)
    return found.select("query_id", "src", "dst", F.col("hops").cast("int").alias("hops"), fn.path_text(F.col("path")).alias("path"))


CYCLE_Q = f"select query_id, dst as s, src as t, 4 as k from ({ORDERED_SQL}) where query_id < 20"
CYCLES_SQL = f"with recursive g as materialized ({builders.GRAPHS['trade_urgent'][1]}), q as materialized ({CYCLE_Q}), {WALK} select query_id, t as src, s as dst, hops, path from p join q using (query_id)"
register("cycles_closed", cycles, CYCLES_SQL)


def entity_queries(spark: SparkSession) -> DataFrame:
    """Customer to region of its order's parts' suppliers, and customer to its own region."""
    return spark.createDataFrame([(0, 0, 5, 6), (1, 8, 13, 2), (2, 16, 21, 6), (3, 80, 29, 6)], "query_id bigint, s bigint, t bigint, k int")


ENTITY_Q = "select * from (values (0::bigint, 0::bigint, 5::bigint, 6), (1, 8, 13, 2), (2, 16, 21, 6), (3, 80, 29, 6)) v(query_id, s, t, k)"
ENTITY_WITH = f"with recursive labelled as materialized ({builders.ENTITY_SQL}), g as materialized (select distinct src, dst from labelled), q as materialized ({ENTITY_Q}), {WALK}"
register("pathways_listed", lambda spark, d: ops.as_text(g.pathways(stored(builders.entity_links(spark, d), "edges"), entity_queries(spark))), f"{ENTITY_WITH} select query_id, hops, path from p")
register("path_features", lambda spark, d: g.path_features(stored(builders.entity_links(spark, d), "edges"), entity_queries(spark)), f"""{ENTITY_WITH},
 steps as (select query_id, path, i, l.label from (select query_id, path, trail, unnest(range(1, len(trail))) as i from p) x join labelled l on l.src = x.trail[x.i] and l.dst = x.trail[x.i + 1])
 select query_id, labels, count(*) as n from (select query_id, path, string_agg(label, '.' order by i) as labels from steps group by all) group by all""")  # fmt: skip


def knn_pathways(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = stored(builders.vector_knn(builders.read_table(spark, sf_dir, "embeddings")), "edges")
    return ops.as_text(g.guided_paths(e, walked_queries(e, 4, 5)))


register("pathways_knn", knn_pathways)

# -- streams, run over files to their end -----------------------------------------


def _batches(spark: SparkSession, df: DataFrame, n: int = 5) -> str:
    """df <event_id, src, dst, ts> written as n files by time; the shared folder holds them."""
    from .storage import shared_dir

    import uuid

    path = f"{shared_dir(spark)}/hopwise-stream-{uuid.uuid4().hex}"
    df.repartitionByRange(n, "ts").sortWithinPartitions("ts").write.parquet(path)
    return path


def _new_dir(spark: SparkSession) -> str:
    from .storage import shared_dir

    import uuid

    return f"{shared_dir(spark)}/hopwise-sink-{uuid.uuid4().hex}"


def streamed_alerts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closing edges arrive as a stream on the graph that already holds them."""
    e = stored(builders.trade_urgent(spark, sf_dir), "edges")
    new = closing_edges(e, 20).select(F.col("edge_id").alias("event_id"), "src", "dst", F.timestamp_seconds(F.col("edge_id") * 60).alias("ts"))
    sink, at = _new_dir(spark), _batches(spark, new, 2)
    alerts.stream_cycle_alerts(alerts.edge_stream(spark, at), e, 5, sink, _new_dir(spark)).awaitTermination()
    found = spark.read.schema("query_id bigint, src bigint, dst bigint, hops int, path array<bigint>").parquet(f"{sink}/alerts")
    return found.select("query_id", "src", "dst", "hops", fn.path_text(F.col("path")).alias("path"))


register("stream_cycle_alerts", streamed_alerts, CYCLES_SQL)


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = _batches(spark, _events(spark, sf_dir).select("event_id", F.col("user_id").alias("src"), (F.col("user_id") % 7).alias("dst"), "ts"))
    return alerts.edge_stream(spark, at)


def streamed_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = alerts.drain(alerts.dedup_edges(_event_stream(spark, sf_dir), "100 days"), _new_dir(spark), _new_dir(spark))
    return out.select("src", "dst")


register("stream_dedup_edges", streamed_dedup, "select distinct user_id as src, user_id % 7 as dst from events")


def streamed_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows that the watermark has closed."""
    return alerts.drain(alerts.edge_rate(_event_stream(spark, sf_dir), "1 day", key="src"), _new_dir(spark), _new_dir(spark))


register("stream_edge_rate", streamed_rate)


def queries() -> dict[str, Query]:
    return {name: q for name, (q, _) in REGISTERED.items()}


def oracles() -> dict[str, str]:
    return {name: sql for name, (_, sql) in REGISTERED.items() if sql}


