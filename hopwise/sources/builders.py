"""Graphs built from the given tables, each with the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.paths import page_hrefs
from ..operators.graph import clean_edges


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _flow(spark: SparkSession, sf_dir: str, vertex: str, least_quantity: float | None = None) -> DataFrame:
    """Consecutive vertices of an order's lines; the line number alone does not order them."""
    li = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity")
    if least_quantity is not None:
        li = li.where(F.col("l_quantity") >= least_quantity)
    order = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    return clean_edges(li.select(F.col(vertex).alias("src"), F.lead(vertex).over(order).alias("dst")))


def part_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _flow(spark, sf_dir, "l_partkey")


def part_flow_bulk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _flow(spark, sf_dir, "l_partkey", 30)


def supplier_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _flow(spark, sf_dir, "l_suppkey")


def _trade(spark: SparkSession, sf_dir: str, urgent: bool) -> DataFrame:
    o = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    li = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_returnflag", "l_quantity")
    if urgent:
        o, li = o.where("o_orderpriority = '1-URGENT'"), li.where("l_quantity >= 40")
    both = o.join(li, o["o_orderkey"] == li["l_orderkey"])
    back = F.col("l_returnflag") == "R"
    buyer, seller = F.col("o_custkey") * 2, F.col("l_suppkey") * 2 + 1
    return clean_edges(both.select(F.when(back, seller).otherwise(buyer).alias("src"), F.when(back, buyer).otherwise(seller).alias("dst")))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trade(spark, sf_dir, False)


def trade_urgent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trade(spark, sf_dir, True)


def handoffs(events: DataFrame) -> DataFrame:
    """Each event's user to the next event's user, with the later time; all of one stream's order.

    The order is global, so the window runs over time ranges: a range's last event meets the
    next range's first through a small table of edges between ranges.
    """
    e = events.select("user_id", "ts", "event_id")
    by_hour = e.withColumn("hour", F.date_trunc("hour", "ts"))
    inside = W.partitionBy("hour").orderBy("ts", "event_id")
    pairs = by_hour.select("hour", F.col("user_id").alias("src"), F.lead("user_id").over(inside).alias("dst"), F.lead("ts").over(inside).alias("ts"))
    ends = by_hour.groupBy("hour").agg(
        F.max_by("user_id", F.struct("ts", "event_id")).alias("last_user"), F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"), F.min("ts").alias("first_ts")
    )
    # One row per hour: small enough for a window without partitions.
    bridge = ends.select("hour", F.col("last_user").alias("src"), F.lead("first_user").over(W.orderBy("hour")).alias("dst"), F.lead("first_ts").over(W.orderBy("hour")).alias("ts"))
    return pairs.where("dst is not null").unionByName(bridge.where("dst is not null")).select("src", "dst", "ts")


def user_handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean_edges(handoffs(read_table(spark, sf_dir, "events")))


def user_handoff_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean_edges(handoffs(read_table(spark, sf_dir, "events").where("event_type = 'error'")))


def page_links(pages: DataFrame) -> DataFrame:
    """page_id and each link target in its html."""
    return pages.select("page_id", F.explode(page_hrefs(F.col("html"))).alias("href"))


def page_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and link targets, both ways; a page is 2 * page_id, a target 2 * rank + 1 by name."""
    links = page_links(read_table(spark, sf_dir, "pages")).distinct()
    names = links.select("href").distinct()
    # A rank needs a global order; target names are few beside pages.
    ranked = names.withColumn("rank", F.row_number().over(W.orderBy("href")) - 1)
    both = links.join(ranked, "href").select((F.col("page_id") * 2).alias("p"), (F.col("rank") * 2 + 1).alias("h"))
    return clean_edges(both.select(F.col("p").alias("src"), F.col("h").alias("dst")).union(both.select("h", "p")))


#: Entity kinds of the labelled graph: an id is 8 * key + kind.
KINDS = {"customer": 0, "supplier": 1, "part": 2, "order": 3, "nation": 4, "region": 5}


def entity_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled edges <src, dst, label> between customers, suppliers, parts, orders, nations and regions."""
    at = lambda c, kind: (F.col(c).cast("bigint") * 8 + KINDS[kind])
    t = lambda name: read_table(spark, sf_dir, name)
    li = t("lineitem").where("l_quantity >= 49").select("l_orderkey", "l_partkey", "l_suppkey")
    edge = lambda df, a, ka, b, kb, label: df.select(at(a, ka).alias("src"), at(b, kb).alias("dst"), F.lit(label).alias("label"))
    parts = [
        edge(t("customer"), "c_custkey", "customer", "c_nationkey", "nation", "lives_in"),
        edge(t("supplier"), "s_suppkey", "supplier", "s_nationkey", "nation", "based_in"),
        edge(t("nation"), "n_nationkey", "nation", "n_regionkey", "region", "part_of"),
        edge(li, "l_partkey", "part", "l_suppkey", "supplier", "sold_by"),
        edge(li, "l_suppkey", "supplier", "l_partkey", "part", "sells"),
        edge(li, "l_orderkey", "order", "l_partkey", "part", "contains"),
        edge(t("orders"), "o_custkey", "customer", "o_orderkey", "order", "placed"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.distinct()


def _nearest(m: int) -> Callable[[pa.Table], pa.Table]:
    """For one pair of blocks, the m nearest data vectors of each query vector."""

    def run(t: pa.Table) -> pa.Table:
        ids = t.column("vec_id").to_numpy()
        v = np.array(t.column("embedding").to_pylist(), np.float64).reshape(len(ids), -1)
        size = np.sqrt((v * v).sum(1, keepdims=True))
        v = np.divide(v, size, out=np.zeros_like(v), where=size > 0)
        asks = t.column("asks").to_numpy(zero_copy_only=False)
        q_ids, q, d_ids, d = ids[asks], v[asks], ids[~asks], v[~asks]
        order = np.argsort(d_ids, kind="stable")
        d_ids, first = np.unique(d_ids[order], return_index=True)
        d = d[order]
        out: list[list[np.ndarray]] = [[np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]]
        for at in range(0, len(q_ids) if len(d_ids) else 0, 512):
            # Rounded, so that equal vectors tie wherever they stand; rows that repeat an id count as their nearest.
            far = np.minimum.reduceat(-np.round(q[at : at + 512] @ d.T, 12), first, axis=1)
            far[q_ids[at : at + 512, None] == d_ids] = np.inf
            row, col = np.nonzero((far <= np.partition(far, m - 1, 1)[:, m - 1 : m] if len(d_ids) > m else True) & (far < np.inf))
            best = np.lexsort((col, far[row, col], row))
            row, col = row[best], col[best]
            keep = np.arange(len(row)) - np.searchsorted(row, row) < m
            row, col = row[keep], col[keep]
            for have, more in zip(out, (q_ids[at + row], d_ids[col], -far[row, col])):
                have.append(more)
        return pa.table([np.concatenate(x) for x in out], ["src", "dst", "cos"])

    return run


def vector_knn(embeddings: DataFrame, m: int = 5, block_rows: int = 4096) -> DataFrame:
    """Each vector to its m nearest by cosine among all others, ties by id: blocks of vectors are
    compared pair by pair, so a task holds two blocks and the comparisons grow with the square."""
    e = embeddings.select(F.col("vec_id").cast("bigint").alias("vec_id"), "embedding").where("vec_id is not null and embedding is not null")
    blocks = max(1, -(-e.count() // block_rows))
    e = e.withColumn("x", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).withColumn("y", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    both = e.withColumn("asks", F.lit(True)).unionByName(e.select("vec_id", "embedding", F.col("y").alias("x"), F.col("x").alias("y"), F.lit(False).alias("asks")))
    near = both.groupBy("x", "y").applyInArrow(_nearest(m), "src bigint, dst bigint, cos double").groupBy("src", "dst").agg(F.max("cos").alias("cos"))
    rank = F.row_number().over(W.partitionBy("src").orderBy(F.desc("cos"), "dst"))
    return clean_edges(near.withColumn("place", rank).where(F.col("place") <= m))


FLOW_SQL = """select distinct src, dst from (select {vertex} as src, lead({vertex}) over (partition by l_orderkey
 order by l_linenumber, l_partkey, l_suppkey, l_extendedprice) as dst from lineitem {where}) where dst is not null and src <> dst"""
TRADE_SQL = """select distinct case when l_returnflag = 'R' then 2 * l_suppkey + 1 else 2 * o_custkey end as src,
 case when l_returnflag = 'R' then 2 * o_custkey else 2 * l_suppkey + 1 end as dst
 from orders join lineitem on o_orderkey = l_orderkey {where}"""
HANDOFF_SQL = "select distinct src, dst from (select user_id as src, lead(user_id) over (order by ts, event_id) as dst from events {where}) where dst is not null and src <> dst"
PAGE_SQL = """select distinct src, dst from (with links as (select distinct page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as href from pages),
 names as (select href, row_number() over (order by href) - 1 as rank from (select distinct href from links)),
 both_ends as (select 2 * page_id as p, 2 * rank + 1 as h from links join names using (href))
 select p as src, h as dst from both_ends union all select h, p from both_ends)"""
ENTITY_SQL = """select distinct src, dst, label from (
 select 8 * c_custkey::bigint + 0 as src, 8 * c_nationkey::bigint + 4 as dst, 'lives_in' as label from customer
 union all select 8 * s_suppkey::bigint + 1, 8 * s_nationkey::bigint + 4, 'based_in' from supplier
 union all select 8 * n_nationkey::bigint + 4, 8 * n_regionkey::bigint + 5, 'part_of' from nation
 union all select 8 * l_partkey + 2, 8 * l_suppkey + 1, 'sold_by' from lineitem where l_quantity >= 49
 union all select 8 * l_suppkey + 1, 8 * l_partkey + 2, 'sells' from lineitem where l_quantity >= 49
 union all select 8 * l_orderkey + 3, 8 * l_partkey + 2, 'contains' from lineitem where l_quantity >= 49
 union all select 8 * o_custkey + 0, 8 * o_orderkey + 3, 'placed' from orders)"""

#: Name: builder and SQL twin.
GRAPHS = {
    "part_flow": (part_flow, FLOW_SQL.format(vertex="l_partkey", where="")),
    "part_flow_bulk": (part_flow_bulk, FLOW_SQL.format(vertex="l_partkey", where="where l_quantity >= 30")),
    "supplier_flow": (supplier_flow, FLOW_SQL.format(vertex="l_suppkey", where="")),
    "trade": (trade, TRADE_SQL.format(where="")),
    "trade_urgent": (trade_urgent, TRADE_SQL.format(where="where o_orderpriority = '1-URGENT' and l_quantity >= 40")),
    "user_handoff": (user_handoff, HANDOFF_SQL.format(where="")),
    "user_handoff_error": (user_handoff_error, HANDOFF_SQL.format(where="where event_type = 'error'")),
    "page_paths": (page_paths, PAGE_SQL),
}
