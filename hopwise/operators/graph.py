"""Graphs as DataFrames: edges <src, dst>, adjacency <vid, chunk, nbrs>."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.paths import md5_mod


def clean_edges(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Distinct loop-free pairs of ids; rows with a null end are left out."""
    e = df.select(F.col(src).cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst"))
    return e.where("src <> dst").distinct()


def reverse_graph(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def where_edges(edges: DataFrame, condition: Column | str) -> DataFrame:
    return edges.where(condition)


def allow_labels(edges: DataFrame, labels: list[str]) -> DataFrame:
    return edges.where(F.col("label").isin(labels))


def keep_vertices(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    v = vertices.select(vertices.columns[0]).toDF("v")
    return edges.join(v, F.col("src") == F.col("v"), "left_semi").join(v, F.col("dst") == F.col("v"), "left_semi")


def drop_vertices(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    v = vertices.select(vertices.columns[0]).toDF("v")
    return edges.join(v, F.col("src") == F.col("v"), "left_anti").join(v, F.col("dst") == F.col("v"), "left_anti")


def degrees(edges: DataFrame) -> DataFrame:
    out = edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("deg_out"))
    into = edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("deg_in"))
    return out.join(into, "vid", "full").na.fill(0, ["deg_out", "deg_in"])


def graph_stats(edges: DataFrame) -> DataFrame:
    """One row: vertices, edges, largest out-degree, mean out-degree and mean total degree."""
    return degrees(edges).agg(
        F.count("*").alias("vertices"), F.sum("deg_out").alias("edges"), F.max("deg_out").alias("d_max"),
        F.round(F.sum("deg_out") / F.count("*"), 6).alias("d_out_avg"), F.round(F.sum(F.col("deg_out") + F.col("deg_in")) / F.count("*"), 6).alias("d_total_avg"),
    )


def approx_vertices(edges: DataFrame, rsd: float = 0.02) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.approx_count_distinct("v", rsd).alias("vertices"))


def adjacency(edges: DataFrame, chunk: int = 65_536) -> DataFrame:
    """Sorted neighbour lists, those of hubs cut into chunks so that no row is unbounded."""
    place = F.row_number().over(W.partitionBy("src").orderBy("dst")) - 1
    cut = edges.select("src", "dst", F.floor(place / chunk).cast("int").alias("chunk"))
    return cut.groupBy(F.col("src").alias("vid"), "chunk").agg(F.sort_array(F.collect_list("dst")).alias("nbrs"))


def top_hubs(edges: DataFrame, n: int) -> DataFrame:
    """The n vertices of largest total degree; the smaller id goes first among equals."""
    total = edges.select(F.explode(F.array("src", "dst")).alias("vid")).groupBy("vid").agg(F.count("*").alias("degree"))
    return total.orderBy(F.desc("degree"), "vid").limit(n)


def partition_of(scheme: str, parts: int) -> Column:
    """Where an edge is kept: by its source, by both ends on a square grid, or by source range blocks."""
    if scheme == "hash":
        return md5_mod(F.col("src").cast("string"), parts).cast("int")
    if scheme == "edge2d":
        side = max(1, int(parts**0.5))
        end = lambda c: md5_mod(F.col(c).cast("string"), side)
        return (end("src") * side + end("dst")).cast("int")
    raise ValueError(f"no expression for scheme {scheme!r}")


def with_part(edges: DataFrame, scheme: str, parts: int, hub: int = 100) -> DataFrame:
    """edges with their `part`. "hybrid": by the source, but the edges of a source of more than `hub`
    out-edges by their heads, so that no part holds a hub's whole list."""
    if scheme != "hybrid":
        return edges.withColumn("part", partition_of(scheme, parts))
    hubs = edges.groupBy("src").agg(F.count("*").alias("n")).where(F.col("n") > hub).select("src", F.lit(True).alias("is_hub"))
    end = F.when(F.col("is_hub"), F.col("dst")).otherwise(F.col("src"))
    return edges.join(hubs, "src", "left").select(*edges.columns, md5_mod(end.cast("string"), parts).cast("int").alias("part"))


def partition_graph(edges: DataFrame, scheme: str = "hash", parts: int = 64) -> DataFrame:
    """edges dealt out by a scheme; the search methods give the same results under each."""
    if scheme == "range":
        return edges.repartitionByRange(parts, "src")
    return with_part(edges, scheme, parts).repartition(parts, "part")


def partition_sizes(edges: DataFrame, scheme: str = "hash", parts: int = 64, hub: int = 100) -> DataFrame:
    return with_part(edges, scheme, parts, hub).groupBy("part").agg(F.count("*").alias("edges"))


def neighbours_lateral(queries: DataFrame, edges: DataFrame, m: int) -> DataFrame:
    """For each query the first m out-neighbours of its source."""
    spark = queries.sparkSession
    queries.select("query_id", "s").createOrReplaceTempView("hopwise_lateral_q")
    edges.createOrReplaceTempView("hopwise_lateral_e")
    ranked = spark.sql("select src, dst, row_number() over (partition by src order by dst) as place from hopwise_lateral_e")
    ranked.where(F.col("place") <= m).createOrReplaceTempView("hopwise_lateral_r")
    return spark.sql("select q.query_id, n.dst from hopwise_lateral_q q join lateral (select dst from hopwise_lateral_r r where r.src = q.s) n")


def increasing_edges(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of edges <src, dst, ts> that meet and of which the second is later."""
    x, y = a.alias("x"), b.alias("y")
    return x.join(y, (F.col("x.dst") == F.col("y.src")) & (F.col("y.ts") > F.col("x.ts"))).select(
        F.col("x.src").alias("a"), F.col("x.dst").alias("b"), F.col("y.dst").alias("c"), F.col("x.ts").alias("first_ts"), F.col("y.ts").alias("second_ts")
    )


def temporal_cycles_range_join(edges: DataFrame, seconds: int) -> DataFrame:
    """Two-edge cycles that close within some seconds; time buckets keep the join an equi-join."""
    e = edges.select("src", "dst", F.col("ts").cast("timestamp").cast("bigint").alias("at"))
    x = e.withColumn("bucket", F.explode(F.array(F.floor(F.col("at") / seconds), F.floor(F.col("at") / seconds) + 1))).alias("x")
    y = e.withColumn("bucket", F.floor(F.col("at") / seconds)).alias("y")
    near = (F.col("y.at") > F.col("x.at")) & (F.col("y.at") <= F.col("x.at") + seconds)
    return x.join(y, (F.col("x.dst") == F.col("y.src")) & (F.col("x.src") == F.col("y.dst")) & (F.col("x.bucket") == F.col("y.bucket")) & near).select(
        F.col("x.src").alias("a"), F.col("x.dst").alias("b"), F.col("x.at").alias("out_at"), F.col("y.at").alias("back_at")
    )


def last_handoff_asof(alerts: DataFrame, edges: DataFrame) -> DataFrame:
    """For each alert <alert_id, vid, ts> the last edge out of vid before it: an as-of join by one window."""
    a = alerts.select("alert_id", F.col("vid"), "ts", F.lit(None).cast("bigint").alias("dst"), F.lit(0).alias("side"))
    e = edges.select(F.lit(None).cast(alerts.schema["alert_id"].dataType).alias("alert_id"), F.col("src").alias("vid"), "ts", "dst", F.lit(1).alias("side"))
    before = W.partitionBy("vid").orderBy("ts", "side", "dst").rowsBetween(W.unboundedPreceding, -1)
    both = a.unionByName(e).withColumn("last_dst", F.last("dst", ignorenulls=True).over(before))
    return both.where("side = 0").select("alert_id", "vid", "last_dst")


def recent_edges(events: DataFrame, seconds: int) -> DataFrame:
    """For each event how many of its user's events the last seconds hold, itself included."""
    w = W.partitionBy("user_id").orderBy(F.col("ts").cast("timestamp").cast("bigint")).rangeBetween(-seconds, 0)
    return events.select("event_id", "user_id", F.count("*").over(w).alias("recent"))
