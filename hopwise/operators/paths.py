"""Operators on result sets <query_id, hops, path>."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.paths import path_edges, path_text


def as_text(paths: DataFrame) -> DataFrame:
    """The form in which results are compared: <query_id, hops, path> with the path as text."""
    return paths.select("query_id", F.col("hops").cast("int").alias("hops"), path_text(F.col("path")).alias("path"))


def path_counts(paths: DataFrame) -> DataFrame:
    return paths.groupBy("query_id", "hops").agg(F.count("*").alias("n"))


def paths_between_hops(paths: DataFrame, low: int, high: int) -> DataFrame:
    return paths.where(F.col("hops").between(low, high))


def paths_via(paths: DataFrame, v: int) -> DataFrame:
    return paths.where(F.array_contains("path", F.lit(v).cast("bigint")))


def paths_avoiding(paths: DataFrame, v: int) -> DataFrame:
    return paths.where(~F.array_contains("path", F.lit(v).cast("bigint")))


def vertex_on_paths(paths: DataFrame) -> DataFrame:
    return paths.select("query_id", F.explode("path").alias("vid")).groupBy("query_id", "vid").agg(F.count("*").alias("n"))


def edge_usage(paths: DataFrame) -> DataFrame:
    each = paths.select("query_id", F.explode(path_edges(F.col("path"))).alias("e"))
    return each.groupBy("query_id", F.col("e.src").alias("src"), F.col("e.dst").alias("dst")).agg(F.count("*").alias("n"))


def shortest_hops(paths: DataFrame) -> DataFrame:
    """Least hops per query and, of its shortest paths, the first by text."""
    p = as_text(paths)
    return p.groupBy("query_id").agg(F.min("hops").alias("hops"), F.min_by("path", F.struct("hops", "path")).alias("path"))


def top_paths(paths: DataFrame, n: int) -> DataFrame:
    """The n shortest of each query, ties by text."""
    p = as_text(paths)
    place = F.row_number().over(W.partitionBy("query_id").orderBy("hops", "path"))
    return p.withColumn("place", place).where(F.col("place") <= n)


def rank_paths(paths: DataFrame) -> DataFrame:
    w = W.partitionBy("query_id").orderBy("hops")
    return as_text(paths).withColumns({"rank": F.rank().over(w), "dense": F.dense_rank().over(w), "share": F.round(F.percent_rank().over(w), 6)})


def even_shards(units: DataFrame, n: int) -> DataFrame:
    """Units <query_id, unit, size> dealt to n shards of nearly equal number, by size."""
    return units.withColumn("shard", F.ntile(n).over(W.partitionBy("query_id").orderBy(F.desc("size"), "unit")))


def mirror_paths(paths: DataFrame) -> DataFrame:
    return paths.select("query_id", "hops", F.reverse("path").alias("path"))


def collect_rounds(rounds: list[DataFrame]) -> DataFrame:
    out = rounds[0]
    for r in rounds[1:]:
        out = out.unionByName(r)
    return out


def diff_paths(found: DataFrame, wanted: DataFrame) -> DataFrame:
    """One row: missing, extra and duplicate paths of found against wanted."""
    a, b = as_text(found), as_text(wanted)
    n = lambda df, name: df.agg(F.count("*").alias(name))
    twice = a.groupBy(*a.columns).agg(F.count("*").alias("c")).where("c > 1")
    parts = [n(b.exceptAll(a), "n").select(F.lit("missing").alias("kind"), "n"), n(a.exceptAll(b.select(*a.columns)), "n").select(F.lit("extra").alias("kind"), "n"), n(twice, "n").select(F.lit("duplicate").alias("kind"), "n")]
    return collect_rounds(parts)


def result_decades(counts: DataFrame) -> DataFrame:
    """<query_id, n, decade>: 0 for no result, else one more than the power of ten below n."""
    return counts.withColumn("decade", F.when(F.col("n") == 0, 0).otherwise(F.length(F.col("n").cast("string"))).cast("int"))


def diff_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """Counts per query of two result sets side by side, zero where one has none."""
    x = a.groupBy("query_id").agg(F.count("*").alias("n_a"))
    y = b.groupBy("query_id").agg(F.count("*").alias("n_b"))
    return x.join(y, "query_id", "full").na.fill(0, ["n_a", "n_b"])
