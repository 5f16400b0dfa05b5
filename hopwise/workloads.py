"""Query sets for the experiments, by digest order so that SQL can make the same."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .operators.bounds import two_balls


def anchor_query(edges: DataFrame, k: int) -> DataFrame:
    """One query: from the smallest vertex to the largest."""
    v = edges.agg(F.least(F.min("src"), F.min("dst")).alias("s"), F.greatest(F.max("src"), F.max("dst")).alias("t"))
    return v.select(F.lit(0).cast("bigint").alias("query_id"), "s", "t", F.lit(k).alias("k"))


def edge_digest() -> Column:
    return F.md5(F.concat(F.col("src").cast("string"), F.lit(">"), F.col("dst").cast("string")).cast("binary"))


def walked_queries(edges: DataFrame, n: int, k: int) -> DataFrame:
    """n queries whose t lies within k hops of s: s by digest, t where a walk of k hops ends that goes on
    to the neighbour of the least digest, or stays where there is none. Walks back to s are left out."""
    digest = lambda *c: F.md5(F.concat_ws(":", *(x.cast("string") for x in c)).cast("binary"))
    s = edges.select("src").distinct().orderBy(digest(F.col("src")), "src").limit(n)
    first = (F.row_number().over(W.orderBy(digest(F.col("src")), "src")) - 1).cast("bigint")  # n rows
    at = s.select(first.alias("query_id"), F.col("src").alias("s"), F.col("src").alias("v"))
    for _ in range(k):
        step = at.join(edges, F.col("v") == F.col("src"), "left")
        on = F.min_by("dst", F.when(F.col("dst").isNotNull(), digest(F.col("query_id"), F.col("dst"))))
        at = step.groupBy("query_id", "s").agg(F.coalesce(on, F.min("v")).alias("v"))
    return at.where("s <> v").select("query_id", "s", F.col("v").alias("t"), F.lit(k).alias("k"))


def walked_sql(n: int, k: int) -> str:
    at = f"select row_number() over (order by md5(src::varchar), src) - 1 as query_id, src as s, src as v from (select distinct src from g) qualify query_id < {n}"
    for _ in range(k):
        at = f"select query_id, s, coalesce(arg_min(dst, md5(query_id::varchar || ':' || dst::varchar)) filter (dst is not null), min(v)) as v from ({at}) left join g on g.src = v group by query_id, s"
    return f"select query_id, s, v as t, {k} as k from ({at}) where s <> v"


def closing_edges(edges: DataFrame, n: int) -> DataFrame:
    """<edge_id, src, dst>: the n first edges in digest order, as new transactions."""
    first = edges.withColumn("h", edge_digest()).orderBy("h", "src", "dst").limit(n)
    return first.select((F.row_number().over(W.orderBy("h", "src", "dst")) - 1).cast("bigint").alias("edge_id"), "src", "dst")


def sample_queries(edges: DataFrame, n: int, k: int, seed: int = 1) -> DataFrame:
    """n pairs of which t lies within k hops of s: sources by digest, for each a target of its ball by
    digest. The balls of the sources are searched together."""
    salt = lambda c: F.md5(F.concat(F.lit(f"{seed}:"), c.cast("string")).cast("binary"))
    s = edges.select("src").distinct().orderBy(salt(F.col("src")), "src").limit(n)
    q = s.select((F.row_number().over(W.orderBy(salt(F.col("src")), "src")) - 1).cast("bigint").alias("query_id"), F.col("src").alias("s"))
    # Free growth to k hops: a query of 2k hops towards nothing.
    wide = q.select("query_id", "s", F.lit(-1).cast("bigint").alias("t"), F.lit(2 * k).alias("k"))
    ball, _ = two_balls(edges, wide, whole=False)
    pick = ball.where("d > 0").groupBy("query_id").agg(F.min_by("vid", F.struct(salt(F.col("vid")), "vid")).alias("t"))
    return q.join(pick, "query_id").select("query_id", "s", "t", F.lit(k).alias("k"))


ANCHOR_SQL = "select 0::bigint as query_id, least(min(src), min(dst)) as s, greatest(max(src), max(dst)) as t, {k} as k from g"
ORDERED_SQL = "select row_number() over (order by md5(src::varchar || '>' || dst::varchar), src, dst) - 1 as query_id, src, dst from g"
