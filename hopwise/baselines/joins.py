"""Join-growth search: a path of L hops is a pattern of L edges, bound one vertex at a time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.bounds import checked_queries, largest_k


def join_growth_paths(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """One plan for all lengths: a chain of self-joins whose prefixes the lengths share; a prefix that
    reaches t is a result and is not bound further. Nothing is pruned towards t."""
    q = checked_queries(queries).where("s <> t")
    prefix = q.select("query_id", "t", "k", F.array("s").alias("bound"), F.col("s").alias("v0"))
    out = None
    for length in range(1, largest_k(q) + 1):
        e = edges.select(F.col("src").alias(f"v{length - 1}"), F.col("dst").alias(f"v{length}"))
        joined = prefix.where(F.col("k") >= length).join(e, f"v{length - 1}").where(~F.array_contains("bound", F.col(f"v{length}")))
        grown = joined.select("query_id", "t", "k", F.array_append("bound", F.col(f"v{length}")).alias("bound"), f"v{length}")
        found = grown.where(F.col(f"v{length}") == F.col("t")).select("query_id", F.lit(length).alias("hops"), F.col("bound").alias("path"))
        out = found if out is None else out.unionByName(found)
        prefix = grown.where(F.col(f"v{length}") != F.col("t"))
    return out
