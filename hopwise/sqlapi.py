"""SQL surface: a table function over reduced edges, and views of methods' results."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.bounds import checked_queries, reduce_graph
from .storage import stored


class HopPaths:
    """Rows of one query (PARTITION BY query_id): query_id, s, t, k, src, dst. Yields its paths."""

    def __init__(self) -> None:
        self.adj: dict[int, list[int]] = {}
        self.query = None

    def eval(self, row) -> Iterator[tuple]:
        self.query = (row["query_id"], row["s"], row["t"], row["k"])
        self.adj.setdefault(row["src"], []).append(row["dst"])
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        from .plans.engines import ENGINES, Job

        if self.query is None:
            return
        query, s, t, k = self.query
        job = Job({v: sorted(h) for v, h in self.adj.items()}, s, {t}, k, options={"width": 10_000})
        for found in ENGINES["guided"](job):
            for p in found:
                yield query, len(p) - 1, list(p)


def register(spark: SparkSession) -> None:
    """SELECT * FROM hop_paths(TABLE(work) PARTITION BY query_id)"""
    spark.udtf.register("hop_paths", F.udtf(HopPaths, returnType="query_id bigint, hops int, path array<bigint>"))


def work_table(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """What hop_paths() takes: each query's reduced edges beside the query."""
    q = checked_queries(queries)
    return stored(reduce_graph(edges, q), "sql-work").join(q, "query_id").select("query_id", "s", "t", "k", "src", "dst")


def hop_paths_sql(edges: DataFrame, queries: DataFrame) -> DataFrame:
    spark = edges.sparkSession
    register(spark)
    work_table(edges, queries).createOrReplaceTempView("hopwise_work")
    return spark.sql("select * from hop_paths(table(hopwise_work) partition by query_id)")
