"""Choosing method and mode from sizes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..measures import suggest_width
from ..operators.bounds import largest_k

#: Bytes of adjacency that one reduced edge takes in a task.
EDGE_BYTES = 60
#: Bytes of a tree node with its floors.
NODE_BYTES = 500.0


@dataclass
class Choice:
    method: str
    mode: str
    width: int


def choose(reduced: DataFrame, queries: DataFrame, task_bytes: int = 2 << 30, first_only: bool = False) -> Choice:
    """Resident while the largest query's reduced graph fits half of a task's memory, else paged;
    two-sided, which is resident, from four hops on unless only first results count."""
    k = largest_k(queries)
    most = reduced.groupBy("query_id").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("n")).first()["n"]
    graph = most * EDGE_BYTES
    mode = "resident" if graph <= task_bytes / 2 else "paged"
    width = min(10_000, suggest_width(task_bytes, graph if mode == "resident" else graph * 0.3, max(1, k), NODE_BYTES))
    return Choice("guided" if first_only or k <= 3 or mode == "paged" else "two_sided", mode, width)
