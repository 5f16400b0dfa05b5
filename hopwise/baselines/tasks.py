"""Depth-first methods, run in tasks on the graph of their query.

Those that know no distances get all of the graph that k hops from s can read, unless
reduce=True asks for the ablation on the reduced one; the barrier methods prune by
distances themselves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.bounds import checked_queries
from ..plans.guided import prepared
from ..plans.resident import paths_of, run_engine


def _run(edges: DataFrame, queries: DataFrame, engine: str, shards: int, static: bool, reduce: bool, **options) -> DataFrame:
    q = checked_queries(queries)
    return paths_of(run_engine(prepared(edges, q, reduce), q, engine, shards, static=static and reduce, **options))


def plain_dfs_paths(edges: DataFrame, queries: DataFrame, shards: int = 1, reduce: bool = False) -> DataFrame:
    return _run(edges, queries, "plain_dfs", shards, False, reduce)


def replay_dfs_paths(edges: DataFrame, queries: DataFrame, shards: int = 4, reduce: bool = False) -> DataFrame:
    return _run(edges, queries, "replay_dfs", shards, False, reduce)


def verified_dfs_paths(edges: DataFrame, queries: DataFrame, check: str = "every", reduce: bool = False) -> DataFrame:
    return _run(edges, queries, "verified_dfs", 1, False, reduce, check=check)


def barrier_dfs_paths(edges: DataFrame, queries: DataFrame, reduce: bool = True) -> DataFrame:
    return _run(edges, queries, "barrier_dfs", 1, False, reduce)


def barrier_join_paths(edges: DataFrame, queries: DataFrame, reduce: bool = True) -> DataFrame:
    return _run(edges, queries, "barrier_join", 1, False, reduce)
