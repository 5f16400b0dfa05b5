"""The methods that guided search is compared with; all return <query_id, hops, path>."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame


def methods() -> dict[str, Callable[..., DataFrame]]:
    from . import frontier, hubs, joins, tasks

    return {
        "level_sync": frontier.level_sync_paths,
        "level_sync_sql": frontier.level_sync_recursive_sql,
        "direction_switch": frontier.direction_switch_paths,
        "queue_tuned": frontier.queue_tuned_paths,
        "shared_frontier": frontier.shared_frontier_paths,
        "bounded_level_sync": frontier.bounded_level_sync_paths,
        "hub_index": hubs.hub_index_paths,
        "join_growth": joins.join_growth_paths,
        "replay_dfs": tasks.replay_dfs_paths,
        "verified_dfs": tasks.verified_dfs_paths,
        "barrier_dfs": tasks.barrier_dfs_paths,
        "barrier_join": tasks.barrier_join_paths,
        "plain_dfs": tasks.plain_dfs_paths,
    }
