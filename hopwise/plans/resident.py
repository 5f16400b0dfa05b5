"""Resident mode: a task holds the reduced graph of its query and runs the whole search.

Rows of one (query, shard) come sorted through mapInArrow; the adjacency is built from
them, the engine runs, and its paths leave in Arrow batches while it runs, so neither
the paths nor other queries' graphs are held.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROWS = "query_id long, shard int, kind string, hops int, path array<long>, counter string, value long"
_ARROW = pa.schema([("query_id", pa.int64()), ("shard", pa.int32()), ("kind", pa.string()), ("hops", pa.int32()), ("path", pa.list_(pa.int64())), ("counter", pa.string()), ("value", pa.int64())])
#: Paths in one Arrow batch.
BATCH = 5_000


def path_batch(query: int, shard: int, paths: list[tuple[int, ...]]) -> pa.RecordBatch:
    n = len(paths)
    return pa.RecordBatch.from_arrays(
        [pa.array([query] * n, pa.int64()), pa.array([shard] * n, pa.int32()), pa.array(["path"] * n), pa.array([len(p) - 1 for p in paths], pa.int32()), pa.array(paths, pa.list_(pa.int64())), pa.nulls(n, pa.string()), pa.nulls(n, pa.int64())], schema=_ARROW
    )


def count_batch(query: int, shard: int, counts: dict[str, int]) -> pa.RecordBatch:
    n = len(counts)
    return pa.RecordBatch.from_arrays(
        [pa.array([query] * n, pa.int64()), pa.array([shard] * n, pa.int32()), pa.array(["count"] * n), pa.nulls(n, pa.int32()), pa.nulls(n, pa.list_(pa.int64())), pa.array(list(counts)), pa.array(list(counts.values()), pa.int64())], schema=_ARROW
    )


def groups(batches: Iterator[pa.RecordBatch], keys: tuple[str, ...] = ("query_id", "shard")) -> Iterator[pa.Table]:
    """The rows of each group of a sorted partition; only one group is held."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in keys]
        new = np.zeros(batch.num_rows, bool)
        for c in cols:
            new[1:] |= c[1:] != c[:-1]
        cuts = [0, *np.flatnonzero(new).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            key = tuple(c[a] for c in cols)
            if held and key != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(a, b - a))
            last = key
    if held:
        yield pa.Table.from_batches(held)


def adjacency_of(t: pa.Table) -> tuple[dict[int, list[int]], dict[int, int]]:
    """Neighbour lists and floors of rows sorted by (src, dst)."""
    if not t.num_rows:
        return {}, {}
    src, dst, dt = (t.column(c).to_numpy() for c in ("src", "dst", "dt"))
    cuts = np.flatnonzero(np.diff(src)) + 1
    starts = [0, *cuts.tolist()]
    heads = dst.tolist()
    adj = {int(src[a]): heads[a:b] for a, b in zip(starts, [*cuts.tolist(), len(heads)])}
    return adj, dict(zip(heads, dt.tolist()))


#: Tasks that the (query, shard) pairs of a batch are dealt to, at most.
MOST_TASKS = 20_000
#: Shards of a query, where their number is not given.
MOST_SHARDS = 16


def run_engine(reduced: DataFrame, queries: DataFrame, engine: str, shards: int | None = 1, static: bool = True, targets: DataFrame | None = None, **options) -> DataFrame:
    """ROWS of an engine over <query_id, src, dst, dt>; `targets` <query_id, vid> replaces t.
    shards=None: as many as fill the cores."""
    q = queries.select("query_id", "s", "t", "k")
    n = max(1, q.count())
    shards = shards or min(MOST_SHARDS, max(1, -(-q.sparkSession.sparkContext.defaultParallelism // n)))
    work = reduced.join(q, "query_id").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))
    cols = ["query_id", "shard", "s", "t", "k", "src", "dst", "dt"]
    if targets is not None:
        # Targets travel as rows of their own, marked by dt = -1.
        marks = targets.select("query_id", F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit(-1).alias("dt")).join(q, "query_id").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))
        work = work.select(*cols).unionByName(marks.select(*cols))

    many = targets is not None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from .engines import ENGINES, Job

        for t in groups(batches):
            query, shard, s, end, k = (t.column(c)[0].as_py() for c in ("query_id", "shard", "s", "t", "k"))
            marked = {end}
            if many:
                dt = t.column("dt").to_numpy()
                marked = set(t.filter(pa.array(dt < 0)).column("src").to_pylist())
                t = t.filter(pa.array(dt >= 0))
                if not t.num_rows or not marked:
                    continue
            adj, floors = adjacency_of(t)
            job = Job(adj, s, marked, k, shard, shards, floors if static else None, options)
            ready: list[tuple[int, ...]] = []
            for found in ENGINES[engine](job):
                ready += found
                while len(ready) >= BATCH:
                    yield path_batch(query, shard, ready[:BATCH])
                    ready = ready[BATCH:]
            if ready:
                yield path_batch(query, shard, ready)
            if job.counts:
                yield count_batch(query, shard, job.counts)

    # A number of its own: by their bytes these partitions look small, but a task's work is its search.
    dealt = work.select(*cols).repartition(min(MOST_TASKS, 2 * n * shards), "query_id", "shard").sortWithinPartitions("query_id", "shard", "src", "dst")
    return dealt.mapInArrow(run, ROWS)


def paths_of(rows: DataFrame) -> DataFrame:
    return rows.where("kind = 'path'").select("query_id", "hops", "path")


def counts_of(rows: DataFrame) -> DataFrame:
    """<query_id, shard, counter, value>"""
    return rows.where("kind = 'count'").select("query_id", "shard", "counter", "value")
