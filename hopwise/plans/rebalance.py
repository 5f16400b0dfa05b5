"""Guided search in time slices, with waiting sub-trees handed over between them.

Spark's tasks do not talk, so a shard works for a number of edge probes and returns its
tree. Where fewer shards live than there is room for, or one waits on far more than the
mean, a shard that is not done splits off half of its parked roots; they become a shard
of their own, without floors and with a number never used before, in the next slice. A
slice's paths are written once. Slices go on until no tree is left, running or held.

Which shards give is the choice of victims: all that run, the ones that wait on most, or
some by chance, as many as there is room for. Each slice counts the microseconds in
which a shard was busy, and those of them that went into moving trees.
"""

from __future__ import annotations

import pickle
import time
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..storage import stored
from .guided import effective, prepared
from .resident import BATCH, _ARROW, ROWS, adjacency_of, count_batch, groups, path_batch
from .tree import SearchTree

STATE_ROWS = ROWS + ", state binary, waiting long"
_STATE_ARROW = pa.schema([*_ARROW, ("state", pa.binary()), ("waiting", pa.int64())])


def packed_tree(tree: SearchTree) -> bytes:
    """The tree without its graph."""
    kept = tree.neighbours, tree.static
    tree.neighbours = tree.static = None
    out = pickle.dumps(tree, protocol=5)
    tree.neighbours, tree.static = kept
    return out


def _wide(batch: pa.RecordBatch, state: bytes | None = None, waiting: int | None = None) -> pa.RecordBatch:
    n = batch.num_rows
    return pa.RecordBatch.from_arrays([*batch.columns, pa.array([state] * n, pa.binary()), pa.array([waiting] * n, pa.int64())], schema=_STATE_ARROW)


def _state(query: int, shard: int, kind: str, state: bytes, waiting: int) -> pa.RecordBatch:
    cols = [[query], [shard], [kind], [None], [None], [None], [None], [state], [waiting]]
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _STATE_ARROW)], schema=_STATE_ARROW)


def _slice(live: DataFrame, reduced: DataFrame, queries: DataFrame, shards: int, spend: int, options: dict) -> DataFrame:
    """One slice over <query_id, shard, state, splits>."""
    q = queries.select("query_id", "s", "t", "k")
    graph = reduced.join(live.select("query_id", "shard"), "query_id").join(q, "query_id").select("query_id", "shard", "s", "t", "k", "src", "dst", "dt", F.lit(None).cast("binary").alias("state"))
    none = F.lit(None).cast("bigint")
    head = live.join(q, "query_id").select("query_id", "shard", "s", "t", "k", none.alias("src"), none.alias("dst"), F.col("splits").cast("int").alias("dt"), "state")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in groups(batches):
            query, shard, s, end, k = (t.column(c)[0].as_py() for c in ("query_id", "shard", "s", "t", "k"))
            began, moving = time.perf_counter(), 0.0
            state, split = t.column("state")[0].as_py(), t.column("dt")[0].as_py()
            adj, floors = adjacency_of(t.slice(1))
            if state is None or state == b"":
                tree = SearchTree(lambda v: adj.get(v, []), {end}, k, options["width"], static=floors, donor_floor=options["donor_floor"])
                tree.plant((s,), adj.get(s, [])[shard::shards])
            else:
                at = time.perf_counter()
                tree = pickle.loads(state)
                moving += time.perf_counter() - at
                tree.neighbours, tree.static = (lambda v: adj.get(v, [])), floors
            ready: list[tuple[int, ...]] = []
            for found in tree.run(spend):
                ready += found
                while len(ready) >= BATCH:
                    yield _wide(path_batch(query, shard, ready[:BATCH]))
                    ready = ready[BATCH:]
            at = time.perf_counter()
            given = tree.give() if split and len(tree.leaves) else []
            moving += time.perf_counter() - at
            ready += tree.found
            tree.found = []
            if ready:
                yield _wide(path_batch(query, shard, ready))
            at = time.perf_counter()
            if given:
                thief = SearchTree(None, {end}, k, options["width"], donor_floor=options["donor_floor"])
                thief.take(given)
                yield _state(query, shard, "thief", packed_tree(thief), len(thief.leaves))
            if len(tree.leaves):
                yield _state(query, shard, "waits" if given and options["wait"] else "state", packed_tree(tree), len(tree.leaves))
            else:
                yield _wide(count_batch(query, shard, tree.counts))
            now = time.perf_counter()
            yield _wide(count_batch(query, shard, {"busy_us": int(1e6 * (now - began)), "moving_us": int(1e6 * (moving + now - at))}))

    dealt = graph.unionByName(head).repartition("query_id", "shard").sortWithinPartitions("query_id", "shard", F.col("src").asc_nulls_first(), "dst")
    return dealt.mapInArrow(run, STATE_ROWS)


def rebalanced_rows(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int = 4, bound: str = "hops", slice_probes: int = 50_000, skew_limit: float = 1.5, wait: bool = False, donor_floor: str = "unit", most_slices: int = 60, victim: str = "all") -> tuple[DataFrame, list[dict]]:
    """STATE_ROWS of all slices and, per slice, live shards, waiting nodes and hand-overs. victim: "all",
    "largest" or "random"."""
    if victim not in ("all", "largest", "random"):
        raise ValueError(f"unknown choice of victims {victim!r}")
    q = effective(queries, bound)
    reduced = prepared(edges, q, True)
    spark = edges.sparkSession
    room = max(shards, spark.sparkContext.defaultParallelism)
    live = q.where("s <> t").select("query_id", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(b"").alias("state"), F.lit(False).alias("splits"))
    options = {"width": width, "donor_floor": donor_floor, "wait": wait}
    out, report, held, number, used = None, [], None, 0, shards
    nth = F.row_number().over(W.partitionBy("query_id").orderBy("shard"))
    while True:
        # Past the last slices what is left runs to its end.
        spend = slice_probes if number < most_slices - 1 else 1 << 60
        rows = stored(_slice(live, reduced, q, shards, spend, options), "slice")
        out = rows if out is None else out.unionByName(rows)
        state = rows.where("kind in ('state', 'waits', 'thief')")
        a = state.agg(F.count("*").alias("live"), F.count_if(F.col("kind") == "waits").alias("donors"), F.coalesce(F.max("waiting"), F.lit(0)).alias("most"), F.coalesce(F.avg("waiting"), F.lit(0.0)).alias("mean")).first()
        report.append({"slice": number, "live": a["live"], "most_waiting": a["most"], "mean_waiting": float(a["mean"])})
        # A donor gives to one thief a slice, so its shard orders the thieves of a query.
        thieves = rows.where("kind = 'thief'").withColumn("shard", (nth + (used - 1)).cast("int")).select("query_id", "shard", "state")
        runners = rows.where("kind = 'state'").select("query_id", "shard", "state").unionByName(thieves)
        used = thieves.agg(F.max("shard").alias("most")).first()["most"] or used - 1
        used += 1
        # A donor stands still until the slice after its thieves have run out.
        donors = rows.where("kind = 'waits'").select("query_id", "shard", "state")
        if held is not None:
            donors = donors.unionByName(held)
        if a["live"] > a["donors"]:
            live, held = runners, donors if wait else None
        elif a["donors"] or held is not None and not held.isEmpty():
            live, held = donors, None
        else:
            return out, report
        split = a["live"] < room or a["most"] > skew_limit * max(1.0, float(a["mean"]))
        report[-1]["split"] = split
        if victim == "all" or not split:
            live = live.withColumn("splits", F.lit(split))
        else:
            waits = state.select("query_id", "shard", "waiting")
            order = [F.desc("waiting")] if victim == "largest" else [F.xxhash64("query_id", "shard", F.lit(number))]
            chosen = waits.orderBy(*order, "query_id", "shard").limit(max(1, room - a["live"])).select("query_id", "shard", F.lit(True).alias("splits"))
            live = live.join(chosen, ["query_id", "shard"], "left").na.fill(False, ["splits"])
        number += 1


def rebalanced_paths(edges: DataFrame, queries: DataFrame, **options) -> DataFrame:
    rows, _ = rebalanced_rows(edges, queries, **options)
    return rows.where("kind = 'path'").select("query_id", "hops", "path")


def balance_report(edges: DataFrame, queries: DataFrame, **options) -> DataFrame:
    """Per shard the probes it made: what its machine was busy with."""
    rows, _ = rebalanced_rows(edges, queries, **options)
    return rows.where("kind = 'count' and counter = 'probes'").select("query_id", "shard", F.col("value").alias("probes"))
