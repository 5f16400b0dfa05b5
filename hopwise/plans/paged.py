"""Paged mode: trees travel, the graph stays.

Each round joins the vertices that the trees wait for with the adjacency, brings every
shard's lists together with its tree, and lets the tree grow as far as the lists and a
bounded cache of earlier ones allow. State per shard is its tree and cache only.
"""

from __future__ import annotations

import pickle
import random
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import stored
from .guided import effective, prepared
from .resident import count_batch, groups, path_batch, _ARROW, ROWS
from .tree import SearchTree

PAGED_ROWS = ROWS + ", state binary, need array<long>"
_PAGED = pa.schema([*_ARROW, ("state", pa.binary()), ("need", pa.list_(pa.int64()))])


class ListCache:
    """Neighbour lists up to a number of entries; what goes is random, but never of this round."""

    def __init__(self, entries: int):
        self.entries, self.size, self.lists, self.hits, self.misses = entries, 0, {}, 0, 0
        self.draw = random.Random(5)

    def add(self, fresh: dict[int, list]) -> None:
        self.lists |= fresh
        self.size = sum(map(len, self.lists.values()))
        old = [v for v in self.lists if v not in fresh]
        while self.size > self.entries and old:
            i = self.draw.randrange(len(old))
            old[i], old[-1] = old[-1], old[i]
            self.size -= len(self.lists.pop(old.pop()))


class _Read(dict):
    """Neighbour lists that count the reads of those which were not fetched in this round."""

    def __init__(self, lists: dict[int, list], fresh: dict[int, list]):
        super().__init__(lists)
        self.fresh, self.cached = fresh, 0

    def __getitem__(self, v: int) -> list:
        self.cached += v not in self.fresh
        return super().__getitem__(v)


def _round(state: DataFrame, reduced: DataFrame, queries: DataFrame, shards: int, options: dict) -> DataFrame:
    q = queries.select("query_id", "s", "t", "k")
    none = F.lit(None).cast("bigint")
    need = state.select("query_id", "shard", F.explode("need").alias("src"))
    lists = need.join(reduced, ["query_id", "src"]).join(q, "query_id").select("query_id", "shard", "s", "t", "k", "src", "dst", "dt", F.lit(None).cast("binary").alias("state"), F.lit(None).cast("array<bigint>").alias("need"))
    heads = state.join(q, "query_id").select("query_id", "shard", "s", "t", "k", none.alias("src"), none.alias("dst"), F.lit(None).cast("int").alias("dt"), "state", "need")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in groups(batches):
            query, shard, s, end, k = (t.column(c)[0].as_py() for c in ("query_id", "shard", "s", "t", "k"))
            packed, asked = t.column("state")[0].as_py(), t.column("need")[0].as_py()
            fresh: dict[int, list] = {v: [] for v in asked}
            for a, b, d in zip(*(t.column(c).slice(1).to_pylist() for c in ("src", "dst", "dt"))):
                fresh[a].append((b, d))
            if packed == b"":
                tree, cache = SearchTree(None, {end}, k, options["width"]), ListCache(options["cache_entries"])
                tree.static = dict(fresh[s])
                tree.plant((s,), [w for w, _ in fresh[s]][shard::shards])
            else:
                tree, cache = pickle.loads(packed)
            cache.misses += len(fresh)
            cache.add(fresh)
            tree.static = {w: d for pairs in cache.lists.values() for w, d in pairs}
            lists = _Read({v: [w for w, _ in pairs] for v, pairs in cache.lists.items()}, fresh)
            while len(tree.leaves) and any(n.vid in lists for n in tree.ready()):
                tree.fold(tree.grow(lists))
            cache.hits += lists.cached
            if tree.found:
                out = path_batch(query, shard, tree.found)
                yield pa.RecordBatch.from_arrays([*out.columns, pa.nulls(out.num_rows, pa.binary()), pa.nulls(out.num_rows, pa.list_(pa.int64()))], schema=_PAGED)
                tree.found = []
            if len(tree.leaves):
                wait = list(dict.fromkeys(n.vid for n in tree.ready()))[: options["fetch_block"]]
                tree.static = tree.neighbours = None
                row = [[query], [shard], ["state"], [None], [None], [None], [None], [pickle.dumps((tree, cache), protocol=5)], [wait]]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(row, _PAGED)], schema=_PAGED)
            else:
                out = count_batch(query, shard, tree.counts | {"lists_fetched": cache.misses, "lists_cached": cache.hits})
                yield pa.RecordBatch.from_arrays([*out.columns, pa.nulls(out.num_rows, pa.binary()), pa.nulls(out.num_rows, pa.list_(pa.int64()))], schema=_PAGED)

    dealt = lists.unionByName(heads).repartition("query_id", "shard").sortWithinPartitions("query_id", "shard", F.col("src").asc_nulls_first(), "dst")
    return dealt.mapInArrow(run, PAGED_ROWS)


def paged_rows(edges: DataFrame, queries: DataFrame, width: int | None = 10_000, shards: int = 4, bound: str = "hops", reduce: bool = True, fetch_block: int = 10_000, cache_fraction: float = 0.3, reduced: DataFrame | None = None) -> DataFrame:
    """PAGED_ROWS of all rounds; the cache of a shard holds that share of its query's edges."""
    q = effective(queries, bound)
    reduced = prepared(edges, q, reduce) if reduced is None else reduced
    most = reduced.groupBy("query_id").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("n")).first()["n"]
    options = {"width": width, "fetch_block": fetch_block, "cache_entries": int(most * cache_fraction)}
    state = q.where("s <> t").select("query_id", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(b"").alias("state"), F.array("s").alias("need"))
    out = None
    while True:
        rows = stored(_round(state, reduced, q, shards, options), "paged")
        out = rows if out is None else out.unionByName(rows)
        state = rows.where("kind = 'state'").select("query_id", "shard", "state", "need")
        if state.isEmpty():
            return out


def paged_paths(edges: DataFrame, queries: DataFrame, **options) -> DataFrame:
    return paged_rows(edges, queries, **options).where("kind = 'path'").select("query_id", "hops", "path")
