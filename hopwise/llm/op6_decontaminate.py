"""Benchmark decontamination by Wu-Manber search over words.

Every run of ten consecutive words of an item is a pattern (a shorter item is one
pattern of its own length). Patterns of one length share a matcher: a shift table,
indexed by the hash of a block of two words, tells how far the window may move; where
it says zero the window's last block may end a pattern, the hash of the whole window
selects the test strings, and the bytes of their words are compared with the text's.
Texts are cut into stretches whose windows move side by side in vectors.

Patterns go to the tasks in blocks of items of about `block_bytes` of text each, one
pass over the documents after the other; hits of the passes are united per row.

Null or wordless texts and items have no words: they neither hit nor are hit. Repeated
items each count under their item_id; repeated rows each get a result. An empty
benchmark leaves every document clean. Other columns are not carried.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytescan import LOWER, NOT_ALNUM, mix, owners, prefix_sums, span_hash, words
from .common import mapped, stored, text_buffers

#: Cells of a shift table for each of its blocks, so that most blocks of a text find none.
CELLS_PER_BLOCK = 16
#: Window ends that one cursor passes over.
STRETCH = 256
_ODD = np.uint64(0x9E6C63D0876A9A47)


class Words:
    """The lower-cased words of some texts: their bytes, and a hash of each."""

    def __init__(self, data: np.ndarray, off: np.ndarray):
        self.low = LOWER[data]
        self.start, self.end, self.count = words(self.low, off, NOT_ALNUM)
        self.hash = span_hash(prefix_sums(self.low), self.start, self.end)

    def same(self, mine: np.ndarray, other: Words, theirs: np.ndarray) -> np.ndarray:
        """Whether words of these texts and of others are the same bytes."""
        size = self.end[mine] - self.start[mine]
        same = size == other.end[theirs] - other.start[theirs]
        n = size[same]
        step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        differ = self.low[np.repeat(self.start[mine[same]], n) + step] != other.low[np.repeat(other.start[theirs[same]], n) + step]
        same[np.flatnonzero(same)[np.repeat(np.arange(len(n)), n)[differ]]] = False
        return same


class Matcher:
    """Wu-Manber tables for patterns of m words each, which begin at the words `first` of `source`."""

    def __init__(self, patterns: np.ndarray, source: Words, first: np.ndarray):
        self.m = patterns.shape[1]
        self.block = min(2, self.m)
        key = self._whole(patterns.ravel(), np.arange(len(patterns)) * self.m + self.m - 1)
        order = np.argsort(key, kind="stable")
        self.keys, self.source, self.first = key[order], source, first[order]
        #: Row that each given pattern became.
        self.place = np.empty(len(order), np.int64)
        self.place[order] = np.arange(len(order))
        self.bits = max(8, int(CELLS_PER_BLOCK * len(patterns) * (self.m - self.block + 1)).bit_length())
        self.shift = np.full(1 << self.bits, self.m - self.block + 1, np.min_scalar_type(self.m))
        for at in range(self.m - 1, self.block - 2, -1):
            cells = self._block(patterns.ravel(), np.arange(len(patterns)) * self.m + at)
            self.shift[cells] = np.minimum(self.shift[cells], self.m - 1 - at)

    def _block(self, w: np.ndarray, at: np.ndarray) -> np.ndarray:
        h = w[at] if self.block == 1 else w[at] + w[at - 1] * _ODD
        return ((h * np.uint64(0xD1342543DE82EF95)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _whole(self, w: np.ndarray, at: np.ndarray) -> np.ndarray:
        h = np.zeros(len(at), np.uint64)
        for j in range(self.m):
            h = h * _ODD + w[at - j]
        return mix(h)

    def search(self, text: Words) -> tuple[np.ndarray, np.ndarray]:
        """Last word of each occurrence and the row of its pattern."""
        w, stop_of = text.hash, np.cumsum(text.count)
        first = stop_of - text.count + self.m - 1
        parts = np.maximum(0, -(-(stop_of - first) // STRETCH))
        part = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
        at = np.repeat(first, parts) + part * STRETCH
        stop = np.minimum(at + STRETCH, np.repeat(stop_of, parts))
        found = []
        while len(at):
            move = self.shift[self._block(w, at)].astype(np.int64)
            found.append(at[move == 0])
            at = at + np.maximum(move, 1)
            going = at < stop
            at, stop = at[going], stop[going]
        at = np.concatenate(found) if found else np.zeros(0, np.int64)
        if not len(at):
            return at, at
        key = self._whole(w, at)
        low, high = np.searchsorted(self.keys, key), np.searchsorted(self.keys, key, "right")
        n = high - low
        at, row = np.repeat(at, n), np.repeat(low, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        # Windows overlap: each pair of a text's word and a pattern's is compared once.
        step = np.arange(self.m)
        mine, theirs = (at[:, None] - self.m + 1 + step).ravel(), (self.first[row][:, None] + step).ravel()
        pairs, back = np.unique(np.stack([mine, theirs], 1), axis=0, return_inverse=True)
        same = text.same(pairs[:, 0], self.source, pairs[:, 1])[back.ravel()].reshape(-1, self.m).all(1)
        return at[same], row[same]


class Benchmark:
    """Matchers by pattern length, and the items that hold each pattern."""

    def __init__(self, item_ids: list[str], texts: list[str | None], window: int = 10):
        self.items = item_ids
        source = Words(*text_buffers(pa.array(texts, pa.string())))
        w, count = source.hash, source.count
        first = np.cumsum(count) - count
        self.matchers: list[tuple[Matcher, np.ndarray, np.ndarray]] = []
        for m in range(1, window + 1):
            use = np.flatnonzero(count >= m if m == window else count == m)
            runs = count[use] - m + 1
            if not runs.sum():
                continue
            start = np.repeat(first[use], runs) + np.arange(runs.sum()) - np.repeat(np.cumsum(runs) - runs, runs)
            rows, at, back = np.unique(w[start[:, None] + np.arange(m)], axis=0, return_index=True, return_inverse=True)
            of = Matcher(rows, source, start[at])
            pairs = np.unique(np.stack([of.place[back.ravel()], np.repeat(use, runs)], 1), axis=0)
            self.matchers.append((of, np.searchsorted(pairs[:, 0], np.arange(len(rows) + 1)), pairs[:, 1]))

    def hits(self, text: Words) -> tuple[np.ndarray, list[list[str]]]:
        """Which words lie inside an occurrence, and the items found in each text, sorted."""
        count = text.count
        edge, doc = np.zeros(len(text.hash) + 1, np.int64), owners(count)
        found = []
        for of, first, item in self.matchers:
            at, row = of.search(text)
            np.add.at(edge, at - of.m + 1, 1)
            np.add.at(edge, at + 1, -1)
            pairs = np.unique(np.stack([doc[at], row], 1), axis=0) if len(at) else np.zeros((0, 2), np.int64)
            n = first[pairs[:, 1] + 1] - first[pairs[:, 1]]
            which = np.repeat(first[pairs[:, 1]], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            found.append(np.stack([np.repeat(pairs[:, 0], n), item[which]], 1))
        items: list[set[str]] = [set() for _ in range(len(count))]
        for d, i in np.concatenate(found).tolist() if found else ():
            items[d].add(self.items[i])
        return np.cumsum(edge[:-1]) > 0, [sorted(x) for x in items]


HITS = "n_words long, hit_words array<int>, items array<string>"


def scanned(docs: DataFrame, benchmark: Benchmark, carry: list[str]) -> DataFrame:
    """The `carry` columns and HITS of every row: the words inside occurrences by their number, and
    the items, sorted."""
    shared = docs.sparkSession.sparkContext.broadcast(benchmark)

    def start() -> Callable[[np.ndarray, np.ndarray], list[pa.Array]]:
        def function(data: np.ndarray, off: np.ndarray) -> list[pa.Array]:
            text = Words(data, off)
            inside, items = shared.value.hits(text)
            at = np.flatnonzero(inside)
            ends = np.cumsum(text.count)
            edges = np.searchsorted(at, np.concatenate(([0], ends)))
            local = at - np.repeat(ends - text.count, np.diff(edges))
            hit = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(local, pa.int32()))
            return [pa.array(text.count, pa.int64()), hit, pa.array(items, pa.list_(pa.string()))]

        return function

    return mapped(docs, carry, start, HITS)


def blocks(benchmark: DataFrame, window: int, block_bytes: int) -> Iterator[Benchmark]:
    """The items in blocks of about block_bytes of text each; the driver holds one at a time."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item_id"), F.col("text").cast("string").alias("text"))
    size = items.agg(F.coalesce(F.sum(F.octet_length("text") + F.octet_length("item_id")), F.lit(0)).alias("b")).first()["b"]
    passes = max(1, -(-size // block_bytes))
    for i in range(passes):
        block = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(passes)) == i).toArrow()
        yield Benchmark(block.column("item_id").to_pylist(), block.column("text").to_pylist(), window)


def benchmark_hits(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = 16 << 20) -> DataFrame:
    """doc_id and HITS of every row."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_key"), F.col("text").cast("string").alias("text"))
    key, made, hits = ["doc_id", "text_key"], blocks(benchmark, window, block_bytes), []
    out = scanned(docs, next(made), key)
    for block in made:
        # Rows without hits say nothing in a later pass; a pass's hits are written, so that the
        # executors need not hold the blocks of all passes at once.
        if not hits:
            hits.append(stored(out.where(F.size("items") > 0), "benchmark-hits"))
        hits.append(stored(scanned(docs, block, key).where(F.size("items") > 0), "benchmark-hits"))
    if not hits:
        return out.drop("text_key")
    united = reduce(DataFrame.unionByName, hits).groupBy(*key).agg(
        F.array_distinct(F.flatten(F.collect_list("hit_words"))).alias("hits"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("found")
    )
    none = lambda kind: F.array().cast(f"array<{kind}>")
    # Rows of one doc_id and text have the same hits.
    same = (F.col("a.doc_id").eqNullSafe(F.col("b.doc_id"))) & (F.col("a.text_key") == F.col("b.text_key"))
    return out.alias("a").join(united.alias("b"), same, "left").select("a.doc_id", "n_words", F.coalesce("hits", none("int")).alias("hit_words"), F.coalesce("found", none("string")).alias("items"))


def without_hits(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = 16 << 20) -> DataFrame:
    """The rows of docs, as they are, in which no item occurs."""
    clean = docs
    for i, block in enumerate(blocks(benchmark, window, block_bytes)):
        given = clean if i == 0 else stored(clean, "clean-so-far")
        found = scanned(given, block, given.columns).toDF(*given.columns, "hopwise_n", "hopwise_words", "hopwise_items")
        clean = found.where(F.size("hopwise_items") == 0).select(*(F.col(f"`{c}`") for c in docs.columns))
    return clean
