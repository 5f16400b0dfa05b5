"""Token counts by heap-and-linked-list byte-pair merging.

A piece starts as one symbol per byte, linked left and right. A heap holds the
adjacent pairs that have a merge rank; the lowest (rank, position) is popped, the
pair becomes one symbol and its two new neighbours enter the heap. What is left,
initial symbols minus merges, is the count; no identifiers are made.

Counts are kept per piece and per blank-delimited chunk in bounded tables of each
Python worker, since a chunk's count does not depend on what stands around it.

Null text counts as empty (0 bytes, 0 tokens). Rows are independent, so repeated
rows, ties and empty tables need no care; other columns are not carried.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Callable, Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import slices

SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"
#: Fixed value: the byte-level splitting pattern of the vocabulary's library.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Entries that each table of counts holds before it is emptied.
TABLE_ENTRIES = 1_000_000


def byte_letters() -> dict[int, str]:
    """The printable letter that byte-level vocabularies write for each byte."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


def merge_ranks(path: str) -> tuple[dict[int, int], list[int], list[int], list[str]]:
    """From a tokenizers file: rank of each mergeable pair (left << 32 | right), product of each rank,
    symbol of each byte, and the special strings. Symbols are numbers of this process only."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    numbers: dict[str, int] = {}
    letters = byte_letters()
    of_byte = [numbers.setdefault(letters[b], b) for b in range(256)]
    ranks, products = {}, []
    for i, m in enumerate(spec["model"]["merges"]):
        left, right = m if isinstance(m, list) else m.split(" ")
        ranks.setdefault(numbers.setdefault(left, len(numbers)) << 32 | numbers.setdefault(right, len(numbers)), i)
        products.append(numbers.setdefault(left + right, len(numbers)))
    return ranks, products, of_byte, [t["content"] for t in spec.get("added_tokens", [])]


def merged_count(symbols: list[int], ranks: dict[int, int], products: list[int]) -> int:
    """How many symbols remain after all merges, lowest rank first, leftmost among equals."""
    n = left_over = len(symbols)
    if n < 2:
        return n
    rank, push, pop = ranks.get, heapq.heappush, heapq.heappop
    heap, prior = [], symbols[0]
    for i in range(1, n):
        here = symbols[i]
        if (r := rank(prior << 32 | here)) is not None:
            heap.append(r << 32 | i - 1)
        prior = here
    if not heap:
        return n
    heapq.heapify(heap)
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    symbols = [*symbols, 0]
    while heap:
        entry = pop(heap)
        r, i = entry >> 32, entry & 0xFFFFFFFF
        j, left = after[i], symbols[i]
        if j >= n or left < 0 or rank(left << 32 | symbols[j]) != r:
            continue  # one of the two has merged since
        made = symbols[i] = products[r]
        symbols[j] = -1
        left_over -= 1
        k = after[i] = after[j]
        if k < n:
            before[k] = i
            if (r := rank(made << 32 | symbols[k])) is not None:
                push(heap, r << 32 | i)
        if (h := before[i]) >= 0 and (r := rank(symbols[h] << 32 | made)) is not None:
            push(heap, r << 32 | h)
    return left_over


class Counter:
    """Counts the tokens of whole texts."""

    def __init__(self, path: str, entries: int = TABLE_ENTRIES):
        self.ranks, self.products, self.of_byte, self.special = merge_ranks(path)
        self.pieces = regex.compile(PIECES).findall
        self.blank_run = regex.compile(r"\s (?:\s|$)").search
        self.special_split = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))).split if self.special else None
        self.entries = entries
        self.piece_counts: dict[str, int] = {}
        self.chunk_counts: dict[str, int] = {}

    def piece(self, s: str) -> int:
        if (n := self.piece_counts.get(s)) is None:
            if len(self.piece_counts) >= self.entries:
                self.piece_counts.clear()
            n = merged_count([*map(self.of_byte.__getitem__, s.encode("utf-8"))], self.ranks, self.products)
            if len(s) <= 64:
                self.piece_counts[s] = n
        return n

    def plain(self, s: str) -> int:
        return sum(map(self.piece, self.pieces(s)))

    def ordinary(self, text: str) -> int:
        """Tokens of a text without special strings.

        A blank that stands next to a non-blank always begins a piece, so the text can
        be cut there; only blanks within longer blank runs need the whole text's view.
        """
        if self.blank_run(text):
            return self.plain(text)
        first, *rest = text.split(" ")
        total = self.plain(first) if first else 0
        known = self.chunk_counts
        for got in map(known.get, rest):
            if got is None:
                break
            total += got
        else:
            return total
        total = self.plain(first) if first else 0
        for chunk in rest:
            if (n := known.get(chunk)) is None:
                n = self.plain(" " + chunk)
                if len(chunk) <= 64:
                    if len(known) >= self.entries:
                        known.clear()
                    known[chunk] = n
            total += n
        return total

    def count(self, text: str) -> int:
        if self.special_split is None or not any(s in text for s in self.special):
            return self.ordinary(text)
        parts = self.special_split(text)
        return len(parts) - 1 + sum(self.ordinary(p) for p in parts if p)


_counters: dict[str, Counter] = {}


def counter(path: str) -> Counter:
    """One per worker and file; its tables outlive a task."""
    if path not in _counters:
        _counters[path] = Counter(path)
    return _counters[path]


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from hopwise import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def token_counts(docs: DataFrame, limit: int = 1024, vocabulary: str | Callable[[], str] = vocabulary_path) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of each row's whole text; vocabulary: a path or what finds it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = counter(vocabulary() if callable(vocabulary) else vocabulary)
        for batch in slices(batches):
            n_bytes, n_tokens = [], []
            for text in batch.column(1).to_pylist():
                text = text or ""
                n_bytes.append(len(text.encode("utf-8")))
                n_tokens.append(of.count(text))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array([n > limit for n in n_tokens], pa.bool_())],
                ["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(run, SCHEMA)
