"""Substring deduplication by sliding sentence spans.

From every sentence a span slides on: the shortest run of at least two sentences that
has `least_words` words. With `to_ends` another runs back from every sentence, so that
the spans of a repeat reach to its last sentence, and a text too short for a span is one.
A span's hash, over the lower-cased words and so blind to white space, is joined over the
whole corpus; sentences that any span but the first with its hash covers are removed.
First is the span of the smallest doc_id, then the earliest.

A sentence ends at a line end, or at `.`, `!` or `?` before white space; it keeps the
white space after it. One of more than `MOST_WORDS` words is cut into pieces, so that
text without stops has spans too, at words whose hash is the least of all `NEAR` words
around: a passage is cut at the same words whatever stands before it. Null text is empty: no sentences, nothing removed. Rows are
told apart by doc_id and text: a null doc_id comes after all others, rows that share
one are in the order of a hash of their texts, and only rows alike in both are one
document, so that what goes from one of them goes from all. Empty tables give no rows.

Hot spans are counted before the shuffle; the few hottest are joined by broadcast, so
that their rows stay where they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytescan import LOWER, SPACES, prefix_sums, run_sums, span_hash, words
from .common import join_counted, row_keys, slices, stored, text_buffers

#: A sentence of more words is cut.
MOST_WORDS = 12
#: A cut's word has the least hash of this many words to its left and right.
NEAR = 4
#: A piece without such a word (one word over and over) is cut every MOST_WORDS words from here on.
LONG_PIECE = 48
_END = np.zeros(256, bool)
_END[[*b".!?"]] = True


def piece_starts(word_hash: np.ndarray, place: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether a piece begins at each word, given its place in its sentence and that one's words."""
    cut = (size > MOST_WORDS) & (place >= NEAR) & (place + NEAR <= size)
    at = np.flatnonzero(cut)
    least = np.ones(len(at), bool)
    for j in range(1, NEAR + 1):
        least &= word_hash[at] < word_hash[at - j]
        # The last of them may be the next sentence's first word, which is not looked at.
        if j < NEAR:
            least &= word_hash[at] <= word_hash[at + j]
    cut[at] = least
    cut |= place == 0
    begin = np.flatnonzero(cut)
    words_in = np.diff(np.append(begin, len(cut)))
    after = np.arange(len(cut)) - np.repeat(begin, words_in)
    return cut | ((np.repeat(words_in, words_in) > LONG_PIECE) & (after % MOST_WORDS == 0))


def hashed_sentences(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """sentences(), and the first byte and hash of each lower-cased word."""
    after = np.zeros(len(data) + 1, bool)
    blank = SPACES[data]
    after[1:] = data == 10
    stop = _END[data]
    ends = stop[:-1] & blank[1:]
    after[1:-1] |= ends
    # White space belongs to the sentence before it: a sentence begins at its first other byte.
    begins = np.flatnonzero(~blank)
    group = np.cumsum(after[:-1])[begins] if len(begins) else begins
    doc = np.searchsorted(off, begins, "right") - 1
    new = np.ones(len(begins), bool)
    new[1:] = (group[1:] != group[:-1]) | (doc[1:] != doc[:-1])
    first = begins[new]
    low = LOWER[data]
    start, end, _ = words(low, off)
    word_hash = span_hash(prefix_sums(low), start, end)
    # Every sentence begins with a word, and so does every piece of it.
    if len(start):
        head = np.searchsorted(start, first)
        size = np.diff(np.append(head, len(start)))
        first = start[piece_starts(word_hash, np.arange(len(start)) - np.repeat(head, size), np.repeat(size, size))]
    return first, np.diff(np.searchsorted(first, off)), start, word_hash


def sentences(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First byte of each sentence or piece that has one, and the number of them in each text."""
    return hashed_sentences(data, off)[:2]


def spans(data: np.ndarray, off: np.ndarray, least_words: int, least_sentences: int, to_ends: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Text, first and last-but-one sentence (within the text) and hash of each span."""
    first, count, start, word_hash = hashed_sentences(data, off)
    sums = run_sums(word_hash)
    word_of = np.append(np.searchsorted(start, first), len(start))
    stop = np.cumsum(count)
    doc = np.repeat(np.arange(len(count)), count)
    here = np.arange(len(first))
    until = np.maximum(here + least_sentences, np.searchsorted(word_of, word_of[:-1] + least_words))
    ok = until <= stop[doc]
    a, b, of = here[ok], until[ok], doc[ok]
    if to_ends:
        end = here + 1
        since = np.minimum(end - least_sentences, np.searchsorted(word_of, word_of[end] - least_words, "right") - 1)
        back = since >= (stop - count)[doc]
        # A run that is the shortest from both its ends is one span.
        back[back] = until[since[back]] != end[back]
        short = np.flatnonzero((count > 0) & ~np.isin(np.arange(len(count)), of))
        a, b, of = np.concatenate((a, since[back], (stop - count)[short])), np.concatenate((b, end[back], stop[short])), np.concatenate((of, doc[back], short))
    base = (stop - count)[of]
    return of, a - base, b - base, span_hash(sums, word_of[a], word_of[b])


KEY = ["row_doc", "row_text"]


def corpus_spans(docs: DataFrame, least_words: int, least_sentences: int, to_ends: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            doc, a, b, h = spans(*text_buffers(batch.column(2)), least_words, least_sentences, to_ends)
            of = pa.array(doc)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), batch.column(0).take(of), batch.column(1).take(of), pa.array(a, pa.int32()), pa.array(b, pa.int32())], ["span", *KEY, "a", "b"])

    return docs.select(*KEY, "text").mapInArrow(run, "span long, row_doc long, row_text long, a int, b int")


def repeated_sentences(docs: DataFrame, least_words: int = 16, least_sentences: int = 2, to_ends: bool = False) -> DataFrame:
    """Key and the spans [a, b) of sentences to remove, of <row_doc, row_text, text>."""
    every = corpus_spans(docs, least_words, least_sentences, to_ends)
    place = F.struct(*KEY, "a")
    first = stored(every.groupBy("span").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1"), "repeated-spans")
    later = join_counted(every, first, "span", [*KEY, "a"]).where(place != F.col("first"))
    return stored(later.groupBy(*KEY).agg(F.collect_set(F.struct("a", "b")).alias("cut")), "sentence-spans")


KEPT = "doc_id long, n_bytes long, n_sentences long, n_removed long, n_removed_bytes long, kept string"


def remove_repeated_spans(docs: DataFrame, least_words: int = 16, least_sentences: int = 2, to_ends: bool = False) -> DataFrame:
    """KEPT of every row; `kept` is the text without the removed sentences."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            data, off = text_buffers(batch.column(1))
            first, count = sentences(data, off)
            stop = np.cumsum(count)
            removed, gone, kept = [], [], []
            for i, cuts in enumerate(batch.column(2).to_pylist()):
                raw, n = data[off[i] : off[i + 1]], int(count[i])
                if not cuts:
                    removed.append(0), gone.append(0), kept.append(raw.tobytes())
                    continue
                edge = np.zeros(n + 1, np.int64)
                for c in cuts:
                    if c["a"] < n:
                        edge[c["a"]] += 1
                        edge[min(c["b"], n)] -= 1
                out = np.cumsum(edge[:-1]) > 0
                bounds = np.append(first[stop[i] - n : stop[i]], off[i + 1]) - off[i]
                mask = np.repeat(np.concatenate(([False], out)), np.diff(np.concatenate(([0], bounds))))
                removed.append(int(out.sum())), gone.append(int(mask.sum())), kept.append(raw[~mask].tobytes())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.diff(off), pa.int64()), pa.array(count, pa.int64()), pa.array(removed, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())],
                [c.split()[0] for c in KEPT.split(", ")],
            )

    d = row_keys(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")))
    cuts = repeated_sentences(d, least_words, least_sentences, to_ends)
    return d.join(cuts, KEY, "left").select("doc_id", "text", "cut").mapInArrow(run, KEPT)
