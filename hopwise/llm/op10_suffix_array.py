"""Exact substring deduplication over a distributed, sparse suffix array.

A byte goes if a string of `length` bytes that covers it also starts earlier, in a
smaller doc_id or earlier in the same document. Only some suffixes need sorting: every
string of that length holds a byte whose 32-byte gram has the least hash of the
string's grams, its anchor, and equal strings have their anchors in the same place. So

1. grams of anchors are counted over the corpus; those found once are done with;
2. the suffixes at the other anchors, with the bytes before them that strings of the
   anchor may start at, are cut out of their documents;
3. sampled splitters over (leading bytes, doc_id, position) range-partition them, so
   that a gram of very many suffixes spreads over consecutive buckets;
4. each bucket sorts its suffixes by multikey quicksort, eight bytes a key; equal
   neighbours are settled at once, and where suffixes of one gram differ, the strings
   around their anchors are sorted in the same way and compared byte by byte;
5. grams at a bucket's edges may go on in other buckets: the first occurrences of their
   strings are compared across boundaries by digest, counted before the shuffle.

Null text is empty; texts shorter than `length` keep all bytes. Rows are told apart by
doc_id and text: a null doc_id comes after all others, rows that share one are in the
order of a hash of their texts, and only rows alike in both are one document, so that
what goes from one of them goes from all. Empty tables give no rows. A very long text
is scanned as a pass of its own, with about 40 bytes of memory a byte.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .bytescan import BASE, BYTE_VALUE, mix
from .common import held_table, join_counted, packed, row_keys, slices, stored, text_buffers, unpacked

GRAM = 32
#: Strings that one bucket sorts, on average.
BUCKET_STRINGS = 1_000_000
_LOW = np.uint64(0xFFFFFFFF)


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the 32 bytes from each place on, by doubling."""
    h, base = BYTE_VALUE[data], int(BASE)
    size = 1
    while size < GRAM:
        h = h[:-size] * np.uint64(pow(base, size, 1 << 64)) + h[size:]
        size *= 2
    return mix(h)


def anchors(data: np.ndarray, off: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Text, place, first and last string start, and gram hash of each anchor (places in data)."""
    if len(data) < length:
        none = np.zeros(0, np.int64)
        return none, none, none, none, none.astype(np.uint64)
    grams = gram_hashes(data)
    places = length - GRAM + 1
    least = (grams & ~_LOW) | np.arange(len(grams), dtype=np.uint64)  # leftmost of equals
    size = 1
    while 2 * size <= places:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < places:
        least = np.minimum(least[: len(least) - (places - size)], least[places - size :])
    # Strings may not run over a text's end.
    count = np.maximum(np.diff(off) - length + 1, 0)
    starts = np.arange(count.sum()) + np.repeat(off[:-1] - (np.cumsum(count) - count), count)
    doc = np.repeat(np.arange(len(count)), count)
    at = (least[starts] & _LOW).astype(np.int64)
    new = np.ones(len(at), bool)
    new[1:] = (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(at)) - 1
    return doc[first], at[first], starts[first], starts[last], grams[at[first]]


def string_words(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one big-endian number; zeros after the end."""
    padded = np.concatenate((data, np.zeros(8, np.uint8)))
    out = np.zeros(len(data) + 1, np.uint64)
    for j in range(8):
        out = (out << np.uint64(8)) | padded[j : j + len(out)]
    return out


def multikey_order(n: int, key, keys: int, group: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Order of n strings and, along it, which equal class each is in.

    key(j, rows) gives the j-th key of some strings. As in multikey quicksort, strings
    that one key tells apart are never compared by a later one.
    """
    order = open_ = np.arange(n)
    if group is None:
        group = np.zeros(n, np.int64)
    else:  # a group's name is the place of its first string
        order = np.argsort(group, kind="stable")
        group = group[order]
        start = np.ones(n, bool)
        start[1:] = group[1:] != group[:-1]
        group = np.maximum.accumulate(np.where(start, np.arange(n), 0)) if n else group
    for j in range(keys):
        if len(open_):
            same = group[open_]
            single = np.ones(len(open_), bool)
            single[1:] &= same[1:] != same[:-1]
            single[:-1] &= same[1:] != same[:-1]
            open_ = open_[~single]
        if not len(open_):
            break
        k = key(j, order[open_])
        by = np.lexsort((k, group[open_]))
        order[open_], k = order[open_][by], k[by]
        same = group[open_]  # unchanged by the sort, which keeps groups in place
        step = np.zeros(len(open_), bool)
        step[1:] = (same[1:] == same[:-1]) & (k[1:] != k[:-1])
        # A part that splits off takes the place of its first string as its name.
        start = np.ones(len(open_), bool)
        start[1:] = (same[1:] != same[:-1]) | step[1:]
        group[open_] = open_[np.maximum.accumulate(np.where(start, np.arange(len(open_)), 0))]
    new = np.ones(n, bool)
    new[1:] = group[1:] != group[:-1]
    return order, np.cumsum(new) - 1


def earliest(cls: np.ndarray, doc: np.ndarray, pos: np.ndarray) -> np.ndarray:
    """For strings in class order: whether each is at the smallest (doc, pos) of its class."""
    by = np.lexsort((pos, doc, cls))
    new = np.ones(len(cls), bool)
    new[1:] = cls[by][1:] != cls[by][:-1]
    head = by[np.maximum.accumulate(np.where(new, np.arange(len(by)), 0))]
    out = np.empty(len(cls), bool)
    out[by] = (doc[by] == doc[head]) & (pos[by] == pos[head])
    return out


def solve_bucket(data: np.ndarray, off: np.ndarray, ahead: np.ndarray, doc: np.ndarray, pos: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[tuple[int, int, bytes]]]:
    """Later occurrences within a bucket, and first ones that other buckets may undercut.

    Row i is data[off[i]:off[i + 1]]: the suffix at byte pos[i] of document doc[i], after the
    ahead[i] bytes before it. Returns document, start and stop of removed runs, and (document,
    start, string) of the first occurrences of strings whose gram stands at one of the bucket's
    edges.
    """
    n = len(ahead)
    begin, size_l, size_s = off[:-1], ahead, np.diff(off) - ahead
    at = begin + size_l
    number = string_words(data)
    far = len(number) - 1

    def cut(place: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """Eight bytes at each place, zeros from `stop` on."""
        keep = np.clip(stop - place, 0, 8)
        shift = ((8 - keep) * 8).astype(np.uint64)
        return np.where(keep == 0, np.uint64(0), (number[np.minimum(place, far)] >> shift) << shift)

    right_keys, left_keys = -(-(2 * length) // 8), -(-length // 8)

    def row_key(j: int, r: np.ndarray) -> np.ndarray:
        if j < right_keys:
            return cut(at[r] + 8 * j, at[r] + size_s[r])
        j -= right_keys
        if j < left_keys:
            return cut(begin[r] + 8 * j, at[r])
        return (size_l[r] * 65536 + size_s[r]).astype(np.uint64)

    order, cls = multikey_order(n, row_key, right_keys + left_keys + 1)
    lead = np.stack([row_key(j, order) for j in range(GRAM // 8)], 1)
    new_gram = np.ones(n, bool)
    new_gram[1:] = (lead[1:] != lead[:-1]).any(1)
    gram = np.cumsum(new_gram) - 1
    head = earliest(cls, doc[order], pos[order])

    out_doc, out_start, out_stop = [], [], []
    later = order[~head]
    out_doc.append(doc[later]), out_start.append(pos[later] - size_l[later]), out_stop.append(pos[later] + size_s[later])

    at_edge = (gram == gram[0]) | (gram == gram[-1]) if n else np.zeros(0, bool)
    classes = np.zeros(gram[-1] + 1 if n else 0, np.int64)
    np.add.at(classes, gram[np.flatnonzero(np.diff(cls, prepend=-1))], 1)
    # Repeated rows of a document can give a class more than one head.
    look = np.flatnonzero(head & ((classes[gram] > 1) | at_edge))
    rows, of_gram, edge = order[look], gram[look], at_edge[look]
    count = size_l[rows] + size_s[rows] - length + 1
    which = np.repeat(np.arange(len(rows)), count)
    t = np.arange(len(which)) - np.repeat(np.cumsum(count) - count, count)
    start = begin[rows][which] + t

    def string_key(j: int, s: np.ndarray) -> np.ndarray:
        return cut(start[s] + 8 * j, start[s] + length)

    # Equal strings have equal anchors at equal distances, so a gram's strings part by their offsets first.
    by, same = multikey_order(len(start), string_key, -(-length // 8), of_gram[which] * (2 * length) + (size_l[rows][which] - t))
    s_doc, s_pos = doc[rows][which], pos[rows][which] - size_l[rows][which] + t
    first = np.empty(len(start), bool)
    first[by] = earliest(same, s_doc[by], s_pos[by])
    # Runs of later strings of one row.
    off = ~first
    begins = off.copy()
    begins[1:] &= ~(off[:-1] & (which[1:] == which[:-1]))
    ends = off.copy()
    ends[:-1] &= ~(off[1:] & (which[1:] == which[:-1]))
    a, b = np.flatnonzero(begins), np.flatnonzero(ends)
    out_doc.append(s_doc[a]), out_start.append(s_pos[a]), out_stop.append(s_pos[b] + length)
    raw = data.tobytes()
    open_ = np.flatnonzero(first & edge[which])
    strings = [(int(s_doc[i]), int(s_pos[i]), raw[start[i] : start[i] + length]) for i in open_.tolist()]
    return np.concatenate(out_doc), np.concatenate(out_start), np.concatenate(out_stop), strings


KEY = ["row_doc", "row_text"]
FOUND = "row_doc long, row_text long, start long, stop long, string binary"


def anchor_grams(docs: DataFrame, length: int) -> DataFrame:
    """gram and n, counted per slice, of every anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            gram, n = np.unique(anchors(*text_buffers(batch.column(0)), length)[4], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(gram.view(np.int64)), pa.array(n, pa.int64())], ["gram", "n"])

    return docs.select("text").mapInArrow(run, "gram long, n long")


def anchor_places(docs: DataFrame, length: int) -> DataFrame:
    """gram, key and place (within the text) of every anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            data, off = text_buffers(batch.column(2))
            doc, at, _, _, gram = anchors(data, off, length)
            of = pa.array(doc)
            yield pa.RecordBatch.from_arrays([pa.array(gram.view(np.int64)), batch.column(0).take(of), batch.column(1).take(of), pa.array(at - off[doc], pa.int64())], ["gram", *KEY, "place"])

    return docs.select(*KEY, "text").mapInArrow(run, "gram long, row_doc long, row_text long, place long")


def suffixes(docs: DataFrame, places: DataFrame, length: int) -> DataFrame:
    """Key, pos, ahead and piece of the anchors at `places` (key, places): the `ahead` bytes before
    the anchor that strings may start at, and the suffix from it on as far as they reach."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, stop, data, off in unpacked(batch.column(2)):
                doc, place, first, last, _ = anchors(data, off, length)
                local = place - off[doc]
                # Places of rows at..stop as (row, place) numbers, to look anchors up in.
                lists = batch.column(3).slice(at, stop - at)
                values, sizes = lists.flatten().to_numpy(zero_copy_only=False), np.fromiter((len(x) for x in lists), np.int64, stop - at)
                known = np.repeat(np.arange(stop - at), sizes) << 40 | values
                use = np.flatnonzero(np.isin(doc << 40 | local, known))
                raw, of = data.tobytes(), pa.array(doc[use] + at)
                pieces = [raw[a : b + length] for a, b in zip(first[use].tolist(), last[use].tolist())]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(of), batch.column(1).take(of), pa.array(local[use], pa.int64()), pa.array(place[use] - first[use], pa.int32()), pa.array(pieces, pa.binary())], [*KEY, "pos", "ahead", "piece"]
                )

    return packed(docs, KEY).join(places, KEY).select(*KEY, "packed", "places").mapInArrow(run, "row_doc long, row_text long, pos long, ahead int, piece binary")


def row_ranks(row_doc: np.ndarray, row_text: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct keys in order, as two arrays, and each row's place among them."""
    by = np.lexsort((row_text, row_doc))
    a, b = row_doc[by], row_text[by]
    new = np.ones(len(by), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    rank = np.empty(len(by), np.int64)
    rank[by] = np.cumsum(new) - 1
    return a[new], b[new], rank


def solved(cut: DataFrame, buckets: int, length: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = held_table(batches)
        if t is None:
            return
        piece = t.column("piece").combine_chunks()
        piece = pa.concat_arrays(piece.chunks) if isinstance(piece, pa.ChunkedArray) else piece
        off = np.frombuffer(piece.buffers()[1], np.int32, len(piece) + 1, piece.offset * 4).astype(np.int64)
        data = np.frombuffer(piece.buffers()[2], np.uint8)[off[0] : off[-1]]
        row_doc, row_text, doc = row_ranks(t.column("row_doc").to_numpy(), t.column("row_text").to_numpy())
        doc, start, stop, strings = solve_bucket(data, off - off[0], t.column("ahead").to_numpy().astype(np.int64), doc, t.column("pos").to_numpy(), length)
        yield from pa.Table.from_arrays([pa.array(row_doc[doc]), pa.array(row_text[doc]), pa.array(start, pa.int64()), pa.array(stop, pa.int64()), pa.nulls(len(doc), pa.binary())], names).to_batches(20_000)
        for i in range(0, len(strings), 20_000):
            d, p, s = zip(*strings[i : i + 20_000])
            of = np.array(d, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(row_doc[of]), pa.array(row_text[of]), pa.array(p, pa.int64()), pa.nulls(len(d), pa.int64()), pa.array([hashlib.blake2b(x, digest_size=16).digest() for x in s], pa.binary())], names)

    names = [c.split()[0] for c in FOUND.split(", ")]
    lead = F.expr(f"substring(piece, ahead + 1, {GRAM})")
    return cut.repartitionByRange(buckets, lead, *KEY, "pos").select(*KEY, "pos", "ahead", "piece").mapInArrow(run, FOUND)


def repeated_runs(docs: DataFrame, length: int = 100) -> DataFrame:
    """Key and `cut`, the byte runs (a, b) that repeat earlier strings, of <row_doc, row_text, text>;
    runs may overlap."""
    counted = anchor_grams(docs, length).groupBy("gram").agg(F.sum("n").alias("n")).where("n > 1")
    repeated = stored(counted, "repeated-grams")
    at = join_counted(anchor_places(docs, length), repeated, "gram", [*KEY, "place"])
    places = at.groupBy(*KEY).agg(F.collect_list("place").alias("places"))
    cut = stored(suffixes(docs, places, length), "suffixes")
    strings = cut.agg(F.coalesce(F.sum(F.octet_length("piece") - (length - 1)), F.lit(0)).alias("n")).first()["n"]
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    found = stored(solved(cut, max(least, -(-strings // BUCKET_STRINGS)), length), "suffix-runs")
    edge = found.where("string is not null").select(*KEY, "start", "string")
    first = edge.groupBy("string").agg(F.min(F.struct(*KEY, "start")).alias("first"), F.count("*").alias("n")).where("n > 1").select("string", "first")
    is_first = F.struct(*KEY, "start") == F.col("first")
    across = edge.join(first, "string").where(~is_first).select(*KEY, F.col("start").alias("a"), (F.col("start") + length).alias("b"))
    within = found.where("string is null").select(*KEY, F.col("start").alias("a"), F.col("stop").alias("b"))
    return within.union(across).groupBy(*KEY).agg(F.collect_list(F.struct("a", "b")).alias("cut"))


def removed_mask(size: int, cuts: list[dict]) -> np.ndarray:
    edge = np.zeros(size + 1, np.int64)
    if cuts:
        a, b = (np.minimum(np.fromiter((c[k] for c in cuts), np.int64, len(cuts)), size) for k in ("a", "b"))
        np.add.at(edge, a, 1)
        np.add.at(edge, b, -1)
    return np.cumsum(edge[:-1]) > 0


def whole_characters(raw: np.ndarray, gone: np.ndarray) -> np.ndarray:
    """The removed bytes less those of characters that would lose a part only."""
    if not gone.any():
        return gone
    name = np.cumsum((raw & 0xC0) != 0x80)
    kept = np.zeros(name[-1] + 1, bool)
    kept[name[~gone]] = True
    return gone & ~kept[name]


KEPT = "n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept string"


def remove_repeats(docs: DataFrame, length: int = 100, carry: list[str] | None = None) -> DataFrame:
    """The `carry` columns (doc_id as a long, if none are named) and KEPT of every row; `kept` holds
    what is left, but for characters that lost a part only, which it keeps whole, while the counts
    and the digest are of the bytes."""
    if carry is None:
        docs, carry = docs.withColumn("doc_id", F.col("doc_id").cast("long")), ["doc_id"]
    rows = row_keys(docs)
    held = [f"c{i}" for i in range(len(carry))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cuts = batch.column(1).to_pylist()
            for at, stop, data, off in unpacked(batch.column(0)):
                removed, runs, digests, kept = [], [], [], []
                for i in range(stop - at):
                    raw = data[off[i] : off[i + 1]]
                    gone = removed_mask(len(raw), cuts[at + i])
                    removed.append(int(gone.sum())), runs.append(int(np.count_nonzero(np.diff(gone.astype(np.int8), prepend=0) == 1)))
                    digests.append(hashlib.sha256(raw[~gone].tobytes()).hexdigest())
                    kept.append(raw[~whole_characters(raw, gone)].tobytes())
                made = [pa.array(np.diff(off), pa.int64()), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(digests, pa.string()), pa.array(kept, pa.binary()).cast(pa.string())]
                yield pa.RecordBatch.from_arrays([*(c.slice(at, stop - at) for c in batch.columns[2:]), *made], names)

    made = StructType.fromDDL(KEPT).fields
    names = held + [f.name for f in made]
    types = {f.name: f.dataType for f in docs.schema.fields}
    cuts = repeated_runs(rows.select(*KEY, F.col("text").cast("string").alias("text")), length)
    whole = rows.select(*KEY, F.col("text").cast("string").alias("text"), *(F.col(f"`{c}`").alias(h) for c, h in zip(carry, held)))
    both = packed(whole, KEY + held).join(cuts, KEY, "left").select("packed", "cut", *held)
    return both.mapInArrow(run, StructType([StructField(h, types[c]) for c, h in zip(carry, held)] + made)).toDF(*carry, *(f.name for f in made))
