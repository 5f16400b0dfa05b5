"""Near-duplicate groups by b-bit MinHash, confirmed on full shingle sets.

Each text becomes its set of distinct word shingles, 128 minima of it in 32 bands of
four, and the low four bits of the minima packed into eight 64-bit words. Texts of the
same set are one class, represented by its smallest doc_id; only classes go on.

1. Classes that share a band's minima are candidates. In each band bucket every class
   is compared with one pivot; the packed signatures' bit count, corrected for chance
   agreement of four-bit values, leaves pairs near the threshold or above.
2. The pairs are confirmed on their full sets; links are joined to components.
3. In buckets that still hold several components, classes that may be linked across
   components by the estimate are compared in full on their sets, in blocks of bounded
   size, of which only links that join something leave.

A pair of Jaccard similarity 0.8 misses all bands with probability 5e-8, and the
estimate's margin is above five standard deviations. Pairs within a component that is
already known need no test, so copies are never expanded into all pairs.

Null or wordless text has an empty set, is linked with nothing and kept; a text of
fewer words than a shingle is one shingle. Repeated rows and ties are one class; rows
that repeat a doc_id with another text are judged by their own text. A null doc_id comes
after all others: a group of such rows only has a null component_id, and its row of the
least hash of the text is kept. Empty tables give no rows. Other columns are not carried.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytescan import LOWER, SPACES, distinct_by_text, mix, prefix_sums, shingles, span_hash, words
from .common import NO_ID, ids_name_rows, mapped, packed, row_keys, stored, unpacked

N_MINIMA, ROWS, BITS = 128, 4, 4
BANDS = N_MINIMA // ROWS
PACKED_WORDS = N_MINIMA * BITS // 64
#: Below the threshold by this much the estimate still goes to the full sets.
MARGIN = 0.2
#: Classes in a block of a bucket that is compared in full, and members of their sets.
BLOCK, BLOCK_MEMBERS = 2048, 2_000_000
_draw = np.random.default_rng(4242)
FACTORS = _draw.integers(1, 1 << 63, N_MINIMA, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
OFFSETS = _draw.integers(0, 1 << 63, N_MINIMA, dtype=np.uint64)
SIGNED = "n_shingles long, cls binary, minima binary, bits array<long>"
KEY = ["row_doc", "row_text"]


def shingle_sets(data: np.ndarray, off: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes, text by text, and their number in each text."""
    low = LOWER[data]
    start, end, count = words(low, off, SPACES)
    run, of = shingles(span_hash(prefix_sums(low), start, end), count, k)
    return distinct_by_text(run, of, len(count))


def class_names(values: np.ndarray, count: np.ndarray) -> list[bytes]:
    """128 bits that texts of equal sets, and with overwhelming likelihood no others, share."""
    stop = np.cumsum(count)
    sums = []
    for salt in (0x243F6A8885A308D3, 0x13198A2E03707344):
        total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(values ^ np.uint64(salt)))))
        sums.append(mix(total[stop] - total[stop - count] + count.astype(np.uint64) * np.uint64(salt | 1)))
    both = np.stack(sums, 1).tobytes()
    return [both[i : i + 16] for i in range(0, len(both), 16)]


def minima(values: np.ndarray, count: np.ndarray) -> np.ndarray:
    """texts x 128 minima (their high 32 bits); texts of empty sets get zeros."""
    out = np.zeros((len(count), N_MINIMA), np.uint32)
    real = np.flatnonzero(count)
    first = (np.cumsum(count) - count)[real]
    # Runs of texts that fit the cache; a longer text is a run of its own.
    cuts = [0, *(np.flatnonzero(np.diff(first // 32_768)) + 1).tolist(), len(real)]
    for a, b in zip(cuts, cuts[1:]):
        if a == b:
            continue
        part = values[first[a] : first[b] if b < len(real) else None]
        at, work = first[a:b] - first[a], np.empty_like(part)
        for j in range(N_MINIMA):
            np.multiply(part, FACTORS[j], out=work)
            np.add(work, OFFSETS[j], out=work)
            out[real[a:b], j] = np.minimum.reduceat(work, at) >> np.uint64(32)
    return out


def low_bits(m: np.ndarray) -> np.ndarray:
    """The low bits of the minima, sixteen in each 64-bit word."""
    # The minima's own low bits lean to small values; a finaliser evens them out.
    v = mix(m.astype(np.uint64) + np.arange(N_MINIMA, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) & np.uint64((1 << BITS) - 1)
    v = v.reshape(len(m), PACKED_WORDS, 64 // BITS) << (np.arange(64 // BITS, dtype=np.uint64) * np.uint64(BITS))
    return np.bitwise_or.reduce(v, axis=2)


def signed(docs: DataFrame, k: int) -> DataFrame:
    """Key and SIGNED of every row."""

    def start() -> Callable[[np.ndarray, np.ndarray], list[pa.Array]]:
        def function(data: np.ndarray, off: np.ndarray) -> list[pa.Array]:
            values, count = shingle_sets(data, off, k)
            m = minima(values, count)
            bits = pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1) * PACKED_WORDS, pa.int32()), pa.array(low_bits(m).view(np.int64).ravel()))
            raw = m.tobytes()
            return [pa.array(count, pa.int64()), pa.array(class_names(values, count), pa.binary()), pa.array([raw[i : i + 4 * N_MINIMA] for i in range(0, len(raw), 4 * N_MINIMA)], pa.binary()), bits]

        return function

    return mapped(docs, KEY, start, SIGNED)


def estimate(a: str, b: str) -> Column:
    """Jaccard similarity by bit counts of two packed signatures, corrected for chance."""
    lanes = F.lit(0x1111111111111111)
    unlike = F.lit(0)
    for j in range(PACKED_WORDS):
        x = F.col(f"{a}.bits")[j].bitwiseXOR(F.col(f"{b}.bits")[j])
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        unlike = unlike + F.bit_count(x.bitwiseAND(lanes))
    chance = 2.0**-BITS
    return (F.lit(1.0 - chance) - unlike / F.lit(float(N_MINIMA))) / F.lit(1.0 - chance)


def sizes_allow(a: Column, b: Column, percent: int) -> Column:
    return F.least(a, b) * 100 >= F.greatest(a, b) * percent


def pivot_pairs(members: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Pairs a, b of a class and the pivot of one of its buckets that may be similar enough."""
    pivots = members.groupBy("bucket").agg(F.min("cls").alias("pivot"))
    pairs = members.join(pivots, "bucket").where("cls <> pivot").select("cls", "pivot").distinct()
    near = pairs.join(classes.alias("a"), F.col("a.cls") == pairs["cls"]).join(classes.alias("b"), F.col("b.cls") == pairs["pivot"])
    return near.where(sizes_allow(F.col("a.n_shingles"), F.col("b.n_shingles"), percent)).where(estimate("a", "b") >= percent / 100 - MARGIN).select(F.col("a.cls").alias("a"), F.col("b.cls").alias("b"))


def grouped(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Tables of whole groups of a sorted partition, with the groups' first rows and the end."""

    def firsts(t: pa.Table) -> np.ndarray:
        new = np.zeros(t.num_rows, bool)
        new[:1] = True
        for k in keys:
            v = t.column(k).to_numpy()
            new[1:] |= v[1:] != v[:-1]
        return np.flatnonzero(new)

    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        t = pa.Table.from_batches(held)
        at = firsts(t)
        if len(at) > 1:
            yield t.slice(0, at[-1]).combine_chunks(), at
            held = t.slice(at[-1]).combine_chunks().to_batches()
    if held:
        t = pa.Table.from_batches(held).combine_chunks()
        yield t, np.append(firsts(t), t.num_rows)


def mixed_blocks(members: DataFrame, of: DataFrame) -> DataFrame:
    """bucket, i, j, own, comp, cls: buckets of several components as pairs of blocks of bounded size;
    a class is in each pair of blocks that its own block is one of. Where members have n_shingles,
    a block is bounded by them as well."""
    weight = F.sum("n_shingles") if "n_shingles" in members.columns else F.lit(0)
    m = members.join(of, "cls", "left").withColumn("comp", F.coalesce("root", "cls")).drop("root")
    mixed = m.groupBy("bucket").agg(F.min("comp").alias("x"), F.max("comp").alias("y"), F.ceil(F.greatest(F.count("*") / BLOCK, weight / BLOCK_MEMBERS)).cast("int").alias("blocks")).where("x <> y").select("bucket", "blocks")
    m = m.join(mixed, "bucket").withColumn("own", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
    m = m.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return m.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "comp", "cls")


def dealt(blocks: DataFrame) -> DataFrame:
    return blocks.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j")


def block_rows(t: pa.Table, first: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For each pair of blocks: its first row, and the rows on either side of the comparison."""
    i, j, own = (t.column(c).to_numpy() for c in ("i", "j", "own"))
    for at, stop in zip(first[:-1].tolist(), first[1:].tolist()):
        rows = np.arange(at, stop)
        same = i[at] == j[at]
        yield at, rows if same else rows[own[at:stop] == i[at]], rows if same else rows[own[at:stop] == j[at]]


def promising(members: DataFrame, classes: DataFrame, of: DataFrame, percent: int) -> DataFrame:
    """bucket and cls of the classes that, by the estimate, may be linked with a class of another
    component in their bucket. The pairs themselves are not written."""
    least = 1.0 - 2.0**-BITS - (percent / 100 - MARGIN) * (1.0 - 2.0**-BITS)
    most_unlike = int(np.floor(least * N_MINIMA + 1e-9))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lanes = np.uint64(0x1111111111111111)
        for t, first in grouped(batches, ["bucket", "i", "j"]):
            n = t.column("n_shingles").to_numpy()
            comp = np.unique(np.array(t.column("comp").to_pylist(), object), return_inverse=True)[1]
            bits = t.column("bits").combine_chunks().flatten().to_numpy().view(np.uint64).reshape(-1, PACKED_WORDS)
            found = np.zeros(t.num_rows, bool)
            for _, left, right in block_rows(t, first):
                for s in range(0, len(left), 256):
                    x = left[s : s + 256]
                    ok = (comp[x][:, None] != comp[right]) & (np.minimum(n[x][:, None], n[right]) * 100 >= np.maximum(n[x][:, None], n[right]) * percent)
                    p, q = np.nonzero(ok)
                    p, q = x[p], right[q]
                    d = bits[p] ^ bits[q]
                    d |= d >> np.uint64(1)
                    d |= d >> np.uint64(2)
                    near = np.bitwise_count(d & lanes).sum(1) <= most_unlike
                    found[p[near]] = True
                    found[q[near]] = True
            yield from t.select(["bucket", "cls"]).filter(pa.array(found)).to_batches(10_000)

    rows = mixed_blocks(members, of).join(classes, "cls").select("bucket", "i", "j", "own", "comp", "cls", "n_shingles", "bits")
    return dealt(rows).mapInArrow(run, "bucket long, cls binary").distinct()


def shared_sizes(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """How many members each left set shares with each right set."""
    rows = np.union1d(left, right)
    sizes = np.array([len(sets[r]) for r in rows])
    values, back, times = np.unique(np.concatenate([sets[r] for r in rows]), return_inverse=True, return_counts=True)
    # Members of one set only are shared by no two.
    column = np.cumsum(times > 1) - 1
    keep = times[back] > 1
    row, col = np.repeat(np.arange(len(rows)), sizes)[keep], column[back[keep]]
    a, b = np.searchsorted(rows, left), np.searchsorted(rows, right)
    out = np.zeros((len(left), len(right)), np.float32)
    for c in range(0, int(column[-1]) + 1 if len(column) else 0, 2048):
        part = np.zeros((len(rows), 2048), np.float32)
        here = (col >= c) & (col < c + 2048)
        part[row[here], col[here] - c] = 1
        out += part[a] @ part[b].T
    return out


def cross_links(members: DataFrame, classes: DataFrame, sets: DataFrame, of: DataFrame, percent: int) -> DataFrame:
    """Links a, b across components by the full sets; of links that join what a block's earlier links
    have joined already, none is written, so a block has fewer links than classes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t, first in grouped(batches, ["bucket", "i", "j"]):
            full = [np.frombuffer(x.as_buffer(), np.uint64) for x in t.column("members").combine_chunks()]
            n = np.array([len(x) for x in full])
            comp = np.unique(np.array(t.column("comp").to_pylist(), object), return_inverse=True)[1]
            a_out, b_out = [], []
            for _, left, right in block_rows(t, first):
                up: dict[int, int] = {}

                def top(c: int, up: dict[int, int] = up) -> int:
                    while up.get(c, c) != c:
                        up[c] = up.get(up[c], up[c])
                        c = up[c]
                    return c

                for s in range(0, len(left), 256):
                    x = left[s : s + 256]
                    both = shared_sizes(full, x, right)
                    link = (100 * both >= percent * (n[x][:, None] + n[right] - both)) & (comp[x][:, None] != comp[right])
                    for p, q in zip(*np.nonzero(link)):
                        u, v = top(int(comp[x[p]])), top(int(comp[right[q]]))
                        if u != v:
                            up[u] = v
                            a_out.append(x[p]), b_out.append(right[q])
            cls = t.column("cls")
            yield from pa.Table.from_arrays([cls.take(pa.array(v, pa.int64())) for v in (a_out, b_out)], ["a", "b"]).to_batches(10_000)

    sized = members.join(classes.select("cls", "n_shingles"), "cls")
    rows = mixed_blocks(sized, of).join(sets, "cls").select("bucket", "i", "j", "own", "comp", "cls", "members")
    return dealt(rows).mapInArrow(run, "a binary, b binary").distinct()


def full_sets(docs: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """cls and its full set (sorted shingle hashes, packed) for wanted (cls, rep), of keyed docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            want = batch.column(1).to_pylist()
            for at, stop, data, off in unpacked(batch.column(0)):
                values, count = shingle_sets(data, off, k)
                names, ends = class_names(values, count), np.cumsum(count)
                own = [i for i in range(stop - at) if names[i] == want[at + i]]
                yield pa.RecordBatch.from_arrays([pa.array([names[i] for i in own], pa.binary()), pa.array([values[ends[i] - count[i] : ends[i]].tobytes() for i in own], pa.binary())], ["cls", "members"])

    rep = wanted.select("rep.*", "cls")
    return packed(docs, KEY).join(rep, KEY).select("packed", "cls").mapInArrow(run, "cls binary, members binary")


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose full sets are similar enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                u, v = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(np.intersect1d(u, v, assume_unique=True))
                keep.append(100 * both >= percent * (len(u) + len(v) - both))
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    both = pairs.join(sets.select(F.col("cls").alias("a"), F.col("members").alias("x")), "a").join(sets.select(F.col("cls").alias("b"), F.col("members").alias("y")), "b")
    return both.select("a", "b", "x", "y").mapInArrow(run, "a binary, b binary")


def components(links: DataFrame, label: str = "near-stars") -> DataFrame:
    """cls and root (the least class) of every linked class that is not itself a root.

    Alternating star contraction: each class hands its larger neighbours, then its
    smaller ones, to the least class it knows, until every component is a star.
    """
    e = stored(links.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi <> lo").distinct(), label)
    seen = None
    while True:
        mark = e.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("hi", "lo")).alias("x")).first()
        if mark == seen or not mark["n"]:
            return e.select(F.col("hi").alias("cls"), F.col("lo").alias("root"))
        seen = mark
        both = e.union(e.select("lo", "hi")).toDF("u", "v")
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        e = stored(small.union(least.select("hi", F.col("m").alias("lo"))).distinct(), label)


def first_copies(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """docs, with all their columns, but of each near-duplicate group one document only."""
    alone = ids_name_rows(docs)
    found = near_duplicates(docs, k, percent, alone).where("stays").select(*KEY)
    whole = row_keys(docs.select("doc_id", "text", F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("whole")), alone).select(*KEY, "whole")
    kept = whole.join(found if alone else found.distinct(), KEY, "left_semi")
    return (kept if alone else kept.dropDuplicates(KEY)).select("whole.*")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, alone: bool | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row. More: its key row_doc and row_text,
    and `stays`, true for one key of each group only, where kept is true for each row whose doc_id
    is the group's."""
    alone = ids_name_rows(docs) if alone is None else alone
    d = row_keys(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), alone)
    rows = stored(signed(d, k), "minhash")
    reps = rows.where("n_shingles > 0").groupBy("cls").agg(F.min(F.struct(*KEY)).alias("rep"))
    classes = rows.join(reps, "cls").where(F.struct(*KEY) == F.col("rep")).select("cls", "n_shingles", "minima", "bits")
    keys = F.array(*(F.xxhash64(F.lit(j), F.substring("minima", 4 * ROWS * j + 1, 4 * ROWS)) for j in range(BANDS)))
    bands = classes.select("cls", F.explode(keys).alias("bucket"))
    shared = bands.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").select("bucket")
    members = stored(bands.join(shared, "bucket"), "band-members")
    # Only classes that share a bucket are looked at again.
    again = members.select("cls").distinct()
    classes = stored(classes.select("cls", "n_shingles", "bits").join(again, "cls", "left_semi").dropDuplicates(["cls"]), "near-classes")
    sets = stored(full_sets(d.select(*KEY, "text"), reps.join(again, "cls", "left_semi"), k).dropDuplicates(["cls"]), "near-sets")
    links = stored(confirmed(pivot_pairs(members, classes, percent), sets, percent), "near-links")
    of = components(links)
    left = stored(members.join(promising(members, classes, of, percent), ["bucket", "cls"], "left_semi"), "promising")
    of = components(links.union(cross_links(left, classes, sets, of, percent)))
    named = reps.join(of, "cls", "left").withColumn("root", F.coalesce("root", "cls"))
    smallest = named.groupBy("root").agg(F.min("rep").alias("chief"))
    by_class = named.join(smallest, "root").select("cls", "chief")
    out = rows.select(*KEY, "n_shingles", "cls").join(by_class, "cls", "left")
    doc = F.when(F.col("row_doc") < NO_ID, F.col("row_doc"))
    own = F.when(F.col("n_shingles") > 0, F.col("chief")).otherwise(F.struct(*KEY))
    component = F.when(own["row_doc"] < NO_ID, own["row_doc"])
    out = out.select(doc.alias("doc_id"), "n_shingles", component.alias("component_id"), *KEY, (own == F.struct(*KEY)).alias("stays"))
    kept = F.when(F.col("doc_id").isNull(), F.col("stays")).otherwise(F.col("component_id").eqNullSafe(F.col("doc_id")))
    return out.withColumn("kept", kept).select("doc_id", "n_shingles", "component_id", "kept", *KEY, "stays")
