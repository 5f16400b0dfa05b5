"""Quality rules with thresholds that follow each language and source.

Fixed rules come first (too few words, mostly repeated word triples). The adaptive
ones replace fixed cutoffs: each measure of the documents that pass goes into a
quantile sketch per (language, source), a histogram whose buckets keep six leading
bits, so two sketches merge by adding counts and a quantile is off by 1/64 of itself
at most. A group's fences lie `spread` interquartile ranges (or a least width)
outside its quartiles; groups of fewer than `least_docs` documents take the fences of
their language's merged sketch, and languages too small those of all documents.
A document outside a fence of its group is dropped by the joined filter.

Null text has no words (base_failed); empty likewise; null language or source is a
group of its own. Repeated rows are judged one by one and all count. An empty table
gives no rows. One numpy pass holds a slice of texts, or one longer text.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .bytescan import SPACES, distinct_by_text, mix, owners, prefix_sums, span_hash, words
from .common import slices, text_buffers

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SYMBOLS = np.zeros(256, bool)
SYMBOLS[[*b"#*$%&|<>"]] = True
#: Measure, its integer expression, least width of the quartiles' distance, and whether low values fail too.
MEASURES = (
    ("chars_per_100_words", "100 * word_chars div nullif(n_words, 0)", 60, True),
    ("symbols_per_1000_words", "1000 * n_symbols div nullif(n_words, 0)", 20, False),
    ("repeats_per_1000_words", "1000 * n_repeat_words div nullif(n_words, 0)", 50, False),
    ("dup_lines_per_1000_words", "1000 * n_dup_lines div nullif(n_words, 0)", 10, False),
)


def per_text(mark: np.ndarray, off: np.ndarray) -> np.ndarray:
    total = np.zeros(len(mark) + 1, np.int64)
    np.cumsum(mark, out=total[1:])
    return total[off[1:]] - total[off[:-1]]


def text_counts(data: np.ndarray, off: np.ndarray) -> list[np.ndarray]:
    """The COUNTS of each text."""
    n = len(off) - 1
    start, end, n_words = words(data, off)
    sums = prefix_sums(data)
    inside = ~SPACES[data]
    word_chars = per_text(inside & ((data & 0xC0) != 0x80), off)
    n_symbols = per_text(SYMBOLS[data], off)

    breaks = np.flatnonzero(data == 10)
    first, last = np.sort(np.concatenate((off[:-1], breaks + 1))), np.sort(np.concatenate((off[1:], breaks)))
    real = np.searchsorted(start, last) > np.searchsorted(start, first)
    first, last = first[real], last[real]
    of = np.searchsorted(off, first, "right") - 1
    _, distinct = distinct_by_text(span_hash(sums, first, last), of, n)
    n_dup_lines = np.bincount(of, minlength=n) - distinct

    h, doc = span_hash(sums, start, end), owners(n_words)
    covered = np.zeros(len(h), bool)
    if len(h) > 2:
        at = np.flatnonzero(doc[:-2] == doc[2:])
        key = mix((h[at] * np.uint64(3) + h[at + 1]) * np.uint64(0x9FB21C651E98DF25) + h[at + 2])
        key = mix(key ^ mix(doc[at].astype(np.uint64) + np.uint64(1)))
        order = np.argsort(key)
        same = key[order][1:] == key[order][:-1]
        twice = np.zeros(len(at), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        for j in range(3):
            covered[at[twice] + j] = True
    return [n_words, word_chars, n_symbols, n_dup_lines, np.bincount(doc[covered], minlength=n)]


def with_counts(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source (null as empty) and the COUNTS of each whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            counts = text_counts(*text_buffers(batch.column(3)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), *(pa.array(c, pa.int64()) for c in counts)], ["doc_id", "lang", "source", *COUNTS])

    cols = [F.col("doc_id").cast("long").alias("doc_id"), *(F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("lang", "source")), F.col("text").cast("string").alias("text")]
    return docs.select(*cols).mapInArrow(run, "doc_id long, lang string, source string, " + ", ".join(f"{c} long" for c in COUNTS))


def base_failed() -> Column:
    return F.expr("n_words < 50 or 100 * n_repeat_words > 50 * n_words")


def bucket(v: Column) -> Column:
    """The least value of v's bucket: v cut to its six leading bits."""
    step = F.pow(F.lit(2.0), F.greatest(F.length(F.bin(v)) - 6, F.lit(0))).cast("long")
    return F.floor(v / step).cast("long") * step


def sketches(measured: DataFrame) -> DataFrame:
    """lang, source, measure, bucket, n: one mergeable histogram per group and measure."""
    rows = measured.select("lang", "source", F.explode(F.array(*(F.struct(F.lit(m).alias("measure"), F.expr(e).cast("long").alias("v")) for m, e, _, _ in MEASURES))).alias("x"))
    return rows.select("lang", "source", "x.measure", bucket(F.col("x.v")).alias("bucket")).groupBy("lang", "source", "measure", "bucket").agg(F.count("*").alias("n"))


def merged(sk: DataFrame, keys: list[str]) -> DataFrame:
    """The sketches merged to coarser groups."""
    return sk.groupBy(*keys, "measure", "bucket").agg(F.sum("n").alias("n"))


def quartiles(sk: DataFrame, keys: list[str]) -> DataFrame:
    """Per group and measure: documents, first and third quartile by the sketch."""
    group = W.partitionBy(*keys, "measure")
    ranked = sk.withColumns({"below": F.sum("n").over(group.orderBy("bucket")), "docs": F.sum("n").over(group)})
    return ranked.groupBy(*keys, "measure").agg(
        F.max("docs").alias("docs"),
        F.min(F.when(F.col("below") * 4 >= F.col("docs"), F.col("bucket"))).alias("q1"),
        F.min(F.when(F.col("below") * 4 >= F.col("docs") * 3, F.col("bucket"))).alias("q3"),
    )


def fences(sk: DataFrame, spread: int, least_docs: int) -> DataFrame:
    """One row per (lang, source): docs and a low and a high fence for each measure."""
    by_lang = merged(sk, ["lang"])
    own = quartiles(sk, ["lang", "source"])
    lang = quartiles(by_lang, ["lang"]).select("lang", "measure", F.col("docs").alias("docs_l"), F.col("q1").alias("q1_l"), F.col("q3").alias("q3_l"))
    everything = quartiles(merged(by_lang, []), []).select("measure", F.col("q1").alias("q1_a"), F.col("q3").alias("q3_a"))
    pick = lambda q: F.when(F.col("docs") >= least_docs, F.col(q)).when(F.col("docs_l") >= least_docs, F.col(f"{q}_l")).otherwise(F.col(f"{q}_a"))
    got = own.join(lang, ["lang", "measure"]).join(everything, "measure").select("lang", "source", "measure", pick("q1").alias("q1"), pick("q3").alias("q3"))
    cut = []
    for m, _, width, both in MEASURES:
        reach = F.greatest(F.col("q3") - F.col("q1"), F.lit(width)) * spread
        here = F.col("measure") == m
        cut.append(F.max(F.when(here, F.col("q3") + reach)).alias(f"{m}_high"))
        if both:
            cut.append(F.max(F.when(here, F.col("q1") - reach)).alias(f"{m}_low"))
    return got.groupBy("lang", "source").agg(*cut)


def quality_filter(docs: DataFrame, spread: int = 4, least_docs: int = 200) -> DataFrame:
    """doc_id, COUNTS, base_failed and kept of every row."""
    from .common import stored

    measured = stored(with_counts(docs), "quality").withColumn("base_failed", base_failed())
    cut = fences(sketches(measured.where("not base_failed")), spread, least_docs)
    within = []
    for m, e, _, both in MEASURES:
        # A group without a passing document has no fences; nothing in it needs them.
        within.append(F.coalesce(F.expr(e) <= F.col(f"{m}_high"), F.lit(True)))
        if both:
            within.append(F.coalesce(F.expr(e) >= F.col(f"{m}_low"), F.lit(True)))
    return measured.join(cut, ["lang", "source"], "left").select("doc_id", *COUNTS, "base_failed", (~F.col("base_failed") & reduce(lambda a, b: a & b, within)).alias("kept"))
