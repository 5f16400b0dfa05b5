"""WARC writing, reading, and an external merge of capture runs by URL key and time.

Writing: one WARC/1.1 record per page, by Spark's text writer into gzip files whose
record separator is the two line ends that close a record, so each file is a plain
WARC archive. Of records with equal payloads of at least `least_revisit` bytes the one
with the largest page_id is a response, the others are revisits without a payload.

Reading: each archive streams through a task and is parsed by its headers and
Content-Length, so that a task holds one record, into one capture run of at most
`RECORDS_PER_ARCHIVE` entries, sorted by (URL key, time, page) and written. Sampled
splitters cut the runs into ranges of about `RANGE_ENTRIES` entries; in each range a
loser tree merges the runs' parts into capture histories, so the ranges one after the
other are the global order, and no task holds more than a range.

A page's capture time is made up from its page_id: so many seconds after the first, by
the remainder of a span of some years.

Null html is an empty payload, null url an empty URL key; repeated page_ids give
records of their own; an empty table gives no archive and no rows. Other columns of
the pages are not written.
"""

from __future__ import annotations

import hashlib
import io
from collections.abc import Callable, Iterator
from itertools import groupby
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import new_path
from .common import held_table, join_counted, stored

RECORD_END = "\r\n\r\n"
#: Seconds of the first page's capture time; a page's own time is its page_id later.
FIRST_CAPTURE = 1_700_000_000
CAPTURE_SPAN = 1 << 28
#: Records in one archive, and so entries in one capture run, at most.
RECORDS_PER_ARCHIVE = 5_000
#: Entries that one range merges, on average.
RANGE_ENTRIES = 100_000
#: payload_bytes is that of the block, null for revisits, whose block is empty.
ENTRY = "url_key string, captured_at long, page_id long, run string, place int, offset long, record_type string, payload_bytes long, payload_digest string, refers_to long"
_ENTRY_ARROW = pa.schema([(c.split()[0], {"string": pa.string(), "long": pa.int64(), "int": pa.int32()}[c.split()[1]]) for c in ENTRY.split(", ")])


def pages_with_types(pages: DataFrame, least_revisit: int = 1000) -> DataFrame:
    """page_id, url, html, payload_bytes, payload_digest and refers_to (null: a response)."""
    p = pages.select(
        F.col("page_id").cast("long").alias("page_id"),
        F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"),
        F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"),
    ).withColumns({"payload_bytes": F.octet_length("html").cast("long"), "payload_digest": F.sha1(F.col("html").cast("binary"))})
    shared = (
        p.where(F.col("payload_bytes") >= least_revisit)
        .groupBy("payload_digest")
        .agg(F.max("page_id").alias("first_page"), F.count("*").alias("copies"))
        .where("copies > 1")
        .select("payload_digest", "first_page")
    )
    # Rows that repeat the chosen page_id are responses too.
    return p.join(shared, "payload_digest", "left").withColumn(
        "refers_to", F.when((F.col("payload_bytes") >= least_revisit) & (F.col("first_page") != F.col("page_id")), F.col("first_page"))
    ).drop("first_page")


def record_text(typed: DataFrame) -> DataFrame:
    """One string column: header, empty line and block of each record."""
    revisit = F.col("refers_to").isNotNull()
    body = F.when(revisit, F.lit("")).otherwise(F.col("html"))
    # Spaces and control characters would end a header line early.
    uri = F.regexp_replace("url", r"[\x00-\x20\x7F]", "%20")
    # Dates and times of day, not timestamps, which the session's time zone would shift.
    seconds = F.lit(FIRST_CAPTURE) + F.pmod(F.coalesce("page_id", F.lit(0)), F.lit(CAPTURE_SPAN))
    day, second = F.floor(seconds / 86400), F.pmod(seconds, F.lit(86400))
    clock = F.format_string("%02d:%02d:%02d", F.floor(second / 3600), F.floor(second / 60) % 60, second % 60)
    lines = [
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.when(revisit, F.lit("revisit")).otherwise(F.lit("response"))),
        F.concat(F.lit("WARC-Record-ID: <urn:page:"), F.coalesce(F.col("page_id").cast("string"), F.lit("")), F.lit(">")),
        F.concat(F.lit("WARC-Date: "), F.date_from_unix_date(day.cast("int")).cast("string"), F.lit("T"), clock, F.lit("Z")),
        F.concat(F.lit("WARC-Target-URI: "), uri),
        F.concat(F.lit("WARC-Payload-Digest: sha1:"), F.col("payload_digest")),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To: <urn:page:"), F.col("refers_to").cast("string"), F.lit(">"))),
        F.lit("Content-Type: text/html"),
        F.concat(F.lit("Content-Length: "), F.octet_length(body).cast("string")),
    ]
    return typed.select(F.concat(F.concat_ws("\r\n", *lines), F.lit(RECORD_END), body).alias("value"))


def write_archives(pages: DataFrame, path: str, least_revisit: int = 1000) -> None:
    (
        record_text(pages_with_types(pages, least_revisit))
        .write.option("lineSep", RECORD_END)
        .option("compression", "gzip")
        .option("maxRecordsPerFile", RECORDS_PER_ARCHIVE)
        .text(path)
    )


def url_key(url: str) -> str:
    """Host labels reversed, then path and query, lower case: pages of a site sort together."""
    try:
        parts = urlsplit(url)
        host = (parts.hostname or "").removeprefix("www.")
        port = f":{parts.port}" if parts.port not in (None, 80, 443) else ""
    except ValueError:
        return url.lower()
    return ",".join(reversed(host.split("."))) + port + ")" + (parts.path or "/").lower() + ("?" + parts.query.lower() if parts.query else "")


def read_records(stream: io.BufferedIOBase) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """Offset, headers and block of each record of one archive."""
    at = 0
    while line := stream.readline():
        start = at
        at += len(line)
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record at byte {start}")
        headers = {}
        while (line := stream.readline()) not in (b"\r\n", b"\n", b""):
            at += len(line)
            name, _, value = line.decode("utf-8").partition(":")
            headers[name.strip().lower()] = value.strip()
        at += len(line)
        block = stream.read(int(headers["content-length"]))
        at += len(block)
        yield start, headers, block


def _page(urn: str | None) -> int | None:
    digits = (urn or "").removeprefix("<urn:page:").removesuffix(">")
    return int(digits) if digits else None


class _Pieces(io.RawIOBase):
    """The stream that was cut at RECORD_END into pieces."""

    def __init__(self, pieces: Iterator[bytes]):
        self.pieces, self.left = pieces, memoryview(b"")

    def readable(self) -> bool:
        return True

    def readinto(self, into: memoryview) -> int:
        while not self.left:
            piece = next(self.pieces, None)
            if piece is None:
                return 0
            self.left = memoryview(piece + RECORD_END.encode())
        n = min(len(into), len(self.left))
        into[:n], self.left = self.left[:n], self.left[n:]
        return n


def _entry(name: str, at: int, h: dict[str, str], block: bytes) -> tuple:
    from datetime import datetime, timezone

    digest, response = h["warc-payload-digest"].removeprefix("sha1:"), h["warc-type"] == "response"
    if response and hashlib.sha1(block).hexdigest() != digest:
        raise ValueError(f"damaged record at byte {at} of {name}")
    when = int(datetime.strptime(h["warc-date"], "%Y-%m-%dT%H:%M:%SZ").replace(tzinfo=timezone.utc).timestamp())
    return (url_key(h["warc-target-uri"]), when, _page(h["warc-record-id"]), name, 0, at, h["warc-type"], len(block) if response else None, digest, _page(h.get("warc-refers-to")))


def capture_runs(spark: SparkSession, path: str) -> DataFrame:
    """The entries of each archive as one sorted run, with their `place` in it; blocks are checked
    against their digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lines = (x for b in batches for x in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist()))
        for name, pieces in groupby(lines, lambda x: x[0]):
            stream = io.BufferedReader(_Pieces(x[1] for x in pieces))
            rows = [_entry(name, at, h, block) for at, h, block in read_records(stream)]
            rows.sort(key=lambda r: (r[0], r[1], r[2] is not None, r[2] or 0, r[5]))
            columns = [list(c) for c in zip(*rows)] or [[] for _ in _ENTRY_ARROW]
            columns[4] = list(range(len(rows)))
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _ENTRY_ARROW)], schema=_ENTRY_ARROW)

    # A gzip file is one split, its lines come in order.
    lines = spark.read.option("pathGlobFilter", "*.gz").text(path, lineSep=RECORD_END).select(F.col("_metadata.file_name").alias("file"), "value")
    return lines.mapInArrow(run, ENTRY)


def with_revisited_sizes(runs: DataFrame) -> DataFrame:
    """Entries of written runs; a revisit's payload_bytes is that of the response with its digest."""
    revisit = F.col("record_type") == "revisit"
    sizes = stored(runs.groupBy("payload_digest").agg(F.count_if(revisit).alias("n"), F.max("payload_bytes").alias("size")).where("n > 0"), "payload-sizes")
    found = join_counted(runs.where(revisit), sizes, "payload_digest", ["page_id", "run", "offset"])
    return runs.where(~revisit).unionByName(found.withColumn("payload_bytes", F.col("size")).drop("size"))


class LoserTree:
    """Merges sorted runs: each inner node keeps the loser of its match, the winner moves up."""

    def __init__(self, runs: list[Iterator], key: Callable):
        self.runs, self.key = [iter(r) for r in runs], key
        self.k = max(1, len(self.runs))
        self.heads = [next(r, None) for r in self.runs] + [None] * (self.k - len(self.runs))
        self.loser = [-1] * self.k
        for i in range(self.k - 1, -1, -1):
            self._replay(i, building=True)

    def _beats(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        if x is None or y is None:
            return y is None and (x is not None or a < b)
        kx, ky = self.key(x), self.key(y)
        return (kx, a) < (ky, b)

    def _replay(self, i: int, building: bool = False) -> None:
        node = (i + self.k) // 2
        while node:
            held = self.loser[node]
            if building and held < 0:
                self.loser[node] = i
                return
            if held >= 0 and self._beats(held, i):
                self.loser[node], i = i, held
            node //= 2
        self.loser[0] = i

    def __iter__(self) -> Iterator:
        while (head := self.heads[i := self.loser[0]]) is not None:
            yield head
            self.heads[i] = next(self.runs[i], None)
            self._replay(i)


def merge_runs(runs: DataFrame, ranges: int) -> DataFrame:
    """Globally ordered entries with `partition` and `position`, their place in that order."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        at, whole = TaskContext.get().partitionId(), held_table(batches)
        if whole is None:
            return
        names = whole.column("run").to_pylist()
        starts = [0, *(i for i in range(1, len(names)) if names[i] != names[i - 1]), len(names)]
        keys = [(u, t, p is not None, p or 0, r, o) for u, t, p, r, o in zip(*(whole.column(c).to_pylist() for c in ("url_key", "captured_at", "page_id")), names, whole.column("offset").to_pylist())]
        order = list(LoserTree([iter(range(a, b)) for a, b in zip(starts, starts[1:])], keys.__getitem__))
        merged = whole.take(pa.array(order, pa.int64())).append_column("partition", pa.array([at] * len(order), pa.int32())).append_column("position", pa.array(range(len(order)), pa.int64()))
        yield from merged.to_batches(5000)

    # An exchange mixes the runs; each run's part is put together again by its places in the run.
    dealt = runs.repartitionByRange(ranges, "url_key", "captured_at", "page_id", "run", "offset").sortWithinPartitions("run", "place")
    return dealt.mapInArrow(merge, ENTRY + ", partition int, position long")


def warc_round_trip(pages: DataFrame, least_revisit: int = 1000, path: str | None = None) -> DataFrame:
    """Write archives, read them back, merge their runs: the ordered capture index."""
    spark = pages.sparkSession
    path = path or new_path(spark, "warc")
    write_archives(pages, path, least_revisit)
    runs = stored(capture_runs(spark, path), "capture-runs")
    ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-runs.count() // RANGE_ENTRIES))
    return merge_runs(with_revisited_sizes(runs), ranges)
