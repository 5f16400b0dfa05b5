"""Tables, shared storage and batch slicing that the text operators have in common."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from ..storage import stored as stored_table

#: Bytes of text that one numpy pass handles, so that its arrays stay near the cache; a longer
#: single text is a pass of its own.
SLICE_BYTES = 1 << 17


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored(df: DataFrame, label: str) -> DataFrame:
    """df written to the shared folder and read back, compressed well: texts are long."""
    return stored_table(df, label, compression="zstd")


#: What stands for a null doc_id in a row's key.
NO_ID = (1 << 63) - 1


def ids_name_rows(docs: DataFrame) -> bool:
    """Whether every row has a doc_id of its own."""
    return docs.select(F.col("doc_id").cast("long").alias("d")).groupBy("d").count().where("d is null or count > 1").isEmpty()


def row_keys(docs: DataFrame, alone: bool | None = None) -> DataFrame:
    """docs with `row_doc` and `row_text`, which tell rows apart by doc_id and text.

    row_doc is doc_id, null after all others (as the greatest long); row_text a hash of the text, but 0 where every
    doc_id names one row (`alone`), so that it costs nothing there. Rows alike in both are one
    document.
    """
    doc = F.col("doc_id").cast("long")
    alone = ids_name_rows(docs) if alone is None else alone
    text = F.lit(0).cast("long") if alone else F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")), doc.isNull())
    return docs.withColumns({"row_doc": F.coalesce(doc, F.lit(NO_ID)), "row_text": text})


#: A key of more rows than one in so many is hot, so that there are fewer hot keys than this.
HOT_KEYS = 10_000
#: A key of fewer rows never is.
HOT_ROWS = 5_000


def join_counted(rows: DataFrame, keys: DataFrame, key: str, salt: list[str]) -> DataFrame:
    """rows joined with the stored table `keys`, one row per `key`, which says in `n` how many rows
    each has. Hot keys, fewer than HOT_KEYS whatever the data, are broadcast, and their rows dealt
    by `salt` instead of meeting in one task."""
    total = keys.agg(F.sum("n").alias("n")).first()["n"] or 0
    most = max(HOT_ROWS, total // HOT_KEYS)
    if keys.where(F.col("n") > most).isEmpty():
        return rows.join(keys.drop("n"), key)
    values = [c for c in keys.columns if c not in (key, "n")]
    packed_up = F.struct(F.lit(True).alias("there"), *values)
    hot = keys.where(F.col("n") > most).select(key, packed_up.alias("hot"))
    rest = keys.where(F.col("n") <= most).select(key, F.lit(0).alias("deal"), packed_up.alias("cold"))
    dealt = rows.join(F.broadcast(hot), key, "left").withColumn("deal", F.when(F.col("hot").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(*salt), F.lit(1 << 20)).cast("int") + 1))
    found = dealt.join(rest, [key, "deal"], "left").withColumn("value", F.coalesce("hot", "cold")).where("value is not null")
    return found.select(*rows.columns, *(F.col(f"value.{c}").alias(c) for c in values))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and the n + 1 offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if offsets is not None and len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def held_table(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    """A partition of bounded size as one table, in the schema it comes in; None if it is empty."""
    held = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(held) if held else None


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each holds at most `most` bytes of text, or one row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, off = text_buffers(batch.column(batch.schema.get_field_index(text)))
        at = 0
        while at < batch.num_rows:
            end = int(np.searchsorted(off, off[at] + most, "right")) - 1
            end = min(max(end, at + 1), batch.num_rows)
            yield batch.slice(at, end - at)
            at = end


def mapped(docs: DataFrame, carry: list[str], start: Callable[[], Callable[[np.ndarray, np.ndarray], list[pa.Array]]], more: str) -> DataFrame:
    """The `carry` columns of every row and, beside them, the columns `more` (DDL) that a function of
    the texts' bytes and offsets gives; start() makes one for each task. No row moves."""
    fields = {f.name: f.dataType for f in docs.schema.fields}
    own = [F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(carry)]
    if "text" in carry and isinstance(fields["text"], StringType):
        at = carry.index("text")
    else:
        at = len(own)
        own.append(F.col("text").cast("string").alias(f"c{at}"))
    made = StructType.fromDDL(more).fields
    n, names = len(carry), [f"c{i}" for i in range(len(carry))] + [f.name for f in made]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        function = start()
        for batch in slices(batches, f"c{at}"):
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *function(*text_buffers(batch.column(at)))], names)

    schema = StructType([StructField(f"c{i}", fields[c]) for i, c in enumerate(carry)] + made)
    return docs.select(*own).mapInArrow(run, schema).toDF(*carry, *(f.name for f in made))


def packed(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns `keep` and `packed`, the whole text compressed: what moves when texts are joined."""
    import zstandard

    def start() -> Callable[[np.ndarray, np.ndarray], list[pa.Array]]:
        press = zstandard.ZstdCompressor(level=3).compress

        def function(data: np.ndarray, off: np.ndarray) -> list[pa.Array]:
            raw = data.tobytes()
            return [pa.array([press(raw[a:b]) for a, b in zip(off[:-1].tolist(), off[1:].tolist())], pa.binary())]

        return function

    return mapped(docs, keep, start, "packed binary")


def unpacked(column: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For slices of packed texts: first row, end row, bytes and offsets."""
    import zstandard

    open_ = zstandard.ZstdDecompressor().decompress
    at, parts, size = 0, [], 0
    for i, p in enumerate(column.to_pylist()):
        parts.append(open_(p))
        size += len(parts[-1])
        if size >= most or i == len(column) - 1:
            yield at, i + 1, np.frombuffer(b"".join(parts), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in parts]))).astype(np.int64)
            at, parts, size = i + 1, [], 0
