"""A corpus pipeline of five stages over the documents table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopwise.llm.common import stored, table
from hopwise.llm.op5_language_id import fit, held_out, identified
from hopwise.llm.op6_decontaminate import without_hits
from hopwise.llm.op8_mixing import mix_sources
from hopwise.llm.op9_minhash import first_copies
from hopwise.llm.op10_suffix_array import remove_repeats
from hopwise.session import ship_package

#: SQL cannot express the trained language models; the stages are tested one by one instead.
ORACLE_SQL = None


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that language identification rejects. No row moves."""
    ship_package(spark)
    return identified(docs, fit(docs.where(~held_out(F.col("doc_id")))))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of the smallest doc_id of each near-duplicate group. Rows are told apart by
    doc_id and text: those alike in both are copies, others judged by their own text."""
    ship_package(spark)
    return first_copies(docs, k=5, percent=80)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts repeated strings out of the texts; documents of which no word is left go."""
    ship_package(spark)
    others = [c for c in docs.columns if c != "text"]
    numbers = [f"c{i}" for i in range(len(others))]
    given = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in zip(others, numbers)), F.col("text").isNull().alias("none"), "text", F.col("doc_id").alias("doc_id"))
    left = remove_repeats(given, carry=[*numbers, "none"])
    changed = F.col("n_removed") > 0
    left = left.where(~changed | F.col("kept").rlike(r"[^\x20\x09-\x0D]"))
    text = F.when(~F.col("none"), F.col("kept")).cast(docs.schema["text"].dataType)
    made = {"text": text, **{c: F.col(n) for c, n in zip(others, numbers)}}
    if "n_chars" in made:
        made["n_chars"] = F.when(changed, F.length("kept")).otherwise(made["n_chars"]).cast(docs.schema["n_chars"].dataType)
    return left.select(*(made[c].alias(c) for c in docs.columns))


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that hold a benchmark passage. No row moves."""
    ship_package(spark)
    return without_hits(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Samples documents so that sources, languages and topics meet their target weights."""
    ship_package(spark)
    mixed = mix_sources(docs).where("mix_kept")
    return mixed.select(*docs.columns, "mix_topic", "mix_tokens", "mix_probability")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language identification", language_stage),
    ("minhash near-duplicates", near_duplicate_stage),
    ("suffix-array dedup", substring_stage),
    ("benchmark decontamination", benchmark_stage),
    ("mixing to target weights", mixing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stored(stage(spark, docs, sf_dir), f"stage-{i + 1}")
    return docs
