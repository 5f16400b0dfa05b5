"""Mixing sources to target weights by iterative proportional fitting.

Tokens are summed per cell (source, language, topic). The cells' weights are raked to
the three target marginals in turn, `rounds` times; the ratio of a cell's raked weight
to its tokens is what each of its tokens should count, and scaled so that the largest
is one (or so that `share` of all tokens are expected, if that keeps all at one or
below) it is the probability with which each of the cell's documents is kept. A
document's draw is a hash of its doc_id, so it is the same in every run.

Default targets flatten the corpus: each marginal is the present one to the power
`flatten`, normed. Given targets are DataFrames (key, target); keys without a target
get none of the mix, and targets without documents are left out.

Null source or language is a key of its own (empty); null text has no tokens, and its
document is drawn with its cell's probability. Cells without tokens keep probability
one. Repeated rows draw alike. Empty tables give no rows. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import stored

KEYS = ("source", "lang", "topic")
#: Rounds between two writes of the cells, which keep the plan short.
WRITE_EVERY = 4


def n_tokens(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def topic_of(tokens: Column) -> Column:
    """A stand-in for topic labels that needs no model: how long the document is."""
    return F.when(tokens < 100, "note").when(tokens < 400, "article").when(tokens < 1600, "report").otherwise("book")


def with_cells(docs: DataFrame, topic: Column | None = None) -> DataFrame:
    """All columns of docs with mix_source, mix_lang, mix_topic and mix_tokens beside them."""
    d = docs.withColumn("mix_tokens", n_tokens(F.col("text").cast("string")))
    return d.withColumns({
        "mix_source": F.coalesce(F.col("source").cast("string"), F.lit("")),
        "mix_lang": F.coalesce(F.col("lang").cast("string"), F.lit("")),
        "mix_topic": topic_of(F.col("mix_tokens")) if topic is None else topic,
    })


def cells_of(d: DataFrame) -> DataFrame:
    return d.groupBy(*(F.col(f"mix_{k}").alias(k) for k in KEYS)).agg(F.sum("mix_tokens").alias("tokens"))


def flattened(cells: DataFrame, key: str, flatten: float) -> DataFrame:
    """The marginal of `key` to the power `flatten`, normed to one."""
    m = cells.groupBy(key).agg(F.sum("tokens").alias("t")).where("t > 0").withColumn("p", F.pow(F.col("t").cast("double"), F.lit(flatten)))
    return m.select(F.col(key), (F.col("p") / m.agg(F.sum("p")).scalar()).alias("target"))


def rake(cells: DataFrame, targets: dict[str, DataFrame], rounds: int = 12) -> DataFrame:
    """cells with `weight`, whose marginals meet the targets as nearly as can be."""
    c = cells.where("tokens > 0")
    for key in KEYS:
        c = c.join(targets[key].select(key, F.col("target").alias(f"target_{key}")), key, "left")
    c = c.na.fill(0.0, [f"target_{k}" for k in KEYS]).withColumn("weight", F.when(F.least(*(F.col(f"target_{k}") for k in KEYS)) > 0, F.col("tokens").cast("double")).otherwise(0.0))
    for i in range(rounds):
        for key in KEYS:
            total = F.sum("weight").over(W.partitionBy(key))
            c = c.withColumn("weight", F.when(total > 0, F.col("weight") * F.col(f"target_{key}") / total).otherwise(0.0))
        if i % WRITE_EVERY == WRITE_EVERY - 1 or i == rounds - 1:
            c = stored(c, "raked")
    return c


def probabilities(raked: DataFrame, share: float | None = None) -> DataFrame:
    """source, lang, topic, probability: what each document of a cell is kept with."""
    ratio = F.col("weight") / F.col("tokens")
    largest = raked.agg(F.max(ratio)).scalar()
    scale = F.try_divide(F.lit(1.0), largest)
    if share is not None:
        scale = F.least(scale, raked.agg(F.try_divide(F.sum("tokens") * share, F.sum("weight"))).scalar())
    return raked.select(*KEYS, F.coalesce(F.least(F.lit(1.0), ratio * scale), F.lit(0.0)).alias("probability"))


def draw(doc_id: Column, text: Column, seed: str) -> Column:
    """A number in [0, 1) from doc_id, or the text where that is null: 52 bits of an MD5 digest."""
    digest = F.md5(F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.md5(text.cast("binary")), F.lit(""))).cast("binary"))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def mix_sources(docs: DataFrame, targets: dict[str, DataFrame] | None = None, flatten: float = 0.8, rounds: int = 12, share: float | None = None, seed: str = "mix", topic: Column | None = None) -> DataFrame:
    """Every row of docs with its cell, `mix_probability`, and mix_kept, whether it is drawn."""
    d = with_cells(docs, topic)
    cells = stored(cells_of(d), "cells")
    targets = {k: (targets or {}).get(k) if (targets or {}).get(k) is not None else flattened(cells, k, flatten) for k in KEYS}
    p = probabilities(rake(cells, targets, rounds), share).select(*(F.col(k).alias(f"mix_{k}") for k in KEYS), F.col("probability").alias("mix_probability"))
    out = d.join(p, [f"mix_{k}" for k in KEYS], "left").na.fill(1.0, ["mix_probability"])
    return out.withColumn("mix_kept", draw(F.col("doc_id"), F.col("text").cast("string"), seed) < F.col("mix_probability"))
