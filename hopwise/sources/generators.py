"""Synthetic graphs from ranges and MD5 digests, so that other SQL engines make the same."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.paths import md5_mod
from ..operators.graph import clean_edges


Size = int | Column


def _h(name: str, seed: int, n: Size) -> Column:
    return md5_mod(F.concat(F.lit(f"{name}:{seed}:"), F.col("id").cast("string")), n)


def _uniform(vertices: Size, size: int, seed: int) -> tuple[Column, Column]:
    return _h("us", seed, vertices), _h("ud", seed, vertices)


def _skewed(vertices: Size, size: int, seed: int) -> tuple[Column, Column]:
    """Tails are even, heads fall on low ids: the product of two draws."""
    a, b = _h("ka", seed, vertices), _h("kb", seed, vertices)
    return _h("ks", seed, vertices), F.call_function("div", a * b, vertices if isinstance(vertices, Column) else F.lit(vertices))


def _community(vertices: Size, size: int, seed: int) -> tuple[Column, Column]:
    """Nine in ten edges stay within a community of `size` consecutive ids."""
    src, free = _h("cs", seed, vertices), _h("cd", seed, vertices)
    last = vertices - 1 if isinstance(vertices, Column) else F.lit(vertices - 1)
    inside = F.least(F.floor(src / size) * size + _h("ci", seed, size), last)
    return src, F.when(_h("cp", seed, 10) < 9, inside).otherwise(free)


DRAWS = {"uniform": _uniform, "skewed": _skewed, "community": _community}


def _drawn(ids: DataFrame, kind: str, vertices: Size, size: int = 50, seed: int = 1) -> DataFrame:
    """One edge for each id, drawn by its digests."""
    src, dst = DRAWS[kind](vertices, size, seed)
    return clean_edges(ids.select(src.alias("src"), dst.cast("bigint").alias("dst")))


def uniform_graph(spark: SparkSession, vertices: int, edges: int, seed: int = 1) -> DataFrame:
    return _drawn(spark.range(edges), "uniform", vertices, seed=seed)


def skewed_graph(spark: SparkSession, vertices: int, edges: int, seed: int = 1) -> DataFrame:
    return _drawn(spark.range(edges), "skewed", vertices, seed=seed)


def community_graph(spark: SparkSession, vertices: int, edges: int, size: int = 50, seed: int = 1) -> DataFrame:
    return _drawn(spark.range(edges), "community", vertices, size, seed)


#: Edges drawn for each vertex of a graph over a table's keys.
PER_VERTEX = 8


def keyed_graph(keys: DataFrame, kind: str, size: int = 50, seed: int = 1) -> DataFrame:
    """A synthetic graph over a table: each row's key <id> draws an edge, between as many vertices as
    an eighth of the rows with a key, rounded up."""
    ids = keys.where("id is not null")
    n = ids.agg(F.ceil(F.count("*") / PER_VERTEX).cast("bigint").alias("vertices"))
    return _drawn(ids.join(F.broadcast(n)), kind, F.col("vertices"), size, seed)


MD5 = "(('0x' || substr(md5('{name}:{seed}:' || i::varchar), 1, 12))::bigint % {n})"


def generator_sql(kind: str, vertices: int | str, edges: int, size: int = 50, seed: int = 1, ids: str | None = None) -> str:
    """`ids`: a query of ids <i>, by default those of a range; `vertices` may be a column of it."""
    h = lambda name, n: MD5.format(name=name, seed=seed, n=n)
    if kind == "uniform":
        src, dst = h("us", vertices), h("ud", vertices)
    elif kind == "skewed":
        src, dst = h("ks", vertices), f"({h('ka', vertices)} * {h('kb', vertices)} // {vertices})"
    else:
        src, last = h("cs", vertices), vertices - 1 if isinstance(vertices, int) else f"{vertices} - 1"
        dst = f"case when {h('cp', 10)} < 9 then least({src} // {size} * {size} + {h('ci', size)}, {last}) else {h('cd', vertices)} end"
    return f"select distinct src, dst from (select {src} as src, {dst} as dst from {ids or f'range({edges}) r(i)'}) where src <> dst"


def keyed_sql(kind: str, table: str, key: str) -> str:
    """The SQL of keyed_graph()."""
    ids = f"(select {key} as i, (count(*) over () + {PER_VERTEX - 1}) // {PER_VERTEX} as vertices from {table} where {key} is not null)"
    return generator_sql(kind, "vertices", 0, ids=ids)
