"""Sources and sinks: edge lists, the adjacency store, path sinks, and a data source by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.paths import path_text
from ..operators.graph import adjacency, clean_edges


def read_edge_list(spark: SparkSession, path: str, sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """Text files of one edge a line; comment and short lines are left out."""
    lines = spark.read.text(path).where(~F.ltrim("value").startswith(comment)).where(F.trim("value") != "")
    ends = lines.select(F.split(F.trim("value"), sep).alias("p")).where(F.size("p") >= 2)
    return clean_edges(ends.select(F.expr("try_cast(p[0] as bigint)").alias("src"), F.expr("try_cast(p[1] as bigint)").alias("dst")))


def write_adjacency(edges: DataFrame, path: str, parts: int = 64, chunk: int = 65_536) -> None:
    """Neighbour lists in folders by hash of the vertex, sorted inside, so that a few vertices' lists
    are read from few files and row groups."""
    adj = adjacency(edges, chunk).withColumn("part", F.pmod(F.crc32(F.col("vid").cast("string").cast("binary")), F.lit(parts)).cast("int"))
    adj.repartition("part").sortWithinPartitions("part", "vid", "chunk").write.partitionBy("part").parquet(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """Edges of an adjacency store."""
    return spark.read.parquet(path).select(F.col("vid").alias("src"), F.explode("nbrs").alias("dst"))


def write_bucketed(edges: DataFrame, table: str, buckets: int) -> None:
    """Edges bucketed by source: expanding a frontier then moves the frontier only."""
    edges.write.bucketBy(buckets, "src").sortBy("src", "dst").mode("overwrite").saveAsTable(table)


def write_paths(paths: DataFrame, path: str, fmt: str = "parquet", parts: int | None = None) -> None:
    """Paths by hash of the query, so that neither many queries nor a large one makes odd files."""
    p = paths if fmt in ("parquet", "orc", "json") else paths.withColumn("path", path_text(F.col("path")))
    p = p.repartition(parts, "query_id", "hops") if parts else p
    p.write.format(fmt).save(path)


def to_nothing(df: DataFrame) -> None:
    """Compute every row and keep none: the sink for timing."""
    df.write.format("noop").mode("overwrite").save()


def register_graph_source(spark: SparkSession) -> None:
    """spark.read.format("hopwise_graph").option("kind", ...).load() for synthetic edges."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.vertices, self.edges = int(options.get("vertices", 1000)), int(options.get("edges", 5000))
            self.seed, self.parts = int(options.get("seed", 1)), int(options.get("parts", 8))

        def partitions(self):
            return [InputPartition((self.edges * i // self.parts, self.edges * (i + 1) // self.parts)) for i in range(self.parts)]

        def read(self, partition):
            from hashlib import md5

            low, high = partition.value
            draw = lambda name, i: int(md5(f"{name}:{self.seed}:{i}".encode()).hexdigest()[:12], 16) % self.vertices
            for i in range(low, high):
                a, b = draw("us", i), draw("ud", i)
                if a != b:
                    yield (a, b)

    class GraphSource(DataSource):
        @classmethod
        def name(cls):
            return "hopwise_graph"

        def schema(self):
            return "src bigint, dst bigint"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(GraphSource)
