"""Sources, sinks, generators, SQL surface and streams."""

import pytest
from pyspark.sql import functions as F

from hopwise.functions import paths as fn
from hopwise.operators import graph
from hopwise.plans.guided import guided_paths
from hopwise.plans.sqlmode import cap_width, split_half, steer
from hopwise.sources import generators, storage
from hopwise.sqlapi import hop_paths_sql
from hopwise.streaming import alerts

EDGES = [(1, 2), (2, 3), (3, 1), (1, 3), (3, 4), (4, 1)]


@pytest.fixture(scope="module")
def edges(spark):
    return spark.createDataFrame(EDGES, "src bigint, dst bigint")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_edge_list(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# from to\n1 2\n2\t3\n\n3 3\nx y\n1 2\n")
    assert rows(storage.read_edge_list(spark, str(tmp_path))) == [(1, 2), (2, 3)]


def test_adjacency_store(spark, edges, tmp_path):
    storage.write_adjacency(edges, str(tmp_path / "adj"), parts=3, chunk=1)
    assert rows(storage.read_adjacency(spark, str(tmp_path / "adj"))) == sorted(EDGES)


@pytest.mark.parametrize("fmt", ["parquet", "json", "orc", "csv"])
def test_path_sinks(spark, edges, tmp_path, fmt):
    q = spark.createDataFrame([(0, 1, 4, 3)], "query_id bigint, s bigint, t bigint, k int")
    storage.write_paths(guided_paths(edges, q), str(tmp_path / fmt), fmt, parts=2)
    assert spark.read.format(fmt).load(str(tmp_path / fmt)).count() == 2


def test_graph_source_equals_generator(spark):
    storage.register_graph_source(spark)
    made = spark.read.format("hopwise_graph").option("vertices", 50).option("edges", 300).load()
    assert rows(made.distinct()) == rows(generators.uniform_graph(spark, 50, 300))


def test_table_function(spark, edges):
    q = spark.createDataFrame([(0, 1, 4, 3), (1, 4, 3, 3)], "query_id bigint, s bigint, t bigint, k int")
    want = sorted((r.query_id, tuple(r.path)) for r in guided_paths(edges, q).collect())
    assert sorted((r.query_id, tuple(r.path)) for r in hop_paths_sql(edges, q).collect()) == want


def test_hub_lists_are_chunked(spark):
    hub = spark.range(1, 1001).select(F.lit(0).cast("bigint").alias("src"), F.col("id").alias("dst"))
    adj = graph.adjacency(hub, 300).collect()
    assert sorted(len(r.nbrs) for r in adj) == [100, 300, 300, 300]


def test_floor_expressions(spark):
    df = spark.sql("select map(1, 3, 2, 5) as a, map(2, 4, 7, 1) as b, array(map(1, 9), map(2, 8), map(1, 4)) as lineage")
    r = df.select(
        fn.merge_floors(F.col("a"), F.col("b")).alias("m"), fn.lower_floors(F.col("a"), F.col("b")).alias("l"), fn.floor_of(F.col("a"), F.lit(9)).alias("none"),
        fn.nearest_floor(F.col("lineage"), F.lit(1)).alias("near"), fn.nearest_floor(F.col("lineage"), F.lit(5)).alias("unknown"),
    ).first()
    assert (r.m, r.l, r.none, r.near, r.unknown) == ({1: 3, 2: 5, 7: 1}, {1: 3, 2: 4}, 0, 4, 0)


def test_path_expressions(spark):
    r = spark.sql("select array(1L, 2L, 3L, 4L) as p, array(4L, 5L) as q").select(
        fn.path_text(F.col("p")).alias("t"), fn.parse_path(F.lit("1>2")).alias("back"), fn.path_midpoint(F.col("p")).alias("mid"), fn.join_halves(F.col("p"), F.col("q")).alias("both"),
        fn.halves_disjoint(F.col("p"), F.col("q")).alias("apart"), fn.path_is_simple(F.col("p")).alias("simple"), fn.rest(F.col("p"), F.lit(3)).alias("rest"), fn.rest(F.col("p"), F.lit(9)).alias("none"),
    ).first()
    assert (r.t, r.back, r.mid, r.both, r.apart, r.simple, r.rest, r.none) == ("1>2>3>4", [1, 2], 3, [1, 2, 3, 4, 5], True, True, [4], [])


def test_relational_tree_steps(spark):
    w = spark.createDataFrame([(0, 0, 1, "a", 5), (0, 0, 2, "b", 4), (0, 0, 2, "c", 3)], "query_id bigint, shard int, level int, leaf string, dst bigint")
    assert [r.state for r in steer(w).orderBy("leaf").collect()] == ["PARKED", "READY", "READY"]
    assert [r.leaf for r in cap_width(w, 2).orderBy("leaf").collect()] == ["a", "b"]
    assert split_half(w.select("query_id", "shard", F.col("leaf").alias("node_id"))).count() == 2


@pytest.fixture
def arriving(spark, tmp_path):
    for i, part in enumerate([[(1, 1, 2, 10), (2, 2, 1, 20)], [(3, 1, 2, 30), (4, 2, 1, 100_000)]]):
        df = spark.createDataFrame(part, "event_id bigint, src bigint, dst bigint, at bigint").select("event_id", "src", "dst", F.timestamp_seconds("at").alias("ts"))
        df.coalesce(1).write.parquet(str(tmp_path / f"p{i}"))
    import shutil

    (tmp_path / "in").mkdir()
    for i in range(2):
        for f in (tmp_path / f"p{i}").glob("part-*.parquet"):
            shutil.copy(f, tmp_path / "in" / f"{i}-{f.name}")
    return alerts.edge_stream(spark, str(tmp_path / "in"))


def test_streamed_two_edge_cycles(spark, arriving, tmp_path):
    got = alerts.drain(alerts.two_edge_cycles(arriving, 60), str(tmp_path / "o"), str(tmp_path / "c"))
    assert sorted((r.a, r.b) for r in got.collect()) == [(1, 2), (2, 1)]


def test_streamed_expiry(spark, arriving, tmp_path):
    got = alerts.drain(alerts.expire_edges(arriving, 60), str(tmp_path / "o"), str(tmp_path / "c")).collect()
    assert (1, 2, 30) in {(r.src, r.dst, r.last_ts) for r in got if r.live}


def test_streamed_cycle_alerts(spark, edges, arriving, tmp_path):
    alerts.stream_cycle_alerts(arriving, edges, 3, str(tmp_path / "o"), str(tmp_path / "c")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "o" / "alerts"))
    assert {(r.query_id, tuple(r.path)) for r in got.where("query_id = 1").collect()} == {(1, (2, 1)), (1, (2, 3, 1))}


def test_nearest_vectors_against_brute_force(spark):
    import random

    from hopwise.sources.builders import vector_knn

    rnd = random.Random(3)
    rows = [(i * 7, [rnd.gauss(0, 1) for _ in range(16)]) for i in range(300)]
    rows += [(5000 + i, rows[0][1]) for i in range(8)] + [(6000, [0.0] * 16)]
    unit = {i: [x / (sum(y * y for y in v) ** 0.5 or 1) for x in v] for i, v in rows}
    want = set()
    for i, v in unit.items():
        near = sorted((-round(sum(x * y for x, y in zip(v, w)), 9), j) for j, w in unit.items() if j != i)
        want |= {(i, j) for _, j in near[:5]}
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    for block_rows in (4096, 100):
        assert {(r.src, r.dst) for r in vector_knn(df, 5, block_rows).collect()} == want
    assert vector_knn(df.limit(0)).count() == 0


def test_whole_table_queries_against_brute_force(spark, tmp_path):
    import random
    from collections import Counter

    from hopwise.queries import REGISTERED

    rnd = random.Random(2)
    users = [rnd.choice([3, 9, 40, 41]) for _ in range(30)]
    spark.createDataFrame([(i, u, i * 700) for i, u in enumerate(users)], "event_id bigint, user_id bigint, at bigint").select("event_id", "user_id", F.timestamp_seconds("at").alias("ts")).write.parquet(f"{tmp_path}/events.parquet")
    hand = [(a, b, i) for i, (a, b) in enumerate(zip(users, users[1:])) if a != b]
    want = Counter((a, b, d) for a, b, i in hand for c, d, j in hand if b == c and j > i)
    assert {(r.a, r.b, r.c): r.n for r in REGISTERED["increasing_edge_pairs"][0](spark, str(tmp_path)).collect()} == want
    parts = [(i, 1, p, 1, 1.0, 40.0) for i in range(9) for p in (2 * i, 20_000 + 2 * i)]
    spark.createDataFrame(parts, "l_orderkey long, l_linenumber long, l_partkey long, l_suppkey long, l_extendedprice double, l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert rows(REGISTERED["kept_vertices"][0](spark, str(tmp_path))) == [(2 * i, 20_000 + 2 * i) for i in range(9)]


@pytest.mark.parametrize("kind", ["community", "skewed", "uniform"])
def test_synthetic_graphs_are_drawn_from_the_orders(spark, kind):
    duckdb = pytest.importorskip("duckdb")
    from hopwise.queries import REGISTERED

    query, sql = REGISTERED[f"graph_{kind}"]
    made = query(spark, "/root/testdata/sf0.001")
    assert any("orders.parquet" in f for f in made.inputFiles())
    with duckdb.connect() as db:
        db.execute("create view orders as select * from '/root/testdata/sf0.001/orders.parquet'")
        assert rows(made) == sorted(db.execute(sql).fetchall())
    # Null keys draw nothing, equal keys the same edge; no key, no edge.
    keys = lambda ids: spark.createDataFrame([(i,) for i in ids], "id bigint")
    assert rows(generators.keyed_graph(keys([*range(40), None]), kind)) == rows(getattr(generators, f"{kind}_graph")(spark, 5, 40))
    assert generators.keyed_graph(keys([None]), kind).isEmpty()


def test_suggested_widths_are_those_for_the_part_graph(spark):
    from hopwise.measures import suggest_width
    from hopwise.queries import REGISTERED

    d = "/root/testdata/sf0.001"
    made = REGISTERED["suggest_width_grid"][0](spark, d)
    assert any("lineitem.parquet" in f for f in made.inputFiles())
    size = 16 * REGISTERED["graph_part_flow"][0](spark, d).count()
    assert rows(made) == [(gb, k, suggest_width(gb * 1e9, size, k, 500.0)) for gb in range(1, 9) for k in range(3, 8)]
