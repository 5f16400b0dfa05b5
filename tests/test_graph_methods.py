"""Every method against depth-first brute force, on small graphs, with odd queries."""

import random

import pytest
from pyspark.sql import functions as F

from hopwise.baselines import methods
from hopwise.measures import balance_gap, bound_check, suggest_width, timed
from hopwise.operators import bounds, graph
from hopwise.operators.paths import diff_paths
from hopwise.plans.guided import cycles_closed_by, enumerate_paths, first_paths, guided_paths, search_stats, seed_shards, two_sided_paths
from hopwise.plans.planner import choose
from hopwise.plans.resident import run_engine
from test_tree import EXAMPLE, adjacency, brute

METHODS = {
    "guided": guided_paths, "two_sided": two_sided_paths,
    "narrow": lambda e, q: guided_paths(e, q, width=1, shards=3), "whole": lambda e, q: guided_paths(e, q, reduce=False),
    "paged": lambda e, q: guided_paths(e, q, mode="paged", width=2, shards=2, fetch_block=2, cache_fraction=0.1),
    "sql": lambda e, q: guided_paths(e, q, mode="sql", width=3, shards=2),
    "rebalanced": lambda e, q: guided_paths(e, q, rebalance=True, width=2, shards=2, slice_probes=15),
    "waiting": lambda e, q: guided_paths(e, q, rebalance="wait", width=2, shards=2, slice_probes=15),
    "lazy": lambda e, q: methods()["verified_dfs"](e, q, check="lazy"),
} | methods()


@pytest.fixture(scope="module")
def case(spark):
    rnd = random.Random(9)
    edges = [(a, b) for a in range(14) for b in range(14) if rnd.random() < 0.2] + [(3, 3)]
    queries = [(0, 0, 13, 5), (1, 5, 5, 4), (2, 0, 99, 4), (3, 2, 7, 1), (4, 9, 1, 3), (5, 3, 8, 6), (6, 13, 0, 2)]
    adj = adjacency(edges)
    want = sorted((i, p) for i, s, t, k in queries if s != t for p in brute(adj, s, t, k))
    e = graph.clean_edges(spark.createDataFrame(edges + edges[:5], "src bigint, dst bigint"))
    return e, spark.createDataFrame(queries, "query_id bigint, s bigint, t bigint, k int"), want


@pytest.mark.parametrize("name", sorted(METHODS))
def test_method(case, name):
    e, q, want = case
    rows = METHODS[name](e, q).collect()
    assert sorted((r.query_id, tuple(r.path)) for r in rows) == want
    assert all(r.hops == len(r.path) - 1 for r in rows)


@pytest.mark.parametrize("engine", ["plain_dfs", "replay_dfs", "verified_dfs", "guided"])
def test_a_search_without_reduction_gets_only_what_it_can_read(spark, case, engine):
    near, q, _ = case
    e = near.unionByName(spark.range(100, 400).selectExpr("id as src", "id + 1 as dst"))
    got = bounds.reached_graph(e, q)
    assert got.where("src >= 100").isEmpty()
    whole = e.crossJoin(q.where("s <> t").select("query_id")).select("query_id", "src", "dst", F.lit(0).alias("dt"))
    # Paths and every probe are as on the whole graph.
    runs = [run_engine(g, q, engine, 2, static=False).where("kind = 'path' or value > 0").drop("hops").collect() for g in (got, whole)]
    assert sorted(map(str, runs[0])) == sorted(map(str, runs[1]))


def test_bad_queries_are_errors(spark, case):
    for rows in ([(0, 1, 2, 0)], [(0, 1, 2, None)], [(0, 1, 2, 3), (0, 2, 3, 3)]):
        with pytest.raises(ValueError):
            guided_paths(case[0], spark.createDataFrame(rows, "query_id bigint, s bigint, t bigint, k int"))


def test_printed_bound_of_the_worked_example(spark):
    e = spark.createDataFrame(EXAMPLE, "src bigint, dst bigint")
    q = spark.createDataFrame([(0, 0, 8, 4)], "query_id bigint, s bigint, t bigint, k int")
    assert sorted(tuple(r.path) for r in guided_paths(e, q, bound="vertices").collect()) == [(0, 2, 8), (0, 3, 12, 8)]
    assert guided_paths(e, q).count() == 4


def test_seeds_are_dealt_evenly(case):
    sizes = {}
    for r in seed_shards(case[0], case[1], 3).collect():
        sizes.setdefault(r.query_id, {}).setdefault(r.shard, []).append(r.vid)
    assert all(max(map(len, s.values())) - min(map(len, s.values())) <= 1 for s in sizes.values())


def test_midpoints_hold_every_paths_middle(case):
    e, q, want = case
    mids = {(r.query_id, r.vid) for r in bounds.midpoints(e, q).collect()}
    assert all((i, p[(len(p)) // 2]) in mids for i, p in want)


def test_reduced_graph_keeps_every_path(case):
    e, q, want = case
    kept = {(r.query_id, r.src, r.dst) for r in bounds.reduce_graph(e, q).collect()}
    assert all((i, a, b) in kept for i, p in want for a, b in zip(p, p[1:]))


def test_first_paths(case):
    e, q, want = case
    got = first_paths(e, q, 2).collect()
    per = {}
    for r in got:
        assert (r.query_id, tuple(r.path)) in set(want)
        per[r.query_id] = per.get(r.query_id, 0) + 1
    full = {i: sum(1 for x, _ in want if x == i) for i, _ in want}
    assert per == {i: min(2, n) for i, n in full.items()}


def test_cycles(spark, case):
    e = case[0]
    adj = adjacency([(r.src, r.dst) for r in e.collect()])
    new = spark.createDataFrame([(1, 0, 4), (2, 7, 3)], "edge_id bigint, src bigint, dst bigint")
    got = {(r.query_id, tuple(r.path)) for r in cycles_closed_by(e, new, 5).collect()}
    assert got == {(i, p) for i, a, b in ((1, 0, 4), (2, 7, 3)) for p in brute(adj, b, a, 4)}


def test_diff_paths_counts(case):
    e, q, _ = case
    a = guided_paths(e, q)
    assert {r.kind: r.n for r in diff_paths(a.union(a.limit(1)), a).collect()} == {"missing": 0, "extra": 1, "duplicate": 1}


def test_measures(case):
    e, q, want = case
    stats = search_stats(e, q, shards=1, width=5)
    assert all(r.within_memory and r.within_steps for r in bound_check(stats, 6, 5, 14, 14).collect())
    assert suggest_width(4e9, 2e9, 6, 500.0, 1.0, 5e8) == 500_000
    o = timed(e.sparkSession, "guided", lambda: guided_paths(e, q))
    assert o.status == "ok" and o.rows == len(want)
    c = choose(bounds.reduce_graph(e, q), q)
    assert (c.method, c.mode) == ("two_sided", "resident")
    assert choose(bounds.reduce_graph(e, q), q, task_bytes=1000).mode == "paged"


def test_balance_of_shards_that_make_no_probe(spark, monkeypatch):
    """A query that only a direct edge answers is searched without a probe: equal shards, no error."""
    from hopwise import experiments

    star = lambda spark, d: spark.range(2, 8).selectExpr("1L as src", "id as dst")
    monkeypatch.setitem(experiments.GRAPHS, "star", (star, ""))
    rows = experiments.bench_balance(spark, "", "star", 6, victims=()).collect()
    assert [(r.victim, r.most, r.mean, r.ratio) for r in rows] == [("none", 0, 0.0, 1.0)]
    some = spark.createDataFrame([(0, 0, 6), (0, 1, 2)], "query_id bigint, shard int, probes bigint")
    assert [r.ratio for r in balance_gap(some).collect()] == [1.5]


def test_empty_inputs(spark, case):
    none = case[0].limit(0)
    assert guided_paths(none, case[1]).count() == 0
    assert two_sided_paths(none, case[1]).count() == 0
    assert enumerate_paths(case[0], case[1].limit(0), method="guided").count() == 0


def test_slices_go_on_until_all_trees_are_done(spark):
    from hopwise.plans.rebalance import rebalanced_rows

    edges = [(a, b) for a in range(8) for b in range(8) if a != b]
    want = sorted(brute(adjacency(edges), 0, 7, 4))
    e = spark.createDataFrame(edges, "src bigint, dst bigint")
    q = spark.createDataFrame([(0, 0, 7, 4)], "query_id bigint, s bigint, t bigint, k int")
    for wait, most_slices in ((True, 3), (False, 60)):
        rows, report = rebalanced_rows(e, q, width=2, shards=2, slice_probes=4, wait=wait, most_slices=most_slices)
        assert sorted(tuple(r.path) for r in rows.where("kind = 'path'").collect()) == want
        assert any(r["split"] for r in report)
        # Every shard ends once: no two trees had one number.
        ends = [r.shard for r in rows.where("kind = 'count' and counter = 'probes'").collect()]
        assert len(ends) == len(set(ends)) > 2


def test_auto_pages_what_does_not_fit_a_task(case, monkeypatch):
    from hopwise.plans import paged

    e, q, want = case
    runs = []
    inner = paged.paged_rows
    monkeypatch.setattr(paged, "paged_rows", lambda *a, **o: runs.append(o) or inner(*a, **o))
    few, some = q.where("query_id in (3, 4, 6)"), {3, 4, 6}
    for task_bytes, n in ((2 << 30, 0), (1000, 1)):
        rows = enumerate_paths(e, few, task_bytes=task_bytes).collect()
        assert sorted((r.query_id, tuple(r.path)) for r in rows) == [x for x in want if x[0] in some]
        assert len(runs) == n
    assert runs[0]["width"] >= 1
    assert sorted((r.query_id, tuple(r.path)) for r in enumerate_paths(e, q).collect()) == want and len(runs) == 1


def test_victims_give_the_same_paths_and_hand_over_is_timed(case):
    from hopwise.measures import overhead_share
    from hopwise.plans.rebalance import rebalanced_rows

    e, q, want = case
    for victim in ("largest", "random"):
        rows, report = rebalanced_rows(e, q, width=2, shards=2, slice_probes=8, victim=victim)
        assert sorted((r.query_id, tuple(r.path)) for r in rows.where("kind = 'path'").collect()) == want
        assert len(report) > 2
    spent = overhead_share(rows).first()
    assert spent.busy_s > 0 and 0 <= spent.share <= 1
    with pytest.raises(ValueError):
        rebalanced_rows(e, q, victim="nearest")


def test_cache_serves_more_when_it_holds_more(case):
    from hopwise.measures import comm_report
    from hopwise.plans.paged import paged_rows

    e, q, _ = case
    cached = []
    for fraction in (0.0, 1.0):
        counts = comm_report(paged_rows(e, q, width=2, shards=1, fetch_block=1, cache_fraction=fraction).where("kind = 'count'"))
        cached.append(sum(r.lists_cached or 0 for r in counts.collect()))
        assert all(0 <= r.hit_rate <= 1 for r in counts.where("hit_rate is not null").collect())
    assert cached[0] < cached[1]


def test_slow_runs_are_stopped_and_cores_compared(spark):
    from hopwise.measures import break_even_cores

    slow = lambda: spark.range(1 << 40, numPartitions=4).selectExpr("sum(sqrt(id)) as x")
    o = timed(spark, "slow", slow, 2.0)
    assert (o.status, o.rows) == ("timeout", None)
    times = spark.createDataFrame([("ref", 1, 10.0), ("a", 1, 20.0), ("a", 2, 11.0), ("a", 4, 6.0), ("b", 4, 12.0)], "method string, cores int, seconds double")
    assert {r.method: r.cores for r in break_even_cores(times, "ref").collect()} == {"a": 4, "b": None}


def test_hubs_are_spread_by_the_hybrid_scheme(spark):
    e = spark.createDataFrame([(0, i) for i in range(1, 200)] + [(i, 0) for i in range(1, 50)], "src bigint, dst bigint")
    most = {s: max(r.edges for r in graph.partition_sizes(e, s, 8, hub=50).collect()) for s in ("hash", "hybrid")}
    assert most["hash"] >= 199 and most["hybrid"] < 100


def test_queries_reach_their_targets(case):
    from hopwise.workloads import walked_queries

    e, _, _ = case
    adj = adjacency([(r.src, r.dst) for r in e.collect()])
    rows = walked_queries(e, 10, 4).collect()
    assert rows and all(brute(adj, r.s, r.t, r.k) for r in rows)
