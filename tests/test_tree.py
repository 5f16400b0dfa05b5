"""The search tree and the task engines against brute force, without Spark."""

import random

import pytest

from hopwise.plans.engines import ENGINES, Job
from hopwise.plans.tree import SearchTree

MUTANT = {0: [6, 5, 3], 1: [5], 2: [7, 5, 4, 3], 3: [7, 4], 4: [1, 5], 5: [3, 4, 2, 0], 6: [1, 5], 7: [2, 1, 0]}
EXAMPLE = [(0, 1), (0, 2), (0, 3), (0, 4), (1, 5), (1, 6), (1, 7), (2, 1), (2, 7), (2, 8), (3, 12), (7, 11), (7, 12), (7, 13), (12, 8)]


def adjacency(edges):
    adj = {}
    for a, b in sorted(set(edges)):
        if a != b:
            adj.setdefault(a, []).append(b)
    return adj


def brute(adj, s, t, k):
    out, stack = set(), [(s,)]
    while stack:
        p = stack.pop()
        for w in adj.get(p[-1], ()):
            if w in p:
                continue
            if w == t:
                out.add((*p, w))
            elif len(p) < k:
                stack.append((*p, w))
    return out


def random_graph(rnd):
    n, p = rnd.randint(4, 11), rnd.uniform(0.15, 0.5)
    return n, adjacency((a, b) for a in range(n) for b in range(n) if rnd.random() < p)


def guided(adj, s, t, k, width, shards, **options):
    out = []
    for shard in range(shards):
        job = Job(adj, s, {t}, k, shard, shards, None, {"width": width, **options})
        out += [p for found in ENGINES["guided"](job) for p in found]
    return out


def test_guided_agrees_with_brute_force_on_random_graphs():
    rnd = random.Random(1)
    for _ in range(1500):
        n, adj = random_graph(rnd)
        k = rnd.randint(1, 7)
        got = guided(adj, 0, n - 1, k, rnd.choice([1, 2, 3, 50, None]), rnd.randint(1, 3))
        assert len(got) == len(set(got))
        assert set(got) == brute(adj, 0, n - 1, k)


@pytest.mark.parametrize("engine", ["barrier_dfs", "plain_dfs", "replay_dfs", "verified_dfs", "barrier_join"])
def test_engines_agree_with_brute_force(engine):
    rnd = random.Random(2)
    for i in range(400):
        n, adj = random_graph(rnd)
        k = rnd.randint(1, 6)
        job = Job(adj, 0, {n - 1}, k, options={"check": "lazy" if i % 2 else "every"})
        got = [p for found in ENGINES[engine](job) for p in found]
        assert len(got) == len(set(got))
        assert set(got) == brute(adj, 0, n - 1, k)


def test_lazy_checks_are_fewer():
    rnd = random.Random(3)
    every = lazy = 0
    for _ in range(100):
        n, adj = random_graph(rnd)
        for mode in ("every", "lazy"):
            job = Job(adj, 0, {n - 1}, 6, options={"check": mode})
            list(ENGINES["verified_dfs"](job))
            if mode == "every":
                every += job.counts.get("checks", 0)
            else:
                lazy += job.counts.get("checks", 0)
    assert lazy < every


def test_guided_makes_fewer_probes_than_plain_search():
    rnd = random.Random(4)
    learned = plain = 0
    for _ in range(300):
        n, adj = random_graph(rnd)
        a, b = Job(adj, 0, {n - 1}, 6, options={"width": 2}), Job(adj, 0, {n - 1}, 6)
        list(ENGINES["guided"](a)), list(ENGINES["plain_dfs"](b))
        learned += a.counts["probes"]
        plain += b.counts.get("probes", 0)
    assert learned < plain


def test_without_relaxation_paths_are_lost():
    rnd = random.Random(5)
    lost = 0
    for _ in range(1500):
        n, adj = random_graph(rnd)
        lost += set(guided(adj, 0, n - 1, 6, 2, 1, relax=False)) != brute(adj, 0, n - 1, 6)
    assert lost


def test_worked_example_under_both_bounds():
    adj = adjacency(EXAMPLE)
    assert set(guided(adj, 0, 8, 3, 3, 2)) == {(0, 2, 8), (0, 3, 12, 8)}  # four vertices beside the start: three hops
    assert set(guided(adj, 0, 8, 4, 3, 2)) == {(0, 2, 8), (0, 3, 12, 8), (0, 1, 7, 12, 8), (0, 2, 7, 12, 8)}


def test_worked_example_floors():
    """Barren vertices two hops deep get k - 1 hops, one and two more at their ancestors."""
    tree = SearchTree(lambda v: adjacency(EXAMPLE).get(v, []), {8}, 3, 3)
    tree.plant((0,), [1, 2])
    root = next(iter(tree.leaves.at[1])).parent
    while len(tree.leaves):
        tree.step()
    # In hops the printed floors are one less: 5 and 6 need 2, 7 needs 2, 1 needs 3.
    assert root.floors[5] == 2 and root.floors[6] == 2 and root.floors[1] == 3


def handed_over(adj, s, t, k, width, rnd, donor_floor):
    """Guided search with hand-overs after random rounds."""
    first = SearchTree(lambda v: adj.get(v, []), {t}, k, width, donor_floor=donor_floor)
    first.plant((s,), adj.get(s, []))
    trees, out = [first], []
    while trees:
        tree = trees.pop()
        while len(tree.leaves):
            if rnd.random() < 0.3 and (units := tree.give()):
                thief = SearchTree(lambda v: adj.get(v, []), {t}, k, width, donor_floor=donor_floor)
                thief.take(units)
                trees.append(thief)
                if not len(tree.leaves):
                    break
            tree.step()
        out += tree.found
    return out


def test_hand_over_keeps_every_path():
    rnd = random.Random(6)
    for _ in range(1500):
        n, adj = random_graph(rnd)
        k = rnd.randint(2, 7)
        got = handed_over(adj, 0, n - 1, k, rnd.choice([1, 2, 3]), rnd, "unit")
        assert len(got) == len(set(got)) and set(got) == brute(adj, 0, n - 1, k)


def test_hand_over_without_the_donor_correction_loses_paths():
    want, lost = brute(MUTANT, 0, 1, 6), False
    for seed in range(400):
        lost |= set(handed_over(MUTANT, 0, 1, 6, 2, random.Random(seed), "none")) != want
        assert set(handed_over(MUTANT, 0, 1, 6, 2, random.Random(seed), "unit")) == want
    if not lost:  # the loss depends on when roots are given away; look further
        rnd = random.Random(7)
        for _ in range(4000):
            n, adj = random_graph(rnd)
            lost |= set(handed_over(adj, 0, n - 1, 6, 2, rnd, "none")) != brute(adj, 0, n - 1, 6)
    assert lost


def test_half_of_three_parked_roots_is_two():
    adj = {0: [1], 1: [2, 3, 4, 5], 2: [6], 3: [7], 4: [8], 5: [9], 6: [10], 10: [11]}
    tree = SearchTree(lambda v: adj.get(v, []), {99}, 6, 1)
    tree.plant((0,), [1])
    tree.width = 4
    tree.step()
    tree.width = 1
    tree.step()
    assert [r.vid for r in tree.parked_roots()] == [3, 4, 5]
    assert sorted(u[0][-1] for u in tree.give()) == [3, 4]


def test_through_search_reports_paths_to_every_target():
    rnd = random.Random(8)
    for _ in range(800):
        n, adj = random_graph(rnd)
        k = rnd.randint(1, 5)
        targets = set(rnd.sample(range(1, n), rnd.randint(1, 3)))
        want = set()
        stack = [(0,)]
        while stack:
            p = stack.pop()
            for w in adj.get(p[-1], ()):
                if w not in p and len(p) <= k:
                    if w in targets:
                        want.add((*p, w))
                    stack.append((*p, w))
        tree = SearchTree(lambda v: adj.get(v, []), targets, k, rnd.choice([1, 2, None]), True)
        tree.plant((0,), adj.get(0, []))
        got = [p for found in tree.run() for p in found]
        assert len(got) == len(set(got)) and set(got) == want


@pytest.mark.parametrize("edges, s, t, k, n", [
    ([(0, 1)], 0, 1, 1, 1), ([(0, 1)], 1, 0, 5, 0), ([(0, 1), (1, 2), (2, 3)], 0, 3, 2, 0), ([(0, 0), (0, 1), (0, 1)], 0, 1, 3, 1), ([(1, 2)], 0, 2, 3, 0),
    ([(a, b) for a in range(6) for b in range(6)], 0, 5, 5, 1 + 4 + 12 + 24 + 24),
])
def test_corner_cases(edges, s, t, k, n):
    assert len(guided(adjacency(edges), s, t, k, 2, 2)) == n
