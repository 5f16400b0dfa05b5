"""What a task runs on the adjacency of one (query, shard): generators of paths, with counters."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from .tree import SearchTree


@dataclass
class Job:
    """One query's share of work on one shard."""

    adj: dict[int, list[int]]
    s: int
    targets: set[int]
    k: int
    shard: int = 0
    shards: int = 1
    static: dict[int, int] | None = None
    options: dict = field(default_factory=dict)
    counts: dict[str, int] = field(default_factory=dict)

    def neighbours(self, v: int) -> list[int]:
        return self.adj.get(v, [])

    def seeds(self) -> list[int]:
        return self.neighbours(self.s)[self.shard :: self.shards]

    def add(self, **more: int) -> None:
        for k, v in more.items():
            self.counts[k] = self.counts.get(k, 0) + v


Paths = Iterator[list[tuple[int, ...]]]


def guided(job: Job) -> Paths:
    """Guided search: the width-bounded tree, with learned floors."""
    o = job.options
    tree = SearchTree(job.neighbours, job.targets, job.k, o.get("width"), o.get("through", False), job.static, o.get("relax", True))
    tree.plant((job.s,), job.seeds())
    yield from tree.run()
    job.counts = tree.counts


def guided_first(job: Job) -> Paths:
    """Guided search that stops after `most` paths."""
    left = job.options["most"]
    for found in guided(job):
        yield found[:left]
        left -= len(found)
        if left <= 0:
            return


def barrier_dfs(job: Job) -> Paths:
    """The same pruning, one path at a time."""
    job.options = job.options | {"width": 1}
    yield from guided(job)


def plain_dfs(job: Job) -> Paths:
    """No pruning at all: what every other method must agree with."""
    probes = 0
    for seed in job.seeds():
        stack = [((job.s,), iter([seed]))]
        while stack:
            trail, heads = stack[-1]
            w = next(heads, None)
            if w is None:
                stack.pop()
                continue
            probes += 1
            if w in trail:
                continue
            if w in job.targets:
                yield [(*trail, w)]
                continue
            if len(trail) < job.k:
                stack.append(((*trail, w), iter(job.neighbours(w))))
    job.add(probes=probes)


def replay_dfs(job: Job) -> Paths:
    """Pattern mining's way: only prefixes are kept, and each step of one is made from scratch,
    its candidates recomputed from the first vertex on."""
    probes, prefixes = 0, [(job.s, v) for v in reversed(job.seeds())]
    while prefixes:
        prefix = prefixes.pop()
        seen: set[int] = set()
        alive = True
        for a, b in zip(prefix, prefix[1:]):  # nothing of the parent's work is remembered
            seen.add(a)
            here = job.neighbours(a)
            probes += len(here)
            alive = alive and b in here and b not in seen
        if not alive:
            continue
        last = prefix[-1]
        if last in job.targets:
            yield [prefix]
            continue
        if len(prefix) <= job.k:
            for w in reversed(job.neighbours(last)):
                probes += 1
                if w not in prefix:
                    prefixes.append((*prefix, w))
    job.add(probes=probes)


def _witness(job: Job, v: int, trail: tuple[int, ...], budget: int) -> list[int] | None:
    """A shortest path from v to a target of at most `budget` hops that avoids the trail."""
    if v in job.targets:
        return [v]
    came, front = {v: None}, deque([(v, 0)])
    while front:
        u, d = front.popleft()
        if d == budget:
            continue
        for w in job.neighbours(u):
            job.counts["check_probes"] = job.counts.get("check_probes", 0) + 1
            if w in came or w in trail:
                continue
            came[w] = u
            if w in job.targets:
                out = [w]
                while came[out[-1]] is not None:
                    out.append(came[out[-1]])
                return out[::-1]
            front.append((w, d + 1))
    return None


def verified_dfs(job: Job) -> Paths:
    """DFS that takes a step only if a bounded search still reaches a target from there.

    check="every" searches before each step; check="lazy" does not search while the step
    follows the path that the last search found, since that path is still free.
    """
    lazy = job.options.get("check", "every") == "lazy"

    def visit(trail: tuple[int, ...], heads: list[int], known: list[int] | None) -> Iterator[list[tuple[int, ...]]]:
        for w in heads:
            job.add(probes=1)
            if w in trail:
                continue
            if w in job.targets:
                yield [(*trail, w)]
                continue
            budget = job.k - len(trail)
            if budget < 1:
                continue
            if lazy and known and known[0] == w:
                path = known
            else:
                job.add(checks=1)
                path = _witness(job, w, trail, budget)
            if path is not None:
                yield from visit((*trail, w), job.neighbours(w), path[1:])

    yield from visit((job.s,), job.seeds(), None)


def barrier_join(job: Job) -> Paths:
    """Both halves by barrier DFS on one machine, joined at the midpoints."""
    (t,) = job.targets
    left_k, right_k = -(-job.k // 2), job.k // 2
    if t in job.neighbours(job.s):
        yield [(job.s, t)]
    if not right_k:
        return
    back: dict[int, list[int]] = {}
    for u in sorted(job.adj):
        for w in job.adj[u]:
            back.setdefault(w, []).append(u)

    def ball(adj: dict[int, list[int]], v: int, most: int) -> set[int]:
        seen, front = {v}, [v]
        for _ in range(most):
            front = [w for w in dict.fromkeys(x for u in front for x in adj.get(u, ())) if w not in seen]
            seen.update(front)
        return seen

    mids = (ball(job.adj, job.s, left_k) & ball(back, t, right_k)) - {job.s, t}
    halves = []
    for adj, start, avoid, most in ((job.adj, job.s, t, left_k), (back, t, job.s, right_k)):
        tree = SearchTree(lambda v, adj=adj, avoid=avoid: [w for w in adj.get(v, ()) if w != avoid], mids, most, 1, True)
        tree.plant((start,), tree.neighbours(start))
        halves.append([p for found in tree.run() for p in found])
        for name, n in tree.counts.items():
            job.add(**{name: n})
    by_mid: dict[tuple[int, int], list[tuple[int, ...]]] = {}
    for p in halves[1]:
        by_mid.setdefault((p[-1], len(p)), []).append(p)
    for p in halves[0]:
        for size in {len(p), len(p) - 1}:
            for q in by_mid.get((p[-1], size), ()):
                if size > 1 and not set(p[:-1]) & set(q):
                    yield [p + q[-2::-1]]


ENGINES: dict[str, Callable[[Job], Paths]] = {
    "guided": guided, "guided_first": guided_first, "barrier_dfs": barrier_dfs, "plain_dfs": plain_dfs, "replay_dfs": replay_dfs, "verified_dfs": verified_dfs, "barrier_join": barrier_join,
}
