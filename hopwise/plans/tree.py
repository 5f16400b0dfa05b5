"""The search tree of one (query, shard): growing, folding, steering, handing over.

All numbers are hops. A floor h of vertex v at node n says: each path from v to a target
that avoids the vertices from the root to n, v itself excepted, has at least h hops. It
holds for all of n's descendants, since their stacks block more. Unknown floors are 0.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator

UNLIMITED = 1 << 60


class Node:
    __slots__ = ("cursor", "done", "floors", "kids", "level", "parent", "trail", "vid")

    def __init__(self, vid: int, level: int, parent: Node | None, trail: tuple[int, ...]):
        self.vid, self.level, self.parent, self.trail = vid, level, parent, trail
        self.cursor, self.kids, self.done, self.floors = 0, 0, False, {}


class LeafIndex:
    """The nodes that still have neighbours to read, by level."""

    def __init__(self, levels: int):
        self.at = [deque() for _ in range(levels + 1)]

    def __len__(self) -> int:
        return sum(map(len, self.at))

    def deepest(self) -> int:
        return next(i for i in range(len(self.at) - 1, -1, -1) if self.at[i])


class SearchTree:
    def __init__(self, neighbours: Callable[[int], list[int]], targets: set[int], k: int, width: int | None = None, through: bool = False, static: dict[int, int] | None = None, relax: bool = True, donor_floor: str = "unit"):
        self.neighbours, self.targets, self.k = neighbours, targets, k
        self.width = width or UNLIMITED
        self.through, self.static, self.relax, self.donor_floor = through, static, relax, donor_floor
        self.leaves = LeafIndex(k)
        self.read: set[int] = set()
        self.into: dict[int, list[int]] = {}
        self.found: list[tuple[int, ...]] = []
        self.live = 0
        self.counts = dict.fromkeys(("probes", "on_trail", "below_floor", "nodes", "peak_nodes", "rounds", "folded", "relaxed", "given", "paths"), 0)

    # -- start -----------------------------------------------------------------

    def plant(self, trail: tuple[int, ...], seeds: list[int]) -> None:
        """A root at the end of `trail` whose children are the seeds; a seed that is a target is a path."""
        root = Node(trail[-1], len(trail) - 1, None, trail)
        root.done = True
        for v in seeds:
            if v in trail:
                continue
            if v in self.targets:
                self._emit(trail, v)
                root.floors[root.vid] = 1
                if not self.through:
                    continue
            if root.level + 1 < self.k and root.level + 1 + self._static(v) <= self.k:
                self._child(root, v)

    def _child(self, parent: Node, v: int) -> None:
        node = Node(v, parent.level + 1, parent, (*parent.trail, v))
        parent.kids += 1
        self.leaves.at[node.level].append(node)
        self.live += 1
        self.counts["nodes"] += 1
        self.counts["peak_nodes"] = max(self.counts["peak_nodes"], self.live)

    def _emit(self, trail: tuple[int, ...], v: int) -> None:
        self.found.append((*trail, v))
        self.counts["paths"] += 1

    def _static(self, v: int) -> int:
        if self.static is None or v in self.targets:
            return 0
        return self.static.get(v, UNLIMITED)

    def _floor(self, node: Node, v: int) -> int:
        """What the nearest node of the stack that knows v says."""
        here: Node | None = node
        while here is not None:
            if (h := here.floors.get(v)) is not None:
                return h
            here = here.parent
        return 0

    # -- grow ------------------------------------------------------------------

    def ready(self) -> Iterator[Node]:
        """The waiting nodes of the deepest level, in the order in which they are read."""
        return iter(self.leaves.at[self.leaves.deepest()]) if len(self.leaves) else iter(())

    def grow(self, lists: dict[int, list[int]] | None = None) -> list[Node]:
        """Read ready nodes until `width` children are made; returns nodes that died childless.
        With `lists`, only nodes whose neighbours are in it are read."""
        waiting, made, dead = self.leaves.at[self.leaves.deepest()], 0, []
        self.counts["rounds"] += 1
        skipped = deque()
        while waiting and made < self.width:
            node = waiting[0]
            if lists is not None and node.vid not in lists:
                skipped.append(waiting.popleft())
                continue
            made += self._read(node, lists[node.vid] if lists is not None else self.neighbours(node.vid), self.width - made)
            if not node.done:
                break
            waiting.popleft()
            if not node.kids:
                node.floors.setdefault(node.vid, self.k - node.level + 1)
                dead.append(node)
        waiting.extendleft(reversed(skipped))
        return dead

    def _read(self, node: Node, heads: list[int], room: int) -> int:
        level, trail, k, made = node.level, node.trail, self.k, 0
        if node.vid not in self.read:
            self.read.add(node.vid)
            for w in heads:
                self.into.setdefault(w, []).append(node.vid)
        count = self.counts
        while node.cursor < len(heads):
            if made >= room:
                return made
            w = heads[node.cursor]
            node.cursor += 1
            count["probes"] += 1
            if w in trail:
                count["on_trail"] += 1
                continue
            target = w in self.targets
            if target:
                self._emit(trail, w)
                node.floors[node.vid] = min(node.floors.get(node.vid, UNLIMITED), 1)
                if not self.through:
                    continue
            if level == k - 1:
                continue
            if level + 1 + (0 if target else max(self._static(w), self._floor(node, w))) <= k:
                self._child(node, w)
                made += 1
            else:
                count["below_floor"] += 1
        node.done = True
        return made

    # -- fold ------------------------------------------------------------------

    def fold(self, dead: list[Node]) -> None:
        for node in dead:
            while node.parent is not None:
                parent, h = node.parent, node.floors[node.vid]
                if self.through and node.vid in self.targets:
                    h = node.floors[node.vid] = 0
                own = parent.floors.get(parent.vid, UNLIMITED)
                parent.floors[parent.vid] = min(own, h + 1)
                if self.relax and h + node.level <= self.k:
                    self._relax(node, h)
                for v, f in node.floors.items():
                    if f > parent.floors.get(v, -1):
                        parent.floors[v] = f
                parent.kids -= 1
                self.live -= 1
                self.counts["folded"] += 1
                node = parent
                if not (node.done and not node.kids):
                    break

    def _relax(self, node: Node, h: int) -> None:
        """With the node off the stack, what reaches its vertex reaches a target through it."""
        floors, front, hop = node.floors, [node.vid], h
        while front:
            hop += 1
            lowered = []
            for v in front:
                for u in self.into.get(v, ()):
                    if floors.get(u, 0) > hop:
                        floors[u] = hop
                        lowered.append(u)
                        self.counts["relaxed"] += 1
            front = lowered

    # -- run -------------------------------------------------------------------

    def step(self) -> None:
        self.fold(self.grow())

    def run(self, probes: int = UNLIMITED) -> Iterator[list[tuple[int, ...]]]:
        """Rounds until the tree is empty or so many probes are spent; yields each round's paths."""
        stop = self.counts["probes"] + probes
        while True:
            if self.found:
                out, self.found = self.found, []
                yield out
            if not len(self.leaves) or self.counts["probes"] >= stop:
                return
            self.step()

    # -- hand over -------------------------------------------------------------

    def parked_roots(self) -> list[Node]:
        """The shallowest nodes, below the root, whose waiting descendants all lie above the
        deepest level: the search would come to them last."""
        if not len(self.leaves):
            return []
        deepest = self.leaves.deepest()
        active, below = set(), {}
        for level in self.leaves.at:
            for leaf in level:
                here: Node | None = leaf
                while here is not None:
                    if leaf.level == deepest:
                        active.add(id(here))
                    below[id(here)] = here
                    here = here.parent
        parked = [n for n in below.values() if id(n) not in active and n.parent is not None]
        if not parked:
            return []
        least = min(n.level for n in parked)
        return sorted((n for n in parked if n.level == least), key=lambda n: n.trail)

    def give(self, n: int | None = None) -> list[Unit]:
        """Split off half of the parked roots, rounded up, with all that waits below them."""
        roots = self.parked_roots()
        roots = roots[: -(-len(roots) // 2) if n is None else n]
        given = {id(r): r for r in roots}
        parts: dict[int, list[tuple[tuple[int, ...], int]]] = {i: [] for i in given}
        gone = 0
        for level in self.leaves.at:
            keep = deque()
            for leaf in level:
                here: Node | None = leaf
                while here is not None and id(here) not in given:
                    here = here.parent
                if here is None:
                    keep.append(leaf)
                else:
                    parts[id(here)].append((leaf.trail, leaf.cursor))
            level.clear()
            level.extend(keep)
        dead = []
        for r in roots:
            parent = r.parent
            # A fold of the parent must not claim more than the given part may still find.
            bound = 1
            if self.donor_floor == "static" and self.static is not None:
                bound = 1 + self._static(r.vid)
            elif self.donor_floor == "none":
                bound = UNLIMITED
            if bound < UNLIMITED:
                parent.floors[parent.vid] = min(parent.floors.get(parent.vid, UNLIMITED), bound)
            parent.kids -= 1
            gone += 1
            if parent.done and not parent.kids:
                parent.floors.setdefault(parent.vid, self.k - parent.level + 1)
                dead.append(parent)
        self.live = max(0, self.live - gone)
        self.counts["given"] += len(roots)
        self.fold([d for d in dead if d.parent is not None])
        return [u for parts_ in parts.values() for u in parts_]

    def take(self, units: list[Unit]) -> None:
        """Continue given waiting nodes, each as a root of its own without floors."""
        for trail, cursor in units:
            node = Node(trail[-1], len(trail) - 1, None, trail)
            node.cursor = cursor
            self.leaves.at[node.level].append(node)
            self.live += 1

    def remaining(self) -> list[Unit]:
        """All that waits, as units."""
        return [(leaf.trail, leaf.cursor) for level in self.leaves.at for leaf in level]


#: A waiting node: its trail from s and how many of its neighbours are read.
Unit = tuple[tuple[int, ...], int]
