"""Plain Python twins of the methods, for tests on small graphs."""

from __future__ import annotations

import heapq

from motifspark.plans.pattern import QueryGraph
from motifspark.plans.planner import Plan


def embeddings(labels: dict[int, int], edges: set[tuple[int, int]], q: QueryGraph) -> set[tuple[int, ...]]:
    near: dict[int, set[int]] = {v: set() for v in labels}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    out: set[tuple[int, ...]] = set()

    def grow(m: list[int]) -> None:
        u = len(m)
        if u == q.size:
            out.add(tuple(m))
            return
        for v, x in labels.items():
            if x == q.labels[u] and v not in m and all(m[w] in near[v] for w in q.neighbours[u] if w < u):
                grow([*m, v])

    grow([])
    return out


class Small:
    """Candidates, loads and heap-ordered splitting on dictionaries, as the textbook has them."""

    def __init__(self, labels: dict[int, int], edges: set[tuple[int, int]], plan: Plan, sets: dict[int, set[int]]):
        self.plan, self.sets = plan, sets
        self.near: dict[int, set[int]] = {v: set() for v in labels}
        for a, b in edges:
            self.near[a].add(b)
            self.near[b].add(a)
        self.load: dict[tuple[int, int], int] = {}
        for u in reversed(plan.tree.sequence):
            for v in sets[u]:
                x = 1
                for w in plan.tree.children(u):
                    x *= self.below(w, v)
                self.load[u, v] = x

    def below(self, w: int, v: int) -> int:
        return sum(self.load.get((w, x), 0) for x in self.near[v] & self.sets[w])

    def prefix_load(self, m: dict[int, int]) -> int:
        x = 1
        for u in m:
            for w in self.plan.tree.children(u):
                if w not in m:
                    x *= self.below(w, m[u])
        return x

    def extend(self, m: dict[int, int]):
        u = self.plan.order[len(m)]
        for v in self.near[m[self.plan.tree.parent[u]]] & self.sets[u]:
            if v not in m.values() and all(m[w] in self.near[v] for w in self.plan.back(u)) and self.load[u, v]:
                yield {**m, u: v}

    def split_by_heap(self, limit: int) -> set[tuple]:
        """The heaviest prefix is split first, until none is over the limit."""
        root = self.plan.tree.root
        heap, n, done = [], 0, set()
        for v in self.sets[root]:
            if self.load[root, v]:
                heapq.heappush(heap, (-self.load[root, v], n, {root: v}))
                n += 1
        while heap:
            load, _, m = heapq.heappop(heap)
            if -load <= limit or len(m) == self.plan.query.size:
                done.add((tuple(sorted(m.items())), -load))
                continue
            for x in self.extend(m):
                heapq.heappush(heap, (-self.prefix_load(x), n, x))
                n += 1
        return done
