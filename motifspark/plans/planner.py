"""Matching plans: root, breadth-first tree, matching order. Small driver-side objects made from aggregate statistics."""

from __future__ import annotations

from dataclasses import dataclass

from .pattern import QueryGraph


@dataclass(frozen=True)
class Tree:
    """A breadth-first tree of a pattern. sequence lists the vertices level by level."""

    root: int
    parent: tuple[int | None, ...]
    sequence: tuple[int, ...]

    def children(self, u: int) -> tuple[int, ...]:
        return tuple(w for w in self.sequence if self.parent[w] == u)

    def depth(self, u: int) -> int:
        return 0 if self.parent[u] is None else 1 + self.depth(self.parent[u])

    def paths(self) -> list[list[int]]:
        """Root-to-leaf paths, in the order in which their ends are met."""
        ends = [u for u in self.sequence if not self.children(u)]
        out = []
        for u in ends:
            path = [u]
            while self.parent[path[0]] is not None:
                path.insert(0, self.parent[path[0]])
            out.append(path)
        return out

    def other_edges(self, q: QueryGraph) -> list[tuple[int, int]]:
        return [(a, b) for a, b in q.edges if self.parent[a] != b and self.parent[b] != a]


@dataclass(frozen=True)
class Plan:
    """tree, order (parents before children), and for each vertex the earlier neighbours that aren't its parent. via: the
    earlier neighbour whose arcs a vertex's images are taken from by joins (its parent, unless given)."""

    query: QueryGraph
    tree: Tree
    order: tuple[int, ...]
    via: tuple[int | None, ...] | None = None

    def __post_init__(self):
        at = {u: i for i, u in enumerate(self.order)}
        if sorted(self.order) != list(range(self.query.size)):
            raise ValueError("the order must name every vertex once")
        for u in self.order:
            if (p := self.tree.parent[u]) is not None and at[p] > at[u]:
                raise ValueError(f"vertex {u} stands before its parent {p} in the order")

    def back(self, u: int) -> tuple[int, ...]:
        before = self.order[: self.order.index(u)]
        return tuple(w for w in before if w in self.query.neighbours[u] and w != self.tree.parent[u])

    def source(self, u: int) -> int | None:
        return self.via[u] if self.via else self.tree.parent[u]

    def clashes(self, u: int) -> tuple[int, ...]:
        """Earlier vertices with u's label; others can't have the same image."""
        return tuple(w for w in self.order[: self.order.index(u)] if self.query.labels[w] == self.query.labels[u])


def choose_root(q: QueryGraph, counts: dict[int, int]) -> int:
    """The core vertex with the fewest candidates for each of its edges; ties: the lowest."""
    pool = [u for u in range(q.size) if q.cores[u] >= 2] or list(range(q.size))
    return min(pool, key=lambda u: (counts.get(u, 0) / max(1, q.degree(u)), u))


def bfs_tree(q: QueryGraph, root: int) -> Tree:
    parent: list[int | None] = [None] * q.size
    seen, sequence = {root}, [root]
    for u in sequence:  # grows while it is read
        for w in q.neighbours[u]:
            if w not in seen:
                seen.add(w)
                parent[w] = u
                sequence.append(w)
    return Tree(root, tuple(parent), tuple(sequence))


def matching_order(q: QueryGraph, tree: Tree, counts: dict[int, int] | None = None, strategy: str = "core_first", given: tuple[int, ...] | None = None) -> tuple[int, ...]:
    """The order in which vertices are mapped; a vertex never stands before its parent in the tree.

    bfs: level by level. connected: always a neighbour of what is mapped, lowest number first. rarest_first: of those,
    the one with the fewest candidates. core_first: core, then forest, then leaves, each by tree paths, cheap ones first
    (the product of a path's candidate counts over its other edges). given: as it is.
    """
    counts = counts or {}
    if strategy == "given":
        return tuple(given)
    if strategy == "bfs":
        return tree.sequence
    if strategy in ("connected", "rarest_first"):
        order = [tree.root]
        while len(order) < q.size:
            ready = [u for u in range(q.size) if u not in order and tree.parent[u] in order]
            order.append(min(ready, key=lambda u: (counts.get(u, 0) if strategy == "rarest_first" else 0, u)))
        return tuple(order)
    if strategy != "core_first":
        raise ValueError(f"unknown order {strategy}")
    others = tree.other_edges(q)
    core = [u for u in range(q.size) if q.cores[u] >= 2] or [tree.root]
    rank = {u: 0 if u in core else 2 if q.degree(u) == 1 and u != tree.root else 1 for u in range(q.size)}
    order = [tree.root]

    def cost(path: list[int], k: int) -> tuple:
        rest = [u for u in path if u not in order and rank[u] == k]
        size = 1.0
        for u in rest:
            size *= max(1, counts.get(u, 1))
        closing = sum(a in path or b in path for a, b in others)
        return size / max(1, closing), path

    for k in (0, 1, 2):
        while True:
            open_ = [p for p in tree.paths() if any(u not in order and rank[u] == k for u in p)]
            if not open_:
                break
            for u in min(open_, key=lambda p: cost(p, k)):
                if u not in order and rank[u] == k and tree.parent[u] in order:
                    order.append(u)
    return tuple(order)


#: Patterns up to so many vertices have all their orders compared by fewest_rows().
ORDERED = 7


def fewest_rows(q: QueryGraph, counts: dict[int, int], arcs: dict[tuple[int, int], int], root: int | None = None) -> Plan:
    """The plan whose order makes the fewest rows by estimate, each vertex taken from the earlier neighbour that leads to the
    fewest. arcs: {query edge (a, b), a < b: arcs of its labels}. Larger patterns have the plan of make_plan()."""
    return fewest_and_rows(q, counts, arcs, root)[0]


def fewest_and_rows(q: QueryGraph, counts: dict[int, int], arcs: dict[tuple[int, int], int], root: int | None = None) -> tuple[Plan, float]:
    """The plan of fewest_rows(), and the rows that it makes in all, by estimate (larger patterns: infinite)."""
    if q.size > ORDERED:
        return make_plan(q, counts, root), float("inf")
    tree = bfs_tree(q, choose_root(q, counts) if root is None else root)
    many = {u: max(1, counts.get(u, 1)) for u in range(q.size)}
    link = lambda a, b: max(1, arcs[min(a, b), max(a, b)])
    best: tuple = (float("inf"), (), {})

    def go(order: tuple[int, ...], via: dict[int, int], rows: float, cost: float) -> None:
        nonlocal best
        if cost >= best[0]:
            return
        if len(order) == q.size:
            best = cost, order, via
            return
        for u in range(q.size):
            if u in order or tree.parent[u] not in order:
                continue
            before = [w for w in order if w in q.neighbours[u]]
            w = min(before, key=lambda w: (link(w, u) / many[w], w != tree.parent[u]))
            made = rows * link(w, u) / many[w]
            left = made
            for x in before:
                left *= 1 if x == w else min(1.0, link(x, u) / many[x] / many[u])
            go((*order, u), via | {u: w}, left, cost + made)

    go((tree.root,), {}, many[tree.root], many[tree.root])
    return Plan(q, tree, best[1], tuple(best[2].get(u) for u in range(q.size))), best[0]


def make_plan(q: QueryGraph, counts: dict[int, int] | None = None, root: int | None = None, order: str = "core_first", given: tuple[int, ...] | None = None) -> Plan:
    """A plan from candidate counts. A given order fixes the root as its first vertex."""
    counts = counts or {}
    if given:
        order, root = "given", given[0] if root is None else root
    root = choose_root(q, counts) if root is None else root
    tree = bfs_tree(q, root)
    return Plan(q, tree, matching_order(q, tree, counts, order, given))
