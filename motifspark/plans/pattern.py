"""Query graphs: small labelled patterns, their text form, decomposition and symmetries. All of this is driver-side."""

from __future__ import annotations

import itertools
import re
from dataclasses import dataclass
from functools import cached_property


@dataclass(frozen=True)
class QueryGraph:
    """A connected, simple pattern. labels[u] is the label of vertex u; edges are pairs (directed if directed is set).

    edge_labels: for each edge, in order, its label or None for any. order_by: pairs (a, b) that must have m_a < m_b.
    """

    labels: tuple[int, ...]
    edges: tuple[tuple[int, int], ...]
    directed: bool = False
    edge_labels: tuple[int | None, ...] | None = None

    def __post_init__(self):
        n = len(self.labels)
        if not n:
            raise ValueError("a pattern needs a vertex")
        seen = set()
        for a, b in self.edges:
            if not (0 <= a < n and 0 <= b < n) or a == b:
                raise ValueError(f"edge {(a, b)} isn't between two vertices of the pattern")
            key = (a, b) if self.directed else (min(a, b), max(a, b))
            if key in seen:
                raise ValueError(f"edge {(a, b)} is given twice")
            seen.add(key)
        if self.edge_labels is not None and len(self.edge_labels) != len(self.edges):
            raise ValueError("as many edge labels as edges are needed")
        reached, todo = {0}, [0]
        while todo:
            for w in self.neighbours[todo.pop()]:
                if w not in reached:
                    reached.add(w)
                    todo.append(w)
        if len(reached) < n:
            raise ValueError("the pattern isn't connected")

    @property
    def size(self) -> int:
        return len(self.labels)

    @cached_property
    def neighbours(self) -> tuple[tuple[int, ...], ...]:
        out: list[set[int]] = [set() for _ in self.labels]
        for a, b in self.edges:
            out[a].add(b)
            out[b].add(a)
        return tuple(tuple(sorted(x)) for x in out)

    def degree(self, u: int) -> int:
        return len(self.neighbours[u])

    def relations(self, a: int, b: int) -> list[tuple[bool, int | None]]:
        """How data edges from a's image to b's must be: (along the edge's direction, edge label) for each query edge."""
        found = []
        for i, e in enumerate(self.edges):
            label = self.edge_labels[i] if self.edge_labels else None
            if e == (a, b):
                found.append((True, label))
            elif e == (b, a):
                found.append((False, label))
        return found

    def label_needs(self, u: int) -> dict[int, int]:
        """How many neighbours of each label u has."""
        out: dict[int, int] = {}
        for w in self.neighbours[u]:
            out[self.labels[w]] = out.get(self.labels[w], 0) + 1
        return out

    @cached_property
    def cores(self) -> tuple[int, ...]:
        """The core number of each vertex."""
        left = {u: set(ns) for u, ns in enumerate(self.neighbours)}
        out = [0] * self.size
        k = 0
        while left:
            low = [u for u, ns in left.items() if len(ns) <= k]
            if not low:
                k += 1
                continue
            for u in low:
                out[u] = k
                for w in left.pop(u):
                    if w in left:
                        left[w].discard(u)
        return tuple(out)

    @cached_property
    def parts(self) -> dict[str, tuple[int, ...]]:
        """core (2-core; for a tree its largest-degree vertex), leaves (other vertices of degree one), forest (the rest)."""
        core = [u for u in range(self.size) if self.cores[u] >= 2]
        if not core:
            core = [max(range(self.size), key=lambda u: (self.degree(u), -u))]
        leaves = [u for u in range(self.size) if self.degree(u) == 1 and u not in core]
        return {"core": tuple(core), "forest": tuple(u for u in range(self.size) if u not in core and u not in leaves), "leaves": tuple(leaves)}

    @cached_property
    def twins(self) -> tuple[tuple[int, ...], ...]:
        """Groups of two or more vertices with equal label and equal neighbours (each other left out)."""
        if self.directed or self.edge_labels:
            return ()
        groups: list[list[int]] = []
        for u in range(self.size):
            for g in groups:
                w = g[0]
                if self.labels[u] == self.labels[w] and set(self.neighbours[u]) - {w} == set(self.neighbours[w]) - {u}:
                    if all(set(self.neighbours[u]) - {x} == set(self.neighbours[x]) - {u} for x in g):
                        g.append(u)
                        break
            else:
                groups.append([u])
        return tuple(tuple(g) for g in groups if len(g) > 1)

    @cached_property
    def automorphisms(self) -> tuple[tuple[int, ...], ...]:
        """All vertex permutations that keep labels and edges (patterns of up to ten vertices)."""
        if self.size > 10:
            raise ValueError("automorphisms are listed for patterns of up to ten vertices")
        norm = (lambda a, b: (a, b)) if self.directed else (lambda a, b: (min(a, b), max(a, b)))
        mine = {norm(*e): (self.edge_labels[i] if self.edge_labels else None) for i, e in enumerate(self.edges)}
        out: list[tuple[int, ...]] = []

        def grow(image: list[int]) -> None:
            u = len(image)
            if u == self.size:
                out.append(tuple(image))
                return
            for w in range(self.size):
                if w in image or self.labels[w] != self.labels[u] or self.degree(w) != self.degree(u):
                    continue
                if all(mine.get(norm(x, u), 0) == mine.get(norm(image[x], w), 0) and (not self.directed or mine.get((u, x), 0) == mine.get((w, image[x]), 0)) for x in range(u)):
                    grow([*image, w])

        grow([])
        return tuple(out)


def parse_pattern(text: str) -> QueryGraph:
    """A pattern in text: "(a:0)-(b:1),(b)-(c:2)"; "->" for "-" makes it directed, "-[5]-" or "-[5]->" labels an edge."""
    names: dict[str, int] = {}
    labels: list[int | None] = []
    edges, elabels, directed = [], [], False

    def vertex(token: str) -> int:
        m = re.fullmatch(r"\(\s*(\w+)\s*(?::\s*(-?\d+)\s*)?\)", token.strip())
        if not m:
            raise ValueError(f"{token!r} is no vertex")
        if m[1] not in names:
            names[m[1]] = len(labels)
            labels.append(None)
        u = names[m[1]]
        if m[2] is not None:
            if labels[u] not in (None, int(m[2])):
                raise ValueError(f"vertex {m[1]} has two labels")
            labels[u] = int(m[2])
        return u

    for part in text.split(","):
        if m := re.fullmatch(r"\s*(\([^)]*\))\s*-\s*(?:\[\s*(-?\d+)\s*\]\s*-)?(>?)\s*(\([^)]*\))\s*", part):
            directed |= bool(m[3])
            edges.append((vertex(m[1]), vertex(m[4])))
            elabels.append(None if m[2] is None else int(m[2]))
        else:
            vertex(part)
    if None in labels:
        raise ValueError("each vertex needs a label once")
    return QueryGraph(tuple(labels), tuple(edges), directed, tuple(elabels) if any(x is not None for x in elabels) else None)


#: Patterns by name, labels modulo what the graph's labels are.
CATALOGUE = {
    "edge": QueryGraph((0, 1), ((0, 1),)),
    "wedge": QueryGraph((0, 1, 2), ((0, 1), (1, 2))),
    "star3": QueryGraph((0, 1, 2, 2), ((0, 1), (0, 2), (0, 3))),
    "triangle": QueryGraph((0, 1, 2), ((0, 1), (1, 2), (0, 2))),
    "square": QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (2, 3), (0, 3))),
    "tailed_triangle": QueryGraph((0, 1, 2, 3), ((0, 1), (1, 2), (0, 2), (2, 3))),
    "diamond": QueryGraph((0, 1, 2, 3), ((0, 1), (0, 2), (1, 2), (1, 3), (2, 3))),
    "house": QueryGraph((0, 1, 2, 3, 4), ((0, 1), (1, 2), (2, 3), (0, 3), (0, 4), (1, 4))),
    "bowtie_tail": QueryGraph((0, 1, 2, 3, 3), ((0, 1), (0, 2), (1, 2), (2, 3), (2, 4))),
    "path5": QueryGraph((0, 1, 2, 3, 4), ((0, 1), (1, 2), (2, 3), (3, 4))),
    "binary_tree7": QueryGraph((0, 1, 2, 3, 4, 5, 6), ((0, 1), (0, 2), (1, 3), (1, 4), (2, 5), (2, 6))),
    "clique4": QueryGraph((0, 1, 2, 3), tuple(itertools.combinations(range(4), 2))),
    "twin_star": QueryGraph((0, 1, 1, 2), ((0, 1), (0, 2), (0, 3))),
    "same3": QueryGraph((0, 0, 0), ((0, 1), (1, 2), (0, 2))),
    # on the trade graph with kind labels: region 1, nation 2, supplier 3, customer 4, part 5, order 6
    "ops_triangle": QueryGraph((6, 5, 3), ((0, 1), (0, 2), (1, 2))),
    "local_supply": QueryGraph((4, 2, 3, 6), ((0, 1), (1, 2), (2, 3), (0, 3))),
    "shared_part_supplier": QueryGraph((6, 5, 6, 3), ((0, 1), (1, 2), (2, 3), (0, 3))),
}
