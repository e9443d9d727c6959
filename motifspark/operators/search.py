"""The search that a worker runs: partial matches are extended in blocks, depth first (numpy, inside Arrow batches).

A block holds many partial matches of one depth. Extending it by a vertex looks up the index neighbours of the parent's
images, drops images used before, and tests the query edges outside the tree. A block whose extension would be larger
than ROOM rows is cut first and its parts follow one after the other, so a task's memory doesn't grow with its results.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from motifspark.plans.planner import Plan

#: Rows that an extension may have, unless a single partial match has more.
ROOM = 1 << 18
NONE = np.int64(-(2**63))

Pairs = tuple[np.ndarray, np.ndarray]


@dataclass(frozen=True)
class Steps:
    """What of a plan a search needs: the order, and for each vertex its parent, the vertices mapped before that it must be
    linked to besides, and those that its image must differ from."""

    order: tuple[int, ...]
    parent: tuple[int | None, ...]
    back: tuple[tuple[int, ...], ...]
    clash: tuple[tuple[int, ...], ...]

    @staticmethod
    def of(plan: Plan) -> Steps:
        us = range(plan.query.size)
        return Steps(plan.order, plan.tree.parent, tuple(plan.back(u) for u in us), tuple(plan.clashes(u) for u in us))

    @property
    def size(self) -> int:
        return len(self.order)


class Index:
    """Index edges of each tree edge (by child) and the pairs that close the other query edges, over numbers of the ids."""

    def __init__(self, steps: Steps, edges: dict[int, Pairs], closing: dict[tuple[int, int], Pairs]):
        self.steps = steps
        parts = [x for ab in (*edges.values(), *closing.values()) for x in ab]
        self.ids = np.unique(np.concatenate(parts)) if parts else np.zeros(0, np.int64)
        n = len(self.ids)
        self.begin, self.child, self.keys = {}, {}, {}
        for u, (a, b) in edges.items():
            a, b = np.searchsorted(self.ids, a), np.searchsorted(self.ids, b)
            order = np.lexsort((b, a))
            self.child[u] = b[order]
            self.begin[u] = np.searchsorted(a[order], np.arange(n + 1))
            self.keys[u] = a[order] * n + b[order] if steps.back[u] else None
        self.close = {wu: np.sort(np.searchsorted(self.ids, a) * n + np.searchsorted(self.ids, b)) for wu, (a, b) in closing.items()}
        self.close_begin = {wu: np.searchsorted(have, np.arange(n + 1) * n) for wu, have in self.close.items()}

    def numbers(self, images: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(numbers of ids, whether the index has them)."""
        if not len(self.ids):
            return np.zeros(len(images), np.int64), np.zeros(len(images), bool)
        at = np.minimum(np.searchsorted(self.ids, images), len(self.ids) - 1)
        return at, self.ids[at] == images

    def _step(self, m: dict[int, np.ndarray], k: int) -> tuple[np.ndarray, np.ndarray] | list[int]:
        """(rows of the block, their images of the k-th vertex), in numbers; or, if they are too many, where to cut the block."""
        s, n = self.steps, len(self.ids)
        u = s.order[k]
        first = s.parent[u]
        lo = self.begin[u][m[first]]
        many = self.begin[u][m[first] + 1] - lo
        for w in s.back[u]:  # images are taken from the query edge that leads to the fewest, the others are tests
            begin = self.close_begin[w, u]
            if (fewer := begin[m[w] + 1] - begin[m[w]]).sum() < many.sum():
                first, lo, many = w, begin[m[w]], fewer
        at = m[first]
        ends = np.cumsum(many)
        total = int(ends[-1]) if len(ends) else 0
        if total > ROOM and len(at) > 1:
            cut = np.unique(np.searchsorted(ends, np.arange(ROOM, total, ROOM)) + 1)
            cut = cut[cut < len(at)].tolist()
            if cut:
                return [0, *cut, len(at)]
        row = np.repeat(np.arange(len(at)), many)
        place = np.arange(total) - np.repeat(ends - many - lo, many)
        image = self.child[u][place] if first == s.parent[u] else self.close[first, u][place] % n
        for w in s.clash[u]:
            keep = m[w][row] != image
            row, image = row[keep], image[keep]
        for w in (s.parent[u], *s.back[u]):
            if w == first:
                continue
            want, have = m[w][row] * n + image, self.keys[u] if w == s.parent[u] else self.close[w, u]
            place = np.searchsorted(have, want)
            keep = have[np.minimum(place, len(have) - 1)] == want if len(have) else np.zeros(len(want), bool)
            row, image = row[keep], image[keep]
        return row, image

    def _known(self, images: dict[int, np.ndarray]) -> tuple[np.ndarray, dict[int, np.ndarray]]:
        """(rows whose images the index has, those in numbers)."""
        m, ok = {}, np.ones(len(next(iter(images.values()))), bool)
        for u, x in images.items():
            m[u], there = self.numbers(x)
            ok &= there
        rows = np.flatnonzero(ok)
        return rows, {u: x[rows] for u, x in m.items()}

    def extended(self, images: dict[int, np.ndarray], depth: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(rows, their images of the next vertex) of partial matches of one depth."""
        rows, m = self._known(images)
        todo = [(0, len(rows))] if len(rows) else []
        while todo:
            lo, hi = todo.pop()
            found = self._step({u: x[lo:hi] for u, x in m.items()}, depth)
            if isinstance(found, list):
                todo += [(lo + a, lo + b) for a, b in reversed(list(zip(found, found[1:], strict=False)))]
            else:
                yield rows[lo:hi][found[0]], self.ids[found[1]]

    def finish(self, images: dict[int, np.ndarray], depth: int) -> Iterator[dict[int, np.ndarray]]:
        """Blocks of images of all vertices, from partial matches of one depth: {vertex: ids}."""
        s = self.steps
        if depth == s.size:
            yield images
            return
        rows, m = self._known(images)
        stack = [(depth, m)] if len(rows) else []
        while stack:
            k, m = stack.pop()
            if k == s.size:
                yield {u: self.ids[x] for u, x in m.items()}
                continue
            found = self._step(m, k)
            if isinstance(found, list):
                stack += [(k, {w: x[a:b] for w, x in m.items()}) for a, b in reversed(list(zip(found, found[1:], strict=False)))]
            elif len(found[0]):
                stack.append((k + 1, {w: x[found[0]] for w, x in m.items()} | {s.order[k]: found[1]}))


def names(size: int) -> list[str]:
    return [f"m{u}" for u in range(size)]


def groups(b: pa.RecordBatch, steps: Steps) -> Iterator[tuple[int, int, dict[int, np.ndarray]]]:
    """(worker, depth, images) of the partial matches in a batch with worker, depth and m."""
    depth, worker = (b.column(c).to_numpy(zero_copy_only=False) for c in ("depth", "worker"))
    m = b.column("m").flatten().fill_null(int(NONE)).to_numpy(zero_copy_only=False).reshape(-1, steps.size)
    for w in np.unique(worker):
        for k in np.unique(depth[worker == w]):
            here = (worker == w) & (depth == k)
            yield int(w), int(k), {u: m[here, u] for u in steps.order[:k]}


RESULT, SPENT = "worker int", "worker int, subtasks long, matches long, cpu_ms double, wall_ms double"


class Output:
    """What a task gives back: matches, or for each worker what it did and what that took."""

    def __init__(self, steps: Steps, spent: bool):
        self.steps, self.spent = steps, spent
        self.sums: dict[int, list] = {}

    def schema(self) -> str:
        return SPENT if self.spent else ", ".join([RESULT, *(f"{c} long" for c in names(self.steps.size))])

    def run(self, index: Index, worker: int, depth: int, images: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
        size = self.steps.size
        cpu, wall, found = time.process_time(), time.perf_counter(), 0
        for m in index.finish(images, depth):
            found += len(m[0])
            if not self.spent:
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(m[0]), worker, np.int32)), *(pa.array(m[u]) for u in range(size))], names=["worker", *names(size)])
        old = self.sums.setdefault(worker, [0, 0, 0.0, 0.0])
        new = (len(next(iter(images.values()))), found, 1000 * (time.process_time() - cpu), 1000 * (time.perf_counter() - wall))
        self.sums[worker] = [a + b for a, b in zip(old, new, strict=True)]

    def rest(self) -> Iterator[pa.RecordBatch]:
        if self.spent and self.sums:
            cols = [list(self.sums), *map(list, zip(*self.sums.values(), strict=True))]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64()), strict=True)], names=["worker", "subtasks", "matches", "cpu_ms", "wall_ms"])


def with_shared_index(index_of, steps: Steps, spent: bool = False):
    """A function for mapInArrow: batches of worker, depth and m; index_of() gives the index in the task."""

    def run(source):
        out = Output(steps, spent)
        for b in source:
            for worker, depth, images in groups(b, steps):
                yield from out.run(index_of(), worker, depth, images)
        yield from out.rest()

    return run, Output(steps, spent).schema()


def edge_kinds(plan: Plan) -> list[tuple[int, int, int]]:
    """(kind, a, b) of the index rows that a search needs: the child's number for a tree edge (a: parent, b: child), and
    size * (1 + w) + u for the pairs that close the query edge (w, u)."""
    size = plan.query.size
    tree = [(u, plan.tree.parent[u], u) for u in plan.order[1:]]
    return tree + [(size * (1 + w) + u, w, u) for u in range(size) for w in plan.back(u)]


class _Gathered:
    """Index rows of one unit as they come."""

    def __init__(self, steps: Steps):
        self.steps, self.parts = steps, {}

    def add(self, kind: int, rows: pa.RecordBatch) -> None:
        self.parts.setdefault(kind, []).append(tuple(rows.column(c).to_numpy(zero_copy_only=False) for c in ("a", "b")))

    def built(self) -> Index:
        s, none = self.steps, (np.zeros(0, np.int64),) * 2
        pairs = {k: tuple(np.concatenate(x) for x in zip(*v, strict=True)) for k, v in self.parts.items()}
        return Index(s, {u: pairs.get(u, none) for u in s.order[1:]}, {(w, u): pairs.get(s.size * (1 + w) + u, none) for u in range(s.size) for w in s.back[u]})


def _runs(b: pa.RecordBatch, columns: tuple[str, ...]) -> Iterator[tuple[tuple[int, ...], pa.RecordBatch]]:
    """(values, rows) of the stretches of a batch with equal values in the columns."""
    if not b.num_rows:
        return
    values = [b.column(c).to_numpy(zero_copy_only=False) for c in columns]
    new = np.flatnonzero(np.concatenate([[True], np.logical_or.reduce([v[1:] != v[:-1] for v in values])]))
    for lo, hi in zip(new, [*new[1:], b.num_rows], strict=True):
        yield tuple(int(v[lo]) for v in values), b.slice(lo, hi - lo)


def with_own_index(steps: Steps, spent: bool = False):
    """A function for mapInArrow: rows of worker, unit, kind, a, b, depth, m, in that order. The index rows of a unit come
    first (see edge_kinds()), then, with kind size * (size + 1), its partial matches."""
    last = steps.size * (steps.size + 1)

    def run(source):
        out = Output(steps, spent)
        at, gathered, index = None, None, None
        for b in source:
            for (worker, unit, kind), rows in _runs(b, ("worker", "unit", "kind")):
                if (worker, unit) != at:
                    at, gathered, index = (worker, unit), _Gathered(steps), None
                if kind < last:
                    gathered.add(kind, rows)
                    continue
                if index is None:
                    index, gathered = gathered.built(), None
                for w, depth, images in groups(rows, steps):
                    yield from out.run(index, w, depth, images)
        yield from out.rest()

    return run, Output(steps, spent).schema()


def with_cells(steps: Steps):
    """A function for mapInArrow: rows of worker (a cell), kind, a, b, ordered by worker; each cell is searched by itself."""

    def run(source):
        out, at, gathered = Output(steps, False), None, None

        def searched():
            first = steps.order[1]
            if first in gathered.parts:
                start = np.unique(np.concatenate([a for a, _ in gathered.parts[first]]))
                yield from out.run(gathered.built(), at, 1, {steps.order[0]: start})

        for b in source:
            for (cell, kind), rows in _runs(b, ("worker", "kind")):
                if cell != at:
                    if at is not None:
                        yield from searched()
                    at, gathered = cell, _Gathered(steps)
                gathered.add(kind, rows)
        if at is not None:
            yield from searched()

    return run, Output(steps, False).schema()
