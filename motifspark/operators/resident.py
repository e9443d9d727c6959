"""Index, loads and splits in the driver's memory, for queries whose arcs are few.

The arcs of a query's label pairs are counted first. Up to MOST of them (both ends; 16 bytes each), they are read once and
the steps of index.py, loads.py and splitting.py are done on arrays, with the same results: what those spend on small
jobs would be most of a small query's time. Beyond, callers use the tables. Arcs are kept with the graph, so a set of
queries reads each pair of labels once; what is kept is bounded by the same number.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.plans.pattern import QueryGraph
from motifspark.plans.planner import Plan, make_plan

from .filters import DEFAULT, candidates
from .graph import LabelledGraph
from .search import NONE, Index, Pairs, Steps

#: Arcs of a query's label pairs that are taken into memory.
MOST = 4_000_000


def _pairs_of(q: QueryGraph) -> set[tuple[int, int]]:
    return {(min(q.labels[a], q.labels[b]), max(q.labels[a], q.labels[b])) for a, b in q.edges}


def pair_sizes(g: LabelledGraph, pairs: set[tuple[int, int]]) -> dict[tuple[int, int], int]:
    """The number of arcs of each pair of labels (the lower one at the start); asked once for each pair."""
    known = g.__dict__.setdefault("_pair_sizes", {})
    new = sorted(pairs - known.keys())
    if new:
        ends = {x for p in new for x in p}
        rows = g.arcs.filter(F.col("src_label").isin(*ends) & F.col("dst_label").isin(*ends) & (F.col("src_label") <= F.col("dst_label")))
        found = rows.groupBy("src_label", "dst_label").agg(F.count("*").alias("n"))  # pairs of the query's labels
        known.update(dict.fromkeys(new, 0) | {(r["src_label"], r["dst_label"]): r["n"] for r in found.collect()})
    return {p: known[p] for p in pairs}


def arcs_of(g: LabelledGraph, q: QueryGraph, most: int = MOST, more: tuple[QueryGraph, ...] = ()) -> dict[tuple[int, int], Pairs] | None:
    """{query edge (a, b), a < b: (images of a, images of b)}; None if there are more than most. more: queries to read for at
    the same time."""
    pairs = set().union(*map(_pairs_of, (q, *more)))
    sizes = pair_sizes(g, pairs)
    if 2 * sum(sizes[p] for p in _pairs_of(q)) > most:
        return None
    if g.directed or g.edge_label:  # relations depend on the query edge, not on labels alone
        found = None
        edges = sorted({(min(e), max(e)) for e in q.edges})
        for i, (a, b) in enumerate(edges):
            part = g.relation(q, a, b, "a", "b").select(F.lit(i).alias("e"), "a", "b")
            found = part if found is None else found.unionByName(part)
        e, a, b = (c.to_numpy() for c in found.toArrow().combine_chunks().columns)
        return {edge: (a[e == i], b[e == i]) for i, edge in enumerate(edges)}
    kept = g.__dict__.setdefault("_resident", {})
    new = sorted(p for p in pairs if p not in kept)
    if new and 2 * sum(sizes[p] for p in pairs) > most:
        # as many of the queries as have room together, the one asked for first
        pairs = _pairs_of(q)
        for other in more if not pairs <= kept.keys() else ():
            if 2 * sum(sizes[p] for p in pairs | _pairs_of(other)) <= most:
                pairs |= _pairs_of(other)
        new = sorted(p for p in pairs if p not in kept)
    if new:
        if 2 * sum(len(x[0]) for x in kept.values()) + 2 * sum(sizes[p] for p in new) > most:
            kept.clear()
            new = sorted(pairs)
        # a condition for each of thousands of pairs is more code than a stage may have, so pairs are a table; ranges reach the scan
        wanted = g.arcs.sparkSession.createDataFrame(pa.table({"src_label": pa.array([x for x, _ in new], pa.int32()), "dst_label": pa.array([y for _, y in new], pa.int32())}))
        low, high = [min(p[k] for p in new) for k in (0, 1)], [max(p[k] for p in new) for k in (0, 1)]
        near = g.arcs.filter(F.col("src_label").between(low[0], high[0]) & F.col("dst_label").between(low[1], high[1]))
        rows = near.join(F.broadcast(wanted), ["src_label", "dst_label"]).select("src_label", "dst_label", "src", "dst").toArrow().combine_chunks()
        x, y, a, b = (c.to_numpy() for c in rows.columns)
        order = np.lexsort((b, a, y, x))
        x, y, a, b = x[order], y[order], a[order], b[order]
        cut = np.flatnonzero(np.concatenate([[True], (x[1:] != x[:-1]) | (y[1:] != y[:-1])])) if len(x) else np.zeros(0, int)
        kept.update({p: (np.zeros(0, np.int64),) * 2 for p in new})
        for lo, hi in zip(cut, [*cut[1:], len(x)], strict=False):  # without arcs, there is no cut
            kept[int(x[lo]), int(y[lo])] = a[lo:hi], b[lo:hi]
    out = {}
    for a, b in sorted({(min(e), max(e)) for e in q.edges}):
        x, y = q.labels[a], q.labels[b]
        pair = kept[min(x, y), max(x, y)]
        out[a, b] = pair if x <= y else pair[::-1]
    return out


def _side(arcs: dict[tuple[int, int], Pairs], a: int, b: int) -> Pairs:
    return arcs[a, b] if a < b else arcs[b, a][::-1]


def start_sets(g: LabelledGraph, q: QueryGraph, arcs: dict, filters: tuple[str, ...] = DEFAULT) -> dict[int, np.ndarray]:
    """The candidates of each query vertex by the filters, ascending."""
    if set(filters) <= {"label", "degree", "nlf"} and "nlf" in filters and q.edges and not (g.directed or g.edge_label):
        # enough neighbours of each label are enough neighbours
        out = {}
        for u in range(q.size):
            sets = []
            for x, need in q.label_needs(u).items():
                w = next(w for w in q.neighbours[u] if q.labels[w] == x)
                v, n = np.unique(_side(arcs, u, w)[0], return_counts=True)
                sets.append(v[n >= need])
            kept = sets[0]
            for s in sets[1:]:
                kept = np.intersect1d(kept, s, assume_unique=True)
            out[u] = kept
        return out
    rows = candidates(g, q, filters).select("u", "v").toArrow().combine_chunks()
    u, v = (c.to_numpy() for c in rows.columns)
    return {x: np.sort(v[u == x]) for x in range(q.size)}


def refined(q: QueryGraph, seq: tuple[int, ...], arcs: dict, sets: dict[int, np.ndarray], refine: str = "bottom_up") -> dict[int, np.ndarray]:
    """What the passes of index.py leave of the sets."""
    sets = dict(sets)

    def prune(u: int, others) -> None:
        for w in others:
            if w in q.neighbours[u]:
                a, b = _side(arcs, u, w)
                sets[u] = np.intersect1d(sets[u], a[np.isin(b, sets[w])])

    while refine != "none":
        before = sum(map(len, sets.values()))
        for i, u in enumerate(seq):
            prune(u, seq[:i])
        if refine != "top_down":
            for i, u in reversed(list(enumerate(seq))):
                prune(u, seq[i + 1 :])
        if refine != "fixpoint" or before == sum(map(len, sets.values())):
            break
    return sets


TYPES = {"bigint": np.int64, "decimal": object, "double": np.float64}


@dataclass
class Resident:
    """Candidate sets, index edges by child, pairs for the other query edges, loads by vertex (those of 0 left out) and sums
    by child, as arrays."""

    plan: Plan
    sets: dict[int, np.ndarray]
    edges: dict[int, Pairs]
    closing: dict[tuple[int, int], Pairs]
    loads: dict[int, tuple[np.ndarray, np.ndarray]]
    sums: dict[int, tuple[np.ndarray, np.ndarray]]

    @property
    def index_edges(self) -> int:
        return sum(len(a) for a, _ in self.edges.values())

    def total(self):
        s = self.loads[self.plan.tree.root][1]
        return s.sum() if len(s) else 0

    def built(self) -> Index:
        """The index, of edges that lead on only."""
        edges = {}
        for u, (a, b) in self.edges.items():
            keep = np.isin(a, self.sums[u][0]) & np.isin(b, self.loads[u][0])
            edges[u] = a[keep], b[keep]
        return Index(Steps.of(self.plan), edges, self.closing)


def build(q: QueryGraph, plan: Plan, arcs: dict, sets: dict[int, np.ndarray], refine: str = "bottom_up", mode: str = "decimal") -> Resident:
    """The index of a plan, and its loads (mode "decimal": whole numbers of any size)."""
    kind, tree = TYPES[mode], plan.tree
    sets = refined(q, tree.sequence, arcs, sets, refine)

    def between(a: int, b: int) -> Pairs:
        x, y = _side(arcs, a, b)
        keep = np.isin(x, sets[a]) & np.isin(y, sets[b])
        return x[keep], y[keep]

    edges = {w: between(tree.parent[w], w) for w in tree.sequence[1:]}
    closing = {(w, u): between(w, u) for u in range(q.size) for w in plan.back(u)}
    loads: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    sums: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for u in reversed(tree.sequence):
        v, load = sets[u], np.ones(len(sets[u]), kind)
        for w in tree.children(u):
            a, b = edges[w]
            known, below = loads[w]
            keep = np.isin(b, known)
            a, b = a[keep], b[keep]
            order = np.argsort(a, kind="stable")
            a, each = a[order], below[np.searchsorted(known, b[order])]
            at = np.flatnonzero(np.concatenate([[True], a[1:] != a[:-1]])) if len(a) else np.zeros(0, int)
            s = np.add.reduceat(each, at) if len(at) else np.zeros(0, kind)
            sums[w] = a[at], s
            both, i, j = np.intersect1d(v, a[at], assume_unique=True, return_indices=True)
            if kind is np.int64 and len(at):
                about = np.add.reduceat(each.astype(np.float64), at)
                if max(about.max(), (load[i].astype(np.float64) * about[j]).max(initial=0)) > 2.0**62:
                    raise OverflowError("loads don't fit 64 bits: use decimal or double")
            v, load = both, load[i] * s[j]
        loads[u] = v, load
    return Resident(plan, sets, edges, closing, loads, sums)


def prepared(g: LabelledGraph, q: QueryGraph, filters: tuple[str, ...] = DEFAULT, refine: str = "bottom_up", root: int | None = None, order: str = "core_first", given: tuple[int, ...] | None = None, load_mode: str = "decimal", most: int = MOST, arcs: dict | None = None) -> Resident | None:
    """Candidates, plan, index and loads; None if there are too many arcs."""
    arcs = arcs_of(g, q, most) if arcs is None else arcs
    if arcs is None:
        return None
    sets = start_sets(g, q, arcs, filters)
    plan = make_plan(q, {u: len(s) for u, s in sets.items()}, root, order, given)
    return build(q, plan, arcs, sets, refine, load_mode)


@dataclass
class Split:
    """Partial matches (a row of images in vertex order, NONE where not mapped), their depth and load."""

    plan: Plan
    depth: np.ndarray
    m: np.ndarray
    load: np.ndarray
    limit: int
    total: int
    expanded: dict[int, int]

    def order(self) -> np.ndarray:
        """By descending load, then images; not mapped comes first."""
        keys = [self.m[:, u] for u in reversed(range(self.m.shape[1]))]
        small = len(self.load) and float(self.load.max()) < 2**62
        return np.lexsort((*keys, -self.load.astype(np.int64) if small or not len(self.load) else -self.load.astype(np.float64)))


def split(index: Index, r: Resident, workers: int = 30, delta: float | None = None, delta_factor: float = 1.0, split_depth: int | None = None) -> Split:
    """What splitting.split_prefixes() gives."""
    from .splitting import split_limit

    plan, n = r.plan, r.plan.query.size
    total = r.total()
    limit = split_limit(total, workers, delta, delta_factor)
    v, load = r.loads[plan.tree.root]
    m, k = {plan.tree.root: v}, 1
    parts, expanded = [], {}

    def put(m: dict, load: np.ndarray, k: int) -> None:
        rows = np.full((len(load), n), NONE)
        for u, x in m.items():
            rows[:, u] = x
        parts.append((np.full(len(load), k, np.int32), rows, load))

    while True:
        if k == n or split_depth == k:
            put(m, load, k)
            break
        if split_depth is None:
            heavy = load > limit
            put({u: x[~heavy] for u, x in m.items()}, load[~heavy], k)
            m, load = {u: x[heavy] for u, x in m.items()}, load[heavy]
            if not len(load):
                break
            expanded[k] = len(load)
        u = plan.order[k]
        p = plan.tree.parent[u]
        here, s = r.sums[u]
        share = load // s[np.searchsorted(here, m[p])] if len(load) else load
        known, each = r.loads[u]
        out, below = [], []
        for row, more in index.extended(m, k):
            out.append({w: x[row] for w, x in m.items()} | {u: more})
            below.append(share[row] * each[np.searchsorted(known, more)])
        m = {w: np.concatenate([x[w] for x in out]) if out else np.zeros(0, np.int64) for w in plan.order[: k + 1]}
        load = np.concatenate(below) if below else load[:0]
        k += 1
    depth, rows, loads = (np.concatenate(x) for x in zip(*parts, strict=True))
    return Split(plan, depth, rows, loads, limit, total, expanded)


def lpt(load: np.ndarray, order: np.ndarray, workers: int) -> np.ndarray:
    """The worker of each row: in the given order, each to the least loaded, the lowest of equals."""
    heap = [(0, w) for w in range(workers)]
    out = np.zeros(len(load), np.int32)
    values = load.tolist()
    for i in order.tolist():
        total, w = heap[0]
        out[i] = w
        heapq.heapreplace(heap, (total + values[i], w))
    return out


def assign(s: Split, workers: int, how: str = "lpt", head: int | None = None) -> np.ndarray:
    """The worker of each row, as assignment.assign_workers() deals them."""
    order = s.order()
    k = np.arange(len(order))
    out = np.zeros(len(order), np.int32)
    if how == "lpt":
        return lpt(s.load, order, workers)
    if how == "naive":
        out[np.lexsort([s.m[:, u] for u in reversed(range(s.m.shape[1]))])] = k % workers
        return out
    if how == "prefix_sum":
        ordered = s.load[order]
        total = max(1, ordered.sum()) if len(order) else 1
        ahead = np.cumsum(ordered) - ordered if len(order) else ordered
        out[order] = [min(workers - 1, int(a * workers // total)) for a in ahead.tolist()]
        return out
    deal = lambda k: np.where((k // workers) % 2 == 0, k % workers, workers - 1 - k % workers)
    if how == "snake":
        out[order] = deal(k)
        return out
    if how == "hybrid":
        top = order[: head or len(order)]
        out[top] = lpt(s.load, top, workers)[top]
        out[order[len(top) :]] = deal(np.arange(len(order) - len(top)))
        return out
    raise ValueError(f"unknown assignment {how}")


def corrected(s: Split, run, one_in: int = 10) -> np.ndarray:
    """The loads, those of each depth scaled by what a tenth of its rows (every tenth in assignment order) really leads to.
    run(split, depth of each row) gives the rows' matches by depth."""
    chosen = np.zeros(len(s.load), bool)
    chosen[s.order()[::one_in]] = True
    part = Split(s.plan, s.depth[chosen], s.m[chosen], s.load[chosen], s.limit, s.total, {})
    found = {r["worker"]: r["matches"] for r in run(part, part.depth - 1).groupBy("worker").agg(F.sum("matches").alias("matches")).collect()}
    out = s.load.astype(object)
    for k in np.unique(part.depth).tolist():
        scale = found.get(k - 1, 0) / max(1, int(part.load[part.depth == k].sum()))
        at = s.depth == k
        out[at] = np.array([max(1, round(int(x) * scale)) for x in s.load[at].tolist()], object)
    return out


def as_rows(spark, s: Split, worker: np.ndarray) -> DataFrame:
    """depth, m, worker."""
    size = s.m.shape[1]
    m = pa.array(s.m.reshape(-1), mask=s.m.reshape(-1) == NONE)
    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(s.m) + 1) * size, pa.int32()), m)
    rows = pa.table({"depth": pa.array(s.depth, pa.int32()), "m": lists, "worker": pa.array(worker, pa.int32())})
    return spark.createDataFrame(rows)
