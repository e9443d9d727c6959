"""Many patterns at once, and patterns collected from a graph by walks."""

from __future__ import annotations

import functools
import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motifspark.common import ranked, written
from motifspark.plans.pattern import QueryGraph
from motifspark.plans.planner import make_plan

from . import resident
from .baselines import vertex_order
from .graph import LabelledGraph
from .matcher import match
from .search import NONE, Index, Output, Steps, groups

RESULT = "query_id int, m string"


def match_batch(g: LabelledGraph, queries: dict[int, QueryGraph], workers: int = 30, place: str = "auto", **options) -> DataFrame:
    """query_id, m (images in vertex order, joined by "-"): embeddings of all patterns, by the decomposed method.

    Each pattern has its index, loads and splits; the prefixes of all go to the workers together, largest first, in one job.
    Patterns whose arcs are too many for arrays are matched by tables, one after the other.
    """
    every = tuple(queries.values())
    small: dict[int, tuple[resident.Resident, Index]] = {}
    out, splits = [], []
    held = 0
    for i, q in queries.items():
        if q.size == 1:
            out.append(match(g, q).select(F.lit(i).alias("query_id"), F.col("m0").cast("string").alias("m")))
            continue
        arcs = None if place == "tables" or held > resident.MOST else resident.arcs_of(g, q, more=every)
        if arcs is None:
            rows = match(g, q, place="tables", workers=workers, **options)
            out.append(rows.select(F.lit(i).alias("query_id"), F.concat_ws("-", *(F.col(f"m{u}") for u in range(q.size))).alias("m")))
            continue
        r = resident.prepared(g, q, arcs=arcs, **options)
        index = r.built()
        held += r.index_edges + sum(len(a) for a, _ in r.closing.values())
        small[i] = r, index
        splits.append((i, resident.split(index, r, workers)))
    if small:
        out.append(_together(g, small, splits, workers))
    if not out:
        return g.vertices.sparkSession.createDataFrame([], RESULT)
    return functools.reduce(DataFrame.unionByName, out)


def _together(g: LabelledGraph, small: dict, splits: list, workers: int) -> DataFrame:
    spark = g.vertices.sparkSession
    load = np.concatenate([s.load.astype(object) for _, s in splits])
    order = np.array(sorted(range(len(load)), key=lambda k: (-load[k], k)), np.int64)
    worker = resident.lpt(load, order, workers)
    parts, at = [], 0
    for i, s in splits:
        n, size = s.m.shape
        m = pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * size, pa.int32()), pa.array(s.m.reshape(-1), mask=s.m.reshape(-1) == NONE))
        parts.append(pa.table({"query_id": pa.array(np.full(n, i), pa.int32()), "depth": pa.array(s.depth, pa.int32()), "m": m, "worker": pa.array(worker[at : at + n], pa.int32())}))
        at += n
    shared = spark.sparkContext.broadcast({i: (Steps.of(r.plan), index) for i, (r, index) in small.items()})

    def run(source):
        for b in source:
            ids = b.column("query_id").to_numpy()
            for i in np.unique(ids):
                steps, index = shared.value[int(i)]
                out = Output(steps, False)
                for w, depth, images in groups(b.filter(pa.array(ids == i)), steps):
                    for rows in out.run(index, w, depth, images):
                        cols = [c.cast(pa.string()) for c in rows.columns[1:]]
                        joined = pa.compute.binary_join_element_wise(*cols, "-")
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(rows.num_rows, i, np.int32)), joined], names=["query_id", "m"])

    return spark.createDataFrame(pa.concat_tables(parts).combine_chunks()).repartitionById(workers, "worker").mapInArrow(run, RESULT)


def match_shapes(g: LabelledGraph, queries: dict[int, QueryGraph]) -> DataFrame:
    """query_id, m as match_batch(), by extension alone: patterns with the same edges are matched together, their labels being
    a small table (one row for each pattern) that is joined to the arcs. No jobs run before the result is asked for."""
    shapes: dict[tuple, dict[int, QueryGraph]] = {}
    for i, q in queries.items():
        if q.directed or q.edge_labels:
            raise ValueError("shapes are of undirected patterns without edge labels")
        shapes.setdefault((q.size, q.edges), {})[i] = q
    spark = g.vertices.sparkSession
    arcs = g.arcs.select("src", "dst", "src_label", "dst_label")
    out = None
    for (size, _), qs in shapes.items():
        q = next(iter(qs.values()))
        table = F.broadcast(spark.createDataFrame([(i, *x.labels) for i, x in qs.items()], ", ".join(["query_id int", *(f"l{u} int" for u in range(size))])))
        order = vertex_order(q)
        first = order[0]
        rows = g.vertices.join(table, F.col("label") == F.col(f"l{first}")).select(*table.columns, F.col("vid").alias(f"m{first}"))
        for k, u in enumerate(order[1:], 1):
            before = [w for w in order[:k] if w in q.neighbours[u]]
            step = arcs.select(F.col("src").alias(f"m{before[0]}"), F.col("dst").alias(f"m{u}"), F.col("dst_label").alias(f"l{u}"))
            rows = rows.join(step, [f"m{before[0]}", f"l{u}"])
            for w in order[:k]:
                rows = rows.filter(F.col(f"m{w}") != F.col(f"m{u}"))
            for w in before[1:]:
                rows = rows.join(arcs.select(F.col("src").alias(f"m{w}"), F.col("dst").alias(f"m{u}")), [f"m{w}", f"m{u}"], "left_semi")
        part = rows.select("query_id", F.concat_ws("-", *(F.col(f"m{u}") for u in range(size))).alias("m"))
        out = part if out is None else out.unionByName(part)
    return out


def _neighbour_lists(g: LabelledGraph) -> DataFrame:
    near = g.__dict__.get("_near")
    if near is None:
        near = g.__dict__["_near"] = written(g.neighbours(), "walk-neighbours")
    return near


#: Arcs (both ends) that are taken to the driver for walks, as numbers of four bytes.
WALKED = 32_000_000
#: Arcs that are sent to the driver at a time.
SENT = 1_500_000


def _starts(g: LabelledGraph, ids: DataFrame | np.ndarray, walks: int, seed: int, most: int | None = None) -> dict[int, int]:
    """{walk: vertex}: the vertex number (walk * 7919 + seed) mod n, by id, of those with neighbours, which are ids (vid; or
    an ascending array). Up to half of WALKED of them (or most) are ordered on the driver."""
    n = g.vertices.count()
    have = len(ids) if isinstance(ids, np.ndarray) else ids.count()
    if not have:
        return {}
    wanted = {w: (w * 7919 + seed) % n % have for w in range(walks)}
    if not isinstance(ids, np.ndarray) and have > (WALKED // 2 if most is None else most):
        rows = ranked(ids, "_r", F.asc("vid")).filter(F.col("_r").isin(sorted(set(wanted.values()))))
        at = {r["_r"]: r["vid"] for r in rows.collect()}  # one row for each start
        return {w: at[k] for w, k in wanted.items()}
    if not isinstance(ids, np.ndarray):
        ids = np.sort(ids.toArrow().combine_chunks().column("vid").to_numpy())
    return {w: int(ids[k]) for w, k in wanted.items()}


def _linked(g: LabelledGraph, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids, begin, dst): the neighbours of ids[k] are those numbered dst[begin[k]:begin[k + 1]], ascending. Edges are read once,
    in parts of about SENT rows."""
    edges = g.arcs.select("src", "dst").filter("src < dst")
    many = max(1, -(-least // (2 * SENT)))
    ends = []
    for k in range(many):
        part = edges if many == 1 else edges.filter(F.pmod(F.xxhash64("src"), F.lit(many)) == k)
        ends.append([c.to_numpy().astype(np.int64) for c in part.toArrow().combine_chunks().columns])
    ids = np.unique(np.concatenate([np.unique(x) for both in ends for x in both]))
    keys = []
    while ends:
        a, b = (np.searchsorted(ids, x) for x in ends.pop())
        keys += [a * len(ids) + b, b * len(ids) + a]
    key = np.sort(np.concatenate(keys))
    del keys
    key = key[np.concatenate([[True], key[1:] != key[:-1]])] if len(key) else key
    return ids, np.searchsorted(key, np.arange(len(ids) + 1) * len(ids)), (key % max(1, len(ids))).astype(np.int32)


def random_walks(g: LabelledGraph, walks: int, steps: int, seed: int = 1) -> DataFrame:
    """walk_id, step, vid: walks that start at the vertex number (walk * 7919 + seed) mod n, by id, and go on to neighbour
    number (seed * 31 + step * 17 + vid) mod degree, by id. One join for each step."""
    starts = g.vertices.sparkSession.createDataFrame(list(_starts(g, _neighbour_lists(g).select("vid"), walks, seed).items()), "walk_id int, vid long")
    return walks_from(_neighbour_lists(g), starts, steps, seed)


def walks_from(near: DataFrame, starts: DataFrame, steps: int, seed: int = 1) -> DataFrame:
    """The same for given starts (walk_id, vid). near: vid, nbrs (ascending)."""
    here = starts.select("walk_id", F.lit(0).alias("step"), "vid")
    out = here
    for s in range(1, steps):
        k = ((seed * 31 + s * 17 + F.col("vid")) % F.size("nbrs")).cast("int")
        here = here.join(near, "vid").select("walk_id", F.lit(s).alias("step"), F.get("nbrs", k).alias("vid"))
        if s % 20 == 0:
            here = written(here, "walks")
        out = out.unionByName(here)
    return out


def walk_paths(g: LabelledGraph, walks: int, steps: int, seed: int = 1, most: int | None = None, until: int | None = None) -> dict[int, list[int]]:
    """random_walks() on the driver, as lists; walked there if the graph has at most so many arcs (WALKED), else by lookups. Walks
    are as many and as long as is asked for, whatever the graph's size. until: a walk ends when it has met so many vertices."""
    arcs = g.arcs.count()
    if arcs > (WALKED if most is None else most):
        near = _successors(g)
        return _stepwise(near, _starts(g, near.filter("i = 0").select(F.col("src").alias("vid")).distinct(), walks, seed, most), steps, seed, until)
    ids, begin, dst = _linked(g, arcs)
    starts = _starts(g, ids, walks, seed)
    if not starts:
        return {}
    at = np.searchsorted(ids, np.array(list(starts.values()), np.int64))
    paths = [ids[at]]
    for s in range(1, steps):  # all walks go on together
        at = dst[begin[at] + (seed * 31 + s * 17 + ids[at]) % (begin[at + 1] - begin[at])].astype(np.int64)
        paths.append(ids[at])
    return {w: _up_to(p, until) for w, p in zip(starts, np.stack(paths, 1).tolist(), strict=True)}


def _up_to(path: list[int], many: int | None) -> list[int]:
    """The path up to where it has met so many vertices."""
    seen = set()
    for k, v in enumerate(path, 1):
        seen.add(v)
        if len(seen) == many:
            return path[:k]
    return path


def _successors(g: LabelledGraph) -> DataFrame:
    """src, dst, i (dst's number among src's neighbours, by id), n (of neighbours), sorted by src in every file, so that a
    lookup of some vertices reads a few pages."""
    found = g.__dict__.get("_next")
    if found is None:
        w = Window.partitionBy("src")
        rows = g.arcs.select("src", "dst").withColumn("i", F.dense_rank().over(w.orderBy("dst")) - 1)
        found = g.__dict__["_next"] = written(rows.withColumn("n", F.max("i").over(w) + 1), "walk-steps", {"parquet.filter.dictionary.enabled": "false"})
    return found


def _lookups(values: int) -> dict[str, str]:
    """Settings for lookups: so many values of a condition are handed to the Parquet reader one by one (beyond its limit, Spark
    hands on their range only), and files are read side by side."""
    return {"spark.sql.parquet.pushdown.inFilterThreshold": str(values), "spark.sql.files.maxPartitionBytes": "16m"}


def _stepwise(near: DataFrame, starts: dict[int, int], steps: int, seed: int, until: int | None) -> dict[int, list[int]]:
    """Walks of a graph that doesn't fit: one lookup for each step, a row for each place walks are at."""
    spark = near.sparkSession
    wanted = _lookups(len(starts))
    before = {k: spark.conf.get(k) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        out = {w: [v] for w, v in starts.items()}
        met = {w: {v} for w, v in starts.items()}
        for s in range(1, steps):
            going = [w for w in out if len(met[w]) != until]
            if not going:
                break
            here = ", ".join(f"{v}L" for v in sorted({out[w][-1] for w in going}))
            rows = near.filter(f"src in ({here}) and i = pmod({seed * 31 + s * 17}L + src, n)").select("src", "dst")
            to = {r["src"]: r["dst"] for r in rows.collect()}
            for w in going:
                out[w].append(to[out[w][-1]])
                met[w].add(out[w][-1])
        return out
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


@dataclass(frozen=True)
class Walked:
    """A pattern collected by a walk, and the vertices it was collected from (one of its embeddings). inside: all of the graph's
    edges between them, by their numbers, if they are known."""

    query: QueryGraph
    vertices: tuple[int, ...]
    inside: frozenset[tuple[int, int]] | None = None

    def arcs(self) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray]]:
        """What resident.arcs_of() gives for the graph of these vertices."""
        found: dict[tuple[int, int], list] = {}
        labels, at = self.query.labels, self.vertices
        for i, j in sorted(self.inside):
            found.setdefault((labels[i], labels[j]), []).append((at[i], at[j]))
            found.setdefault((labels[j], labels[i]), []).append((at[j], at[i]))
        pairs = {p: tuple(np.array(sorted(rows), np.int64).T) for p, rows in found.items()}
        return {(a, b): pairs[labels[a], labels[b]] for a, b in sorted({(min(e), max(e)) for e in self.query.edges})}


#: A pattern is sparse if its average degree is at most so much.
SPARSE = 3


def walk_queries(g: LabelledGraph, size: int, sparse: bool, count: int, tries: int | None = None, seed: int = 1) -> dict[int, Walked]:
    """Patterns of size vertices: of the first count walks (out of tries, 4 * size steps each) that meet so many vertices and
    have the density. A pattern has all edges between its vertices; a sparse one whose average degree would be over 3 keeps
    the edges by which the walk came to a new vertex and, of the others, as many as its limit allows, in order. Not sparse
    are walks whose average degree is over 3."""
    paths = walk_paths(g, tries or 3 * count, 4 * size, seed, until=size)  # what follows the last vertex of a pattern is no part of it
    chosen = {w: list(dict.fromkeys(p))[:size] for w, p in sorted(paths.items())}
    chosen = {w: vs for w, vs in chosen.items() if len(vs) == size}
    if not chosen:
        return {}
    spark = g.vertices.sparkSession
    members = F.broadcast(spark.createDataFrame(pa.table({"walk_id": pa.array([w for w in chosen for _ in range(size)], pa.int32()), "u": pa.array([i for _ in chosen for i in range(size)], pa.int32()), "vid": pa.array([v for vs in chosen.values() for v in vs], pa.int64())})))
    labels = {(r["walk_id"], r["u"]): r["label"] for r in g.vertices.join(members, "vid").collect()}
    a, b = members.select("walk_id", F.col("u").alias("u1"), F.col("vid").alias("src")), members.select("walk_id", F.col("u").alias("u2"), F.col("vid").alias("dst"))
    inside: dict[int, set] = {}
    met = F.broadcast(spark.createDataFrame(pa.table({"vid": pa.array(sorted({v for vs in chosen.values() for v in vs}), pa.int64())})))
    near = g.edges.join(met.withColumnRenamed("vid", "src"), "src", "left_semi").join(met.withColumnRenamed("vid", "dst"), "dst", "left_semi")
    for r in near.join(a, "src").join(b, ["walk_id", "dst"]).select("walk_id", "u1", "u2").collect():
        inside.setdefault(r["walk_id"], set()).add((min(r["u1"], r["u2"]), max(r["u1"], r["u2"])))
    out: dict[int, Walked] = {}
    for w, vs in chosen.items():
        edges = inside[w]
        if 2 * len(edges) > SPARSE * size:
            if sparse:
                at = {v: i for i, v in enumerate(vs)}
                came: dict[int, tuple[int, int]] = {}
                for x, y in zip(paths[w], paths[w][1:], strict=False):
                    if x in at and y in at and at[y] not in came and at[y] > at[x]:
                        came[at[y]] = at[x], at[y]
                tree = {came[u] for u in range(1, size)}
                edges = tree | set(sorted(edges - tree)[: math.floor(SPARSE * size / 2) - len(tree)])
        elif not sparse:
            continue
        out[w] = Walked(QueryGraph(tuple(labels[w, i] for i in range(size)), tuple(sorted(edges))), tuple(vs), frozenset(inside[w]))
        if len(out) == count:
            break
    return out


def contains(g: LabelledGraph, walked: Walked, more: tuple[QueryGraph, ...] = ()) -> bool:
    """Whether the method finds the walk's own embedding: index and search with every vertex's candidates cut down to it.
    more: queries whose arcs are read at the same time."""
    q = walked.query
    arcs = resident.arcs_of(g, q, more=more)
    if arcs is None and walked.inside is not None:
        arcs = walked.arcs()
    elif arcs is None:
        own = g.induced(g.vertices.filter(F.col("vid").isin(*walked.vertices)).select("vid"))
        arcs = resident.arcs_of(own, q)
    sets = {u: np.array([v]) for u, v in enumerate(walked.vertices)}
    start = resident.start_sets(g, q, arcs)
    plan = make_plan(q, {u: len(s) for u, s in start.items()})
    left = resident.refined(q, plan.tree.sequence, arcs, start)
    if not all(v in left[u] for u, v in enumerate(walked.vertices)):
        return False
    at = walked.vertices
    own = {(x, y): (a[keep], b[keep]) for (x, y), (a, b) in arcs.items() for keep in [(a == at[x]) & (b == at[y])]}
    r = resident.build(q, plan, own, sets)
    found = [m for m in r.built().finish({r.plan.tree.root: sets[r.plan.tree.root]}, 1)]
    return [tuple(int(m[u][0]) for u in range(q.size)) for m in found] == [walked.vertices]
