"""Candidate filters: which data vertices a query vertex may be mapped to.

label; degree (at least the query vertex's); nlf (as many neighbours of each label as it has); mnd (a neighbour of at
least its neighbours' largest degree); core (at least its core number); khop (within k steps, as many vertices of each
label as the query vertex reaches; vertices reached by a shorter way count, too); bijection (its query neighbours can be
mapped to different neighbours, each passing label and degree). Every filter keeps all vertices that an embedding uses.

All vertices of a query share one profile table: one aggregation of the arcs at its labels, one column for each label.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motifspark.common import written
from motifspark.plans.pattern import QueryGraph

from .graph import LabelledGraph

DEFAULT = ("label", "degree", "nlf")


def profile(g: LabelledGraph, q: QueryGraph, mnd: bool = False) -> DataFrame:
    """vid, label, degree, n_<label> for the query's labels, and max_degree of the neighbours (if asked for)."""
    labels = sorted(set(q.labels))
    arcs = g.arcs.filter(F.col("src_label").isin(labels))
    if g.directed or g.edge_label:
        arcs = arcs.select("src", "dst", "src_label", "dst_label").distinct()
    sums = [F.count("*").alias("degree"), *(F.count(F.when(F.col("dst_label") == x, 1)).alias(f"n_{x}") for x in labels)]
    if mnd:
        arcs = arcs.join(g.degrees().select(F.col("vid").alias("dst"), F.col("degree").alias("there")), "dst")
        sums.append(F.max("there").alias("max_degree"))
    rows = arcs.groupBy(F.col("src").alias("vid")).agg(*sums)
    rows = g.vertices.filter(F.col("label").isin(labels)).join(rows, "vid", "left")
    return rows.fillna(0)


def candidates(g: LabelledGraph, q: QueryGraph, filters: tuple[str, ...] = DEFAULT, hops: int = 2) -> DataFrame:
    """u, v: the candidates of every query vertex."""
    unknown = set(filters) - {"label", "degree", "nlf", "mnd", "core", "khop", "bijection"}
    if unknown:
        raise ValueError(f"unknown filters {sorted(unknown)}")
    rows = profile(g, q, "mnd" in filters)
    tests = []
    for u in range(q.size):
        test = F.col("label") == q.labels[u]
        if "degree" in filters:
            test &= F.col("degree") >= q.degree(u)
        if "nlf" in filters:
            for x, n in q.label_needs(u).items():
                test &= F.col(f"n_{x}") >= n
        if "mnd" in filters and q.neighbours[u]:
            test &= F.col("max_degree") >= max(q.degree(w) for w in q.neighbours[u])
        tests.append(F.when(test, F.lit(u)))
    # one pass over the profile for all query vertices
    found = rows.select(F.col("vid").alias("v"), F.explode(F.array_compact(F.array(*tests))).alias("u")).select("u", "v")
    if "core" in filters:
        cores = core_numbers(g, max(q.cores))
        need = F.element_at(F.array(*map(F.lit, q.cores)), F.col("u") + 1)
        found = found.join(cores, found["v"] == cores["vid"]).filter(F.col("core") >= need).select("u", "v")
    if "khop" in filters:
        found = _khop(g, q, found, hops)
    if "bijection" in filters:
        found = _bijection(g, q, found)
    return found


def core_numbers(g: LabelledGraph, most: int | None = None) -> DataFrame:
    """vid, core: the largest k such that the vertex lies in a part where all have k neighbours (up to most, if given).

    Every vertex starts at its degree (or most) and goes to the largest h such that h of its neighbours stand at h or more,
    until none changes. A round is an aggregation of the arcs by (vertex, neighbour's value) and one sum down the values,
    so a hub costs as many rows as its neighbours have different values. Values are written each round.
    """
    ends = written(g.arcs.select("src", "dst").distinct(), "core-arcs")
    cap = (lambda c: F.least(c, F.lit(most))) if most is not None else (lambda c: c)
    now = written(ends.groupBy(F.col("src").alias("vid")).agg(cap(F.count("*")).cast("int").alias("core")), "cores")
    down = Window.partitionBy("src").orderBy(F.desc("there"))
    while True:
        seen = ends.join(now.select(F.col("vid").alias("dst"), F.col("core").alias("there")), "dst").groupBy("src", "there").agg(F.count("*").alias("n"))
        best = seen.withColumn("upto", F.sum("n").over(down)).groupBy(F.col("src").alias("vid")).agg(F.max(F.least("there", "upto")).alias("h"))
        after = written(now.join(best, "vid").select("vid", F.least("core", "h").cast("int").alias("core"), (F.col("h") < F.col("core")).alias("moved")), "cores")
        now = after.select("vid", "core")
        if after.filter("moved").isEmpty():
            return g.vertices.select("vid").join(now, "vid", "left").select("vid", F.coalesce("core", F.lit(0)).alias("core"))


def _reach(q: QueryGraph, u: int, hops: int) -> dict[int, int]:
    seen, edge = {u}, {u}
    for _ in range(hops):
        edge = {w for x in edge for w in q.neighbours[x]} - seen
        seen |= edge
    out: dict[int, int] = {}
    for w in seen - {u}:
        out[q.labels[w]] = out.get(q.labels[w], 0) + 1
    return out


def _khop(g: LabelledGraph, q: QueryGraph, found: DataFrame, hops: int) -> DataFrame:
    """Vertices within hops steps are counted by label; an injective image keeps them apart, so counts may be compared."""
    step = g.arcs.select("src", "dst").distinct()
    near = found.select(F.col("v").alias("vid")).distinct().select("vid", F.col("vid").alias("at"))
    seen = near
    for _ in range(hops):
        near = near.join(step, near["at"] == step["src"]).select("vid", F.col("dst").alias("at")).distinct()
        seen = seen.unionByName(near).distinct()
    labels = sorted(set(q.labels))
    seen = seen.filter("at <> vid").join(g.vertices, seen["at"] == g.vertices["vid"]).select(seen["vid"], "label")
    sums = seen.groupBy(seen["vid"]).agg(*(F.count(F.when(F.col("label") == x, 1)).alias(f"r_{x}") for x in labels))
    test = F.lit(False)
    for u in range(q.size):
        ok = F.col("u") == u
        for x, n in _reach(q, u, hops).items():
            ok &= F.coalesce(f"r_{x}", F.lit(0)) >= n
        test |= ok
    return found.join(sums, found["v"] == sums["vid"], "left").filter(test).select("u", "v")


def _bijection(g: LabelledGraph, q: QueryGraph, found: DataFrame) -> DataFrame:
    """Drops v from u's candidates unless u's neighbours have different images among v's neighbours (bipartite matching)."""
    near = g.arcs.select(F.col("src").alias("v"), F.col("dst").alias("w")).distinct()
    options = found.select(F.col("u").alias("x"), F.col("v").alias("w"))
    rows = found.join(near, "v").join(options, "w").groupBy("u", "v").agg(F.collect_set(F.struct("x", "w")).alias("pairs"))
    needs = {u: q.neighbours[u] for u in range(q.size)}

    def run(source):
        for b in source:
            keep = []
            for u, pairs in zip(b.column("u").to_pylist(), b.column("pairs").to_pylist(), strict=True):
                options: dict[int, list[int]] = {}
                for p in pairs:
                    options.setdefault(p["x"], []).append(p["w"])
                taken: dict[int, int] = {}

                def place(x: int, tried: set[int], options=options, taken=taken) -> bool:
                    for w in options.get(x, ()):
                        if w not in tried:
                            tried.add(w)
                            if w not in taken or place(taken[w], tried):
                                taken[w] = x
                                return True
                    return False

                keep.append(all(place(x, set()) for x in needs[u]))
            yield b.select(["u", "v"]).filter(pa.array(keep, pa.bool_()))

    alone = found.filter(F.col("u").isin([u for u in range(q.size) if not q.neighbours[u]] or [-1]))
    return rows.mapInArrow(run, "u int, v long").unionByName(alone)


def candidate_counts(found: DataFrame) -> dict[int, int]:
    return {r["u"]: r["n"] for r in found.groupBy("u").agg(F.count("*").alias("n")).collect()}
