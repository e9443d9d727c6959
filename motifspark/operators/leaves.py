"""Counting embeddings without listing the leaves.

Degree-one vertices are what multiplies results. The rest of the pattern is matched first; leaves of one label that hang
on the same vertex are then worth a falling product of the number of free images. Leaf labels that occur elsewhere in
the pattern or on several vertices are matched like other vertices, as their images exclude each other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.plans.pattern import QueryGraph

from .graph import LabelledGraph


def countable_leaves(q: QueryGraph) -> dict[tuple[int, int], list[int]]:
    """{(the vertex they hang on, label): leaves} that can be counted."""
    if q.directed or q.edge_labels:
        return {}
    groups: dict[tuple[int, int], list[int]] = {}
    for u in q.parts["leaves"]:
        groups.setdefault((q.neighbours[u][0], q.labels[u]), []).append(u)
    out = {}
    for (p, label), us in groups.items():
        others = [w for w in range(q.size) if w not in us and q.labels[w] == label]
        if not others:
            out[p, label] = us
    return out


def count_matches(g: LabelledGraph, q: QueryGraph, matcher) -> DataFrame:
    """n: the number of embeddings. matcher(graph, pattern) lists those of the pattern without countable leaves."""
    groups = countable_leaves(q)
    gone = {u for us in groups.values() for u in us}
    keep = [u for u in range(q.size) if u not in gone]
    if not gone or not keep:
        return matcher(g, q).agg(F.count("*").alias("n"))
    at = {u: i for i, u in enumerate(keep)}
    inner = QueryGraph(tuple(q.labels[u] for u in keep), tuple((at[a], at[b]) for a, b in q.edges if a in at and b in at))
    rows = matcher(g, inner).withColumn("ways", F.lit(1).cast("long"))
    for (p, label), us in groups.items():
        free = g.arcs.filter((F.col("src_label") == q.labels[p]) & (F.col("dst_label") == label)).groupBy(F.col("src").alias(f"m{at[p]}")).agg(F.count("*").alias("k"))
        product = F.col("ways")
        for i in range(len(us)):
            product = product * F.greatest(F.col("k") - i, F.lit(0))
        rows = rows.join(free, f"m{at[p]}").withColumn("ways", product).drop("k")
    return rows.agg(F.coalesce(F.sum("ways"), F.lit(0)).cast("long").alias("n"))
