"""Labelled graphs as DataFrames.

vertices (vid, label) and edges (src, dst), each edge once with src < dst (directed graphs keep their direction). The
form that all operators read is arcs: every edge from both ends, with both labels, so that a query edge is a filter on a
pair of labels. Stored arcs are sorted by that pair, so the filter reaches the scan.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.common import written

VERTICES = "vid long, label int"


@dataclass
class LabelledGraph:
    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    edge_label: str | None = None
    _arcs: DataFrame | None = field(default=None, repr=False)
    _laid: bool = field(default=False, repr=False)

    @staticmethod
    def of(vertices: DataFrame, edges: DataFrame, directed: bool = False, edge_label: str | None = None) -> LabelledGraph:
        """Normalises raw edges: no loops, no parallels, and (undirected) the lower end first. Null ends are dropped."""
        extra = [F.col(edge_label).cast("int").alias("elabel")] if edge_label else []
        ends = [F.col("src"), F.col("dst")] if directed else [F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")]
        clean = edges.filter("src is not null and dst is not null and src <> dst").select(*ends, *extra).distinct()
        return LabelledGraph(vertices.select(F.col("vid").cast("long"), F.col("label").cast("int")), clean, directed, "elabel" if edge_label else None)

    @property
    def arcs(self) -> DataFrame:
        """src, dst, src_label, dst_label, along (whether the arc goes the edge's way), elabel."""
        if self._arcs is None:
            e = self.edges.withColumn("elabel", F.col(self.edge_label) if self.edge_label else F.lit(None).cast("int"))
            a, b = self.vertices.select(F.col("vid").alias("src"), F.col("label").alias("src_label")), self.vertices.select(F.col("vid").alias("dst"), F.col("label").alias("dst_label"))
            e = e.select("src", "dst", "elabel").join(a, "src").join(b, "dst")
            there = e.select("src", "dst", "src_label", "dst_label", F.lit(True).alias("along"), "elabel")
            back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("dst_label").alias("src_label"), F.col("src_label").alias("dst_label"), F.lit(False).alias("along"), "elabel")
            self._arcs = there.unionByName(back)
        return self._arcs

    def stored(self) -> LabelledGraph:
        """The graph with arcs and vertices written once, by label pair; every later read skips other pairs. Arcs that are laid
        out so already are kept."""
        if self._laid:
            return LabelledGraph(written(self.vertices, "vertices"), self.edges, self.directed, self.edge_label, self._arcs, True)
        arcs = written(self.arcs.repartition("src_label", "dst_label", "src").sortWithinPartitions("src_label", "dst_label", "src"), "arcs")
        return LabelledGraph(written(self.vertices, "vertices"), arcs.filter("along").select("src", "dst", *(["elabel"] if self.edge_label else [])), self.directed, self.edge_label, arcs)

    def relation(self, q, a: int, b: int, left: str, right: str) -> DataFrame:
        """The images of query edge (a, b): arcs with its labels, as columns left and right."""
        rows = self.arcs.filter((F.col("src_label") == q.labels[a]) & (F.col("dst_label") == q.labels[b]))
        found = None
        for along, label in q.relations(a, b):
            part = rows.filter(F.col("along") == along) if self.directed else rows
            part = part.filter(F.col("elabel") == label) if label is not None else part
            part = part.select(F.col("src").alias(left), F.col("dst").alias(right))
            part = part.distinct() if self.edge_label and label is None else part
            found = part if found is None else found.join(part, [left, right], "left_semi")
        return found

    def degrees(self) -> DataFrame:
        """vid, degree (number of neighbours; 0 for none)."""
        n = self.arcs.groupBy(F.col("src").alias("vid")).agg((F.countDistinct("dst") if self.directed or self.edge_label else F.count("*")).alias("degree"))
        return self.vertices.select("vid").join(n, "vid", "left").select("vid", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))

    def neighbours(self) -> DataFrame:
        """vid, nbrs (ascending) of vertices with neighbours."""
        return self.arcs.groupBy(F.col("src").alias("vid")).agg(F.sort_array(F.collect_set("dst")).alias("nbrs"))

    def label_counts(self) -> dict[int, int]:
        return {r["label"]: r["n"] for r in self.vertices.groupBy("label").agg(F.count("*").alias("n")).collect()}

    def label_pairs(self) -> DataFrame:
        """src_label, dst_label, n: arcs by the labels of their ends."""
        return self.arcs.groupBy("src_label", "dst_label").agg(F.count("*").alias("n"))

    def induced(self, chosen: DataFrame) -> LabelledGraph:
        """The subgraph of the vertices in chosen (vid)."""
        keep = chosen.select("vid").distinct()
        ends = self.edges.join(keep.withColumnRenamed("vid", "src"), "src", "left_semi").join(keep.withColumnRenamed("vid", "dst"), "dst", "left_semi")
        return LabelledGraph(self.vertices.join(keep, "vid", "left_semi"), ends, self.directed, self.edge_label)

    def faults(self) -> DataFrame:
        """kind, n: loops, parallel edges, edges with an unknown end, vertices given twice."""
        ids = self.vertices.select("vid").distinct()
        dangling = self.edges.join(ids, self.edges["src"] == ids["vid"], "left_anti").unionByName(self.edges.join(ids, self.edges["dst"] == ids["vid"], "left_anti"))
        parts = {
            "loop": self.edges.filter("src = dst"),
            "parallel": self.edges.groupBy(*self.edges.columns).count().filter("count > 1"),
            "dangling": dangling,
            "double_vertex": self.vertices.groupBy("vid").count().filter("count > 1"),
        }
        out = None
        for kind, df in parts.items():
            row = df.agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "n")
            out = row if out is None else out.unionByName(row)
        return out
