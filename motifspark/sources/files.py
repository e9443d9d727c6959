"""Graphs and results in files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifspark.operators.graph import LabelledGraph

EDGES = "src long, dst long"
VERTICES = "vid long, label int"


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = EDGES, sep: str = ",", header: bool = False) -> DataFrame:
    """Edges (or vertices, by the schema) from csv, json, orc or parquet. A csv or json row that doesn't fit is an error."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        return reader.option("sep", sep).option("header", header).option("mode", "FAILFAST").csv(path)
    if fmt == "json":
        return reader.option("mode", "FAILFAST").json(path)
    return reader.format(fmt).load(path)


def read_text_graph(spark: SparkSession, path: str) -> LabelledGraph:
    """The text form of matching benchmarks: "v <id> <label> ..." and "e <id> <id> ..." lines; others are passed over."""
    part = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).select(F.get(part, F.lit(0)).alias("kind"), F.get(part, F.lit(1)).cast("long").alias("a"), F.get(part, F.lit(2)).cast("long").alias("b"))
    vertices = rows.filter("kind = 'v'").select(F.col("a").alias("vid"), F.col("b").cast("int").alias("label"))
    return LabelledGraph.of(vertices, rows.filter("kind = 'e'").select(F.col("a").alias("src"), F.col("b").alias("dst")))


def write_text_graph(g: LabelledGraph, path: str) -> None:
    """The same form; vertices and edges are lines of one folder, in no order."""
    v = g.vertices.select(F.concat_ws(" ", F.lit("v"), "vid", "label").alias("value"))
    g.edges.select(F.concat_ws(" ", F.lit("e"), "src", "dst").alias("value")).unionByName(v).write.text(path)


def write_graph(g: LabelledGraph, path: str, fmt: str = "parquet", partition: bool = True) -> None:
    """vertices and arcs under path; arcs in folders by label pair (for few labels), so a query edge reads its own only."""
    g.vertices.write.format(fmt).save(f"{path}/vertices")
    writer = g.arcs.repartition("src_label", "dst_label").sortWithinPartitions("src").write.format(fmt)
    (writer.partitionBy("src_label", "dst_label") if partition else writer).save(f"{path}/arcs")


def read_graph(spark: SparkSession, path: str, fmt: str = "parquet", directed: bool = False) -> LabelledGraph:
    arcs = spark.read.format(fmt).schema("src long, dst long, src_label int, dst_label int, along boolean, elabel int").load(f"{path}/arcs")
    return LabelledGraph(spark.read.format(fmt).load(f"{path}/vertices"), arcs.filter("along").select("src", "dst"), directed, None, arcs)


def write_matches(rows: DataFrame, path: str, fmt: str = "parquet") -> None:
    rows.write.format(fmt).save(path)
