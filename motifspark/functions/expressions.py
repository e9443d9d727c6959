"""Column expressions, joins and table functions for users of the graphs."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifspark.operators.graph import LabelledGraph
from motifspark.plans.pattern import parse_pattern


def label_of(column: str) -> Column:
    """The number at the end of a name."""
    return F.regexp_extract(column, r"(\d+)$", 1).cast("int")


def interval_join(events: DataFrame, seconds: int) -> DataFrame:
    """first_id, second_id: two events of a user, the second at most so many seconds later. Joined by user and time bucket:
    each event looks into its own bucket and the next, so a user's events aren't all compared."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = events.withColumn("t", micros).withColumn("bucket", F.floor(F.col("t") / (seconds * 1_000_000)))
    left = rows.select("user_id", F.col("event_id").alias("first_id"), F.col("t").alias("t1"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    right = rows.select("user_id", F.col("event_id").alias("second_id"), F.col("t").alias("t2"), "bucket")
    return left.join(right, ["user_id", "bucket"]).filter((F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + seconds * 1_000_000)).select("first_id", "second_id")


def asof_join(events: DataFrame, what: str = "purchase", last: str = "click") -> DataFrame:
    """event_id of each event of the one type, and of the user's last one before of the other (null: none). No join: one
    pass over each user's events in time, strictly earlier ones only."""
    seen = F.when(F.col("event_type") == last, F.struct("ts", "event_id"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    before = Window.partitionBy("user_id").orderBy("ts")
    # the largest (ts, event_id) of earlier times: running maximum up to each time, taken from the time before
    per_ts = events.groupBy("user_id", "ts").agg(F.max(seen).alias("here"))
    per_ts = per_ts.withColumn("upto", F.max("here").over(w)).withColumn("found", F.lag("upto").over(before))
    rows = events.filter(F.col("event_type") == what).select("event_id", "user_id", "ts")
    return rows.join(per_ts.select("user_id", "ts", "found"), ["user_id", "ts"]).select("event_id", F.col("found.event_id").alias("last_click"))


def salted_degree_join(g: LabelledGraph, salts: int) -> DataFrame:
    """vid, most: the largest degree among a vertex's neighbours; arcs are salted, so hubs spread over tasks."""
    degree = g.arcs.groupBy("src").agg(F.count("*").alias("n")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    arcs = g.arcs.select("src", "dst").withColumn("salt", F.pmod(F.xxhash64("dst"), F.lit(salts)).cast("int"))
    return arcs.join(degree, ["src", "salt"]).groupBy(F.col("dst").alias("vid")).agg(F.max("n").alias("most"))


def array_facts(g: LabelledGraph) -> DataFrame:
    """Facts of neighbour lists, by array functions."""
    return g.neighbours().select("vid", F.size("nbrs").alias("n"), F.array_contains("nbrs", 1).alias("has_one"), F.element_at("nbrs", 1).alias("first"), F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("nbrs", lambda x: x % 2 == 0)).alias("even"))


def label_histograms(g: LabelledGraph, needs: dict[int, int]) -> DataFrame:
    """vid of vertices whose map of neighbours' label counts has at least what is needed of each label."""
    n = g.arcs.groupBy("src", "dst_label").agg(F.count("*").alias("n"))
    maps = n.groupBy(F.col("src").alias("vid")).agg(F.map_from_entries(F.collect_list(F.struct("dst_label", "n"))).alias("have"))
    test = F.lit(True)
    for label, k in needs.items():
        test &= F.coalesce(F.try_element_at("have", F.lit(label)), F.lit(0)) >= k
    return maps.filter(test).select("vid")


class PatternRows:
    """The edges of a pattern text as rows (a table function)."""

    def eval(self, pattern: str):
        if pattern is None:
            return
        q = parse_pattern(pattern)
        for a, b in q.edges:
            yield a, b, q.labels[a], q.labels[b]


def pattern_rows(texts: DataFrame, pattern: str = "pattern") -> DataFrame:
    """texts with a row for each edge of the pattern in the given column."""
    spark = texts.sparkSession
    spark.udtf.register("pattern_rows", F.udtf(PatternRows, returnType="u1 int, u2 int, label1 int, label2 int"))
    return spark.sql(f"select * from {{texts}} x, lateral pattern_rows(x.`{pattern}`)", texts=texts)


def line_patterns(lines: DataFrame) -> DataFrame:
    """pattern, n: triangles from a line's number to its quantity to 2, as texts, and the lines that name each."""
    named = lines.filter("l_linenumber is not null and l_quantity is not null").groupBy("l_linenumber", F.floor("l_quantity").alias("quantity")).agg(F.count("*").alias("n"))
    text = F.format_string("(a:%d)-(b:%d),(b)-(c:2),(a)-(c)", "l_linenumber", "quantity")
    return named.select(text.alias("pattern"), "n")


def register_sql(spark: SparkSession, g: LabelledGraph, name: str) -> None:
    """Views <name>_vertices and <name>_arcs, and SQL functions for loads and limits."""
    g.vertices.createOrReplaceTempView(f"{name}_vertices")
    g.arcs.createOrReplaceTempView(f"{name}_arcs")
    spark.sql("create or replace temporary function split_limit(total bigint, workers int) returns bigint return greatest(1, total div workers)")
    spark.sql("create or replace temporary function child_load(parent_load bigint, total bigint, below bigint) returns bigint return parent_load div total * below")


def common_neighbours(a: Column, b: Column) -> Column:
    """How many values two ascending lists share, by a scalar Arrow function."""
    @F.arrow_udf("long")
    def count(x: pa.Array, y: pa.Array) -> pa.Array:
        return pa.array([len(np.intersect1d(p.values.to_numpy(), q.values.to_numpy(), assume_unique=True)) for p, q in zip(x, y, strict=True)], pa.int64())

    return count(a, b)


def makespan(load: Column, workers: int) -> Column:
    """The largest worker's load if the group's loads are dealt largest first: a grouped-aggregate function, for evaluation."""
    from motifspark.operators.assignment import lpt

    @F.pandas_udf("long")
    def most(x: pd.Series) -> int:
        loads = dict(enumerate(int(v) for v in x))
        sums = dict.fromkeys(range(workers), 0)
        for k, w in lpt(list(loads.items()), workers).items():
            sums[w] += loads[k]
        return max(sums.values())

    return most(load)


def label_summary(g: LabelledGraph) -> DataFrame:
    """label, vertices, arcs: a label's vertices and the arcs that leave them, side by side in one Arrow call for each label."""
    def both(key, v: pa.Table, a: pa.Table) -> pa.Table:
        return pa.table({"label": pa.array([key[0].as_py()], pa.int32()), "vertices": pa.array([sum(v.column("n").to_pylist())], pa.int64()), "arcs": pa.array([sum(a.column("n").to_pylist())], pa.int64())})

    # counted before they are grouped, so that a call sees a few rows
    v = g.vertices.groupBy("label").agg(F.count("*").alias("n"))
    a = g.arcs.groupBy(F.col("src_label").alias("label"), "dst_label").agg(F.count("*").alias("n"))
    return v.groupBy("label").cogroup(a.groupBy("label")).applyInArrow(both, "label int, vertices long, arcs long")


def widest_pair(g: LabelledGraph) -> DataFrame:
    """label, other, n: the label that most of a label's arcs lead to (ties: the lowest), by a grouped Arrow map."""
    def top(t: pa.Table) -> pa.Table:
        n, other = max(zip(t.column("n").to_pylist(), t.column("other").to_pylist(), strict=True), key=lambda x: (x[0], -x[1]))
        return pa.table({"label": t.column("label").slice(0, 1), "other": pa.array([other], pa.int32()), "n": pa.array([n], pa.int64())})

    rows = g.arcs.groupBy(F.col("src_label").alias("label"), F.col("dst_label").alias("other")).agg(F.count("*").alias("n"))
    return rows.groupBy("label").applyInArrow(top, "label int, other int, n long")
