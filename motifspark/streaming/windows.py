"""Structured Streaming around the graphs, on events. Each works on a stream and, as its twin, on a table."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifspark.operators.baselines import connected_edges, join, relation
from motifspark.operators.graph import LabelledGraph


def event_stream(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    """Event files of a folder as they arrive, ts as an instant."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def tumbling(events: DataFrame, length: str = "1 hour", late: str | None = None) -> DataFrame:
    """start, event_type, n by windows of time. With late, events later than that are dropped."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.window("ts", length), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, length: str = "1 hour", step: str = "15 minutes", late: str | None = None) -> DataFrame:
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.window("ts", length, step), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """user_id, start, n of a user's events less than a gap apart."""
    rows = events.withWatermark("ts", late) if late else events
    return rows.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def interval_pairs(clicks: DataFrame, purchases: DataFrame, seconds: int, late: str | None = None) -> DataFrame:
    """user_id, click_id, purchase_id: a click and a purchase of a user within so many seconds. On streams the bound on both
    times lets old rows go."""
    a = clicks.filter("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    b = purchases.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts"))
    if late:
        a, b = a.withWatermark("click_ts", late), b.withWatermark("purchase_ts", late)
    within = F.expr(f"user_id = u and purchase_ts >= click_ts and purchase_ts <= click_ts + interval {seconds} seconds")
    return a.join(b, within).select("user_id", "click_id", "purchase_id")


def simple_edges(edges: DataFrame, late: str) -> DataFrame:
    """Arriving edges (src, dst, ts) without loops and repeats (within the watermark)."""
    rows = edges.filter("src <> dst").withColumns({"a": F.least("src", "dst"), "b": F.greatest("src", "dst")})
    return rows.select(F.col("a").alias("src"), F.col("b").alias("dst"), "ts").withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


class DeltaMatcher:
    """Embeddings that new edges complete, for foreachBatch. An embedding belongs to the batch of its last edge; there it is
    found at its first new query edge: for each query edge, the new edges are joined with old ones for the query edges before
    it and with all for those after it, so nothing old is matched again.

    Edges are kept by batch number in a folder: a batch that is sent again, also after a restart, writes the same and gives
    the same rows with the same number, by which out() can replace what it had.
    """

    def __init__(self, vertices: DataFrame, patterns: dict, folder: str, out):
        self.vertices, self.patterns, self.folder, self.out = vertices, patterns, folder, out

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        try:
            kept = spark.read.schema("src long, dst long, batch long").parquet(self.folder)
        except AnalysisException:  # nothing written yet
            kept = spark.createDataFrame([], "src long, dst long, batch long")
        old = kept.filter(F.col("batch") < number).select("src", "dst")
        fresh = LabelledGraph.of(self.vertices, batch.select("src", "dst")).edges.join(old, ["src", "dst"], "left_anti")
        path = f"{self.folder}/batch={number}"
        fresh.write.mode("overwrite").parquet(path)
        fresh = spark.read.schema("src long, dst long").parquet(path)
        graphs = {k: LabelledGraph(self.vertices, e) for k, e in {"old": old, "new": fresh, "all": old.unionByName(fresh)}.items()}
        rows = None
        for i, q in self.patterns.items():
            edges = connected_edges(q)
            for k in range(len(edges)):
                found = None
                for j in _outwards(edges, k):  # from the new edge outwards, so that few rows are joined
                    kind = "new" if j == k else "old" if j < k else "all"
                    found = join(found, relation(graphs[kind], q, *edges[j]), q)
                part = found.select(F.lit(i).alias("query_id"), F.concat_ws("-", *(F.col(f"m{u}") for u in range(q.size))).alias("m"))
                rows = part if rows is None else rows.unionByName(part)
        self.out(rows, number)


def _outwards(edges: list[tuple[int, int]], first: int) -> list[int]:
    """Positions of the edges, from the first one on, each touching one before."""
    left, out, seen = [k for k in range(len(edges)) if k != first], [first], set(edges[first])
    while left:
        k = max(left, key=lambda k: (len(set(edges[k]) & seen), -k))
        left.remove(k)
        out.append(k)
        seen |= set(edges[k])
    return out


def late_rows(query) -> int:
    """How many rows a stream's operators dropped because they came after the watermark, over the progress that is kept."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def close_triangles(edges: DataFrame, colours: int = 3) -> DataFrame:
    """cell, triangles: how many triangles arriving edges (src, dst) have closed so far, as state (applyInPandasWithState).

    Vertices have colours by hash; a cell is three colours in order and keeps the edges between vertices of its colours. A
    triangle is counted in the one cell of its own colours, so the cells' last values add up to the number of triangles.
    """
    import itertools

    import pandas as pd

    cells = list(itertools.combinations_with_replacement(range(colours), 3))
    of = [[k for k, c in enumerate(cells) if all(c.count(x) >= ab.count(x) for x in ab)] for ab in itertools.product(range(colours), repeat=2)]
    colour = lambda c: F.pmod(F.xxhash64(c), F.lit(colours)).cast("int")
    lists = F.array(*(F.array(*map(F.lit, x)) for x in of))
    rows = edges.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"))
    rows = rows.select("a", "b", colour("a").alias("ca"), colour("b").alias("cb"))
    rows = rows.withColumn("cell", F.explode(F.element_at(lists, F.col("ca") * colours + F.col("cb") + 1)))

    def step(key, frames, state):
        ends, shades, n = state.get if state.exists else ([], [], 0)
        ends, shades, near = list(ends), list(shades), {}
        paint = dict(zip(ends, shades, strict=True))
        for a, b in zip(ends[::2], ends[1::2], strict=True):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        want = sorted(cells[key[0]])
        for f in frames:
            for a, b, ca, cb in zip(*(map(int, f[c]) for c in ("a", "b", "ca", "cb")), strict=True):
                if b in near.get(a, ()):
                    continue
                paint[a], paint[b] = ca, cb
                n += sum(sorted((ca, cb, paint[c])) == want for c in near.get(a, set()) & near.get(b, set()))
                near.setdefault(a, set()).add(b)
                near.setdefault(b, set()).add(a)
                ends += [a, b]
                shades += [ca, cb]
        state.update((ends, shades, n))
        yield pd.DataFrame({"cell": [key[0]], "triangles": [n]})

    return rows.groupBy("cell").applyInPandasWithState(step, "cell int, triangles long", "ends array<long>, shades array<long>, n long", "update", "NoTimeout")
