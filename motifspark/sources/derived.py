"""Graphs made from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motifspark.common import ranked, table, written
from motifspark.operators.graph import LabelledGraph
from motifspark.operators.vectors import cosine_pairs

#: Ids of graphs with several kinds of vertices: kind * KIND + key.
KIND = 10**12
REGION, NATION, SUPPLIER, CUSTOMER, PART, ORDER = 1, 2, 3, 4, 5, 6


def part_label(labels: int | str):
    """labels: a number (key modulo it), "brand" (its number less 1), "size" (modulo 44) or "one" (all equal)."""
    if labels == "brand":
        return F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int") - 1
    if labels == "size":
        return F.col("p_size") % 44
    if labels == "one":
        return F.lit(0)
    return F.col("p_partkey") % labels


def _parts(spark: SparkSession, sf_dir: str, labels, same: list[str]) -> LabelledGraph:
    keys = ["l_orderkey", *same]
    lines = table(spark, sf_dir, "lineitem").select(*keys, "l_partkey").distinct()
    pairs = lines.withColumnRenamed("l_partkey", "src").join(lines.withColumnRenamed("l_partkey", "dst"), keys).filter("src < dst")
    vertices = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), part_label(labels).alias("label"))
    return LabelledGraph.of(vertices, pairs.select("src", "dst"))


def part_thin(spark: SparkSession, sf_dir: str, labels=11) -> LabelledGraph:
    """Parts; an edge for two parts in one order with equal return flag and line status."""
    return _parts(spark, sf_dir, labels, ["l_returnflag", "l_linestatus"])


def part_dense(spark: SparkSession, sf_dir: str, labels=11) -> LabelledGraph:
    """Parts; an edge for two parts in one order."""
    return _parts(spark, sf_dir, labels, [])


def part_scaled(spark: SparkSession, sf_dir: str, k: int, labels=11) -> LabelledGraph:
    """The subgraph of part_dense on the keys whose remainder by 60 is below k."""
    g = part_dense(spark, sf_dir, labels)
    return g.induced(g.vertices.filter(F.col("vid") % 60 < k).select("vid"))


def _codes(df: DataFrame, column: str) -> DataFrame:
    """column, code: distinct values numbered from 0 in order (few values: one task numbers them)."""
    return df.select(column).distinct().withColumn("code", F.row_number().over(Window.orderBy(column)) - 1)


def trade(spark: SparkSession, sf_dir: str, labels: str = "kind", only: tuple[tuple[int, int], ...] | None = None) -> LabelledGraph:
    """Regions, nations, suppliers, customers, parts and orders, by foreign keys and order lines.

    labels: "kind" (6), "mid" (segments, brands, priority and status of orders, nations of suppliers) or "fine" (brand
    and type of parts, region of nations besides). only (for "kind"): the pairs of kinds, lower first, whose edges a pattern
    can use; others, and kinds without edges, are left out.
    """
    if only is not None and labels != "kind":
        raise ValueError("only kinds can be chosen before labels are made")
    t = {n: table(spark, sf_dir, n) for n in ("region", "nation", "supplier", "customer", "part", "orders", "lineitem")}
    ident = lambda kind, c: F.lit(kind * KIND) + F.col(c)
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int")
    keyed = {
        REGION: (t["region"], "r_regionkey", F.lit(0)),
        NATION: (t["nation"], "n_nationkey", F.col("n_regionkey") if labels == "fine" else F.lit(0)),
        SUPPLIER: (t["supplier"], "s_suppkey", F.col("s_nationkey")),
    }
    seg = _codes(t["customer"], "c_mktsegment")
    keyed[CUSTOMER] = (t["customer"].join(F.broadcast(seg), "c_mktsegment"), "c_custkey", F.col("code"))
    kinds = _codes(t["part"], "p_type")
    keyed[PART] = (t["part"].join(F.broadcast(kinds), "p_type"), "p_partkey", brand * 10 + F.col("code") if labels == "fine" else brand)
    prio = _codes(t["orders"], "o_orderpriority").withColumnRenamed("code", "p")
    status = _codes(t["orders"], "o_orderstatus").withColumnRenamed("code", "s")
    keyed[ORDER] = (t["orders"].join(F.broadcast(prio), "o_orderpriority").join(F.broadcast(status), "o_orderstatus"), "o_orderkey", F.col("p") * 3 + F.col("s"))
    if labels in ("kind", "relation"):  # no codes are needed, so rows without one stay
        keyed = {k: (t[n], key, F.lit(0)) for (k, (_, key, _)), n in zip(keyed.items(), ("region", "nation", "supplier", "customer", "part", "orders"), strict=True)}
    vertices = None
    for kind, (df, key, code) in keyed.items():
        if only is not None and kind not in {x for pair in only for x in pair}:
            continue
        label = F.lit(kind) if labels in ("kind", "relation") else F.lit(kind * 1000) + code
        part = df.select(ident(kind, key).alias("vid"), label.cast("int").alias("label"))
        vertices = part if vertices is None else vertices.unionByName(part)
    links = [
        (t["orders"], ORDER, "o_orderkey", CUSTOMER, "o_custkey"),
        (t["lineitem"], ORDER, "l_orderkey", PART, "l_partkey"),
        (t["lineitem"], ORDER, "l_orderkey", SUPPLIER, "l_suppkey"),
        (t["lineitem"], PART, "l_partkey", SUPPLIER, "l_suppkey"),
        (t["customer"], CUSTOMER, "c_custkey", NATION, "c_nationkey"),
        (t["supplier"], SUPPLIER, "s_suppkey", NATION, "s_nationkey"),
        (t["nation"], NATION, "n_nationkey", REGION, "n_regionkey"),
    ]
    if only is not None:
        return _linked(vertices, {k: df.select(ident(k, key).alias("vid")) for k, (df, key, _) in keyed.items()}, [(df.select(ident(ka, a).alias("src"), ident(kb, b).alias("dst")), ka, kb) for df, ka, a, kb, b in links if (min(ka, kb), max(ka, kb)) in only])
    if labels in ("mid", "fine"):
        return _labelled({k: df.select(F.lit(k).alias("kind"), ident(k, key).alias("vid"), (F.lit(k * 1000) + code).cast("int").alias("label")) for k, (df, key, code) in keyed.items()}, [(df.select(ident(ka, a).alias("a"), ident(kb, b).alias("b")), ka, kb) for df, ka, a, kb, b in links])
    edges = None
    for i, (df, ka, a, kb, b) in enumerate(links):
        part = df.select(ident(ka, a).alias("src"), ident(kb, b).alias("dst"), F.lit(i).alias("relation"))
        edges = part if edges is None else edges.unionByName(part)
    return LabelledGraph.of(vertices, edges, edge_label="relation") if labels == "relation" else LabelledGraph.of(vertices, edges.drop("relation"))


def _linked(vertices: DataFrame, ids: dict[int, DataFrame], links: list) -> LabelledGraph:
    """A graph labelled by kind of links (src, dst; kind of src, of dst), no two between the same kinds. Labels are known, so
    each end is only looked up among its own kind's ids, and links are dealt once, by src."""
    arcs = edges = None
    for df, ka, kb in links:
        once = df.filter("src is not null and dst is not null").repartition("src").distinct()
        there = once.join(ids[ka].withColumnRenamed("vid", "src"), "src").join(ids[kb].withColumnRenamed("vid", "dst"), "dst").select("src", "dst")
        there = written(there, "links")
        low = there if ka < kb else there.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
        ways = [(there, ka, kb, ka < kb), (there.select(F.col("dst").alias("src"), F.col("src").alias("dst")), kb, ka, ka > kb)]
        for way, x, y, along in ways:
            part = way.select("src", "dst", F.lit(x).alias("src_label"), F.lit(y).alias("dst_label"), F.lit(along).alias("along"), F.lit(None).cast("int").alias("elabel"))
            arcs = part if arcs is None else arcs.unionByName(part)
        edges = low if edges is None else edges.unionByName(low)
    return LabelledGraph(vertices, edges, _arcs=arcs, _laid=True)


#: Vertices of a kind that are sent to all tasks to label the ends of links.
SMALL = 2_000_000


def _labelled(kinds: dict[int, DataFrame], links: list) -> LabelledGraph:
    """A graph of kinds (kind, vid, label) and links (a, b; kind of a, of b), no two between the same kinds. Each end is only
    looked up among its own kind's vertices, links are dealt once, by a, and every edge is written once, by label pair in its
    file; the arcs back are the same rows read the other way."""
    every = None
    for part in kinds.values():
        every = part if every is None else every.unionByName(part)
    every = written(every, "kinds")
    many = {r["kind"]: r["n"] for r in every.groupBy("kind").agg(F.count("*").alias("n")).collect()}

    def ends(k: int, end: str) -> DataFrame:
        found = every.filter(F.col("kind") == k).select(F.col("vid").alias(end), F.col("label").alias(f"{end}_label"))
        return F.broadcast(found) if many.get(k, 0) <= SMALL else found

    rows = None
    for df, ka, kb in links:
        once = df.filter("a is not null and b is not null").repartition("a").distinct().join(ends(ka, "a"), "a").join(ends(kb, "b"), "b")
        x, y = ("a", "b") if ka < kb else ("b", "a")
        part = once.select(F.col(x).alias("src"), F.col(y).alias("dst"), F.col(f"{x}_label").alias("src_label"), F.col(f"{y}_label").alias("dst_label"))
        part = part.sortWithinPartitions("src_label", "dst_label", "src")
        rows = part if rows is None else rows.unionByName(part)
    rows = written(rows, "links")
    marks = lambda along: (F.lit(along).alias("along"), F.lit(None).cast("int").alias("elabel"))
    there = rows.select("src", "dst", "src_label", "dst_label", *marks(True))
    back = rows.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("dst_label").alias("src_label"), F.col("src_label").alias("dst_label"), *marks(False))
    return LabelledGraph(every.select("vid", "label"), rows.select("src", "dst"), _arcs=there.unionByName(back), _laid=True)


def geo(spark: SparkSession, sf_dir: str) -> LabelledGraph:
    """Regions, nations, customers and suppliers: a forest of foreign keys."""
    g = trade(spark, sf_dir)
    return g.induced(g.vertices.filter(F.col("label").isin(REGION, NATION, CUSTOMER, SUPPLIER)).select("vid"))


def user_succession(spark: SparkSession, sf_dir: str, within_s: int | None = None, directed: bool = False) -> LabelledGraph:
    """Users; an edge where one's event directly follows another's (by ts, event_id), within so many seconds if given.

    label: number of the most frequent event type (ties: the first by name). Events are ordered inside days; the last of
    a day is followed by the first of the next one that has any, so no task orders all events.
    """
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type").withColumn("day", F.to_date("ts"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    nxt = lambda c: F.lead(c).over(w)
    rows = events.select("day", "user_id", "ts", nxt("user_id").alias("to"), nxt("ts").alias("to_ts"), F.row_number().over(w).alias("k"))
    first = rows.filter("k = 1").select("day", F.col("user_id").alias("first_user"), F.col("ts").alias("first_ts"))
    across = first.select(F.lag("day").over(Window.orderBy("day")).alias("day"), "first_user", "first_ts")  # one row for each day
    rows = rows.join(F.broadcast(across), "day", "left").select("user_id", "ts", F.coalesce("to", "first_user").alias("to"), F.coalesce("to_ts", "first_ts").alias("to_ts"))
    rows = rows.filter("to is not null")
    if within_s is not None:
        rows = rows.filter(F.timestamp_diff("SECOND", "ts", "to_ts") < within_s)
    n = events.groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    codes = _codes(events, "event_type")
    top = n.join(F.broadcast(codes), "event_type").groupBy("user_id").agg(F.min_by("code", F.struct(-F.col("n"), F.col("code"))).alias("label"))
    return LabelledGraph.of(top.select(F.col("user_id").alias("vid"), "label"), rows.select(F.col("user_id").alias("src"), F.col("to").alias("dst")), directed)


def similar_vectors(spark: SparkSession, sf_dir: str, least: float = 0.25, blocks: int | None = None) -> LabelledGraph:
    """Vectors; an edge for a cosine of least or more. A limit that low has no exact way around comparing all. Edges are normal
    as they are found, so nothing deals them again."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label")
    vertices = e.select(F.col("vec_id").cast("long").alias("vid"), F.col("label").cast("int").alias("label"))
    return LabelledGraph(vertices, cosine_pairs(e.select("vec_id", "embedding"), least, blocks))


def shared_lines(spark: SparkSession, sf_dir: str, most: int = 20) -> LabelledGraph:
    """Documents; an edge for a shared trimmed line of 20 characters or more that 2 to most documents have."""
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).filter(F.length("line") >= 20).distinct()
    few = lines.groupBy("line").agg(F.count("*").alias("n")).filter(F.col("n").between(2, most)).select("line")
    lines = lines.join(few, "line", "left_semi")
    pairs = lines.withColumnRenamed("doc_id", "src").join(lines.withColumnRenamed("doc_id", "dst"), "line").filter("src < dst")
    langs = _codes(docs, "lang")
    return LabelledGraph.of(docs.join(F.broadcast(langs), "lang").select(F.col("doc_id").alias("vid"), F.col("code").alias("label")), pairs.select("src", "dst"))


def page_links(spark: SparkSession, sf_dir: str) -> LabelledGraph:
    """Pages (label 0) and the distinct targets of their links (label 1; ids follow the pages', in order of the link)."""
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()
    targets = ranked(links.select("href").distinct(), "_r", F.asc("href")).select("href", (F.col("_r") + KIND + 1).alias("to"))
    edges = links.join(targets, "href").select(F.col("page_id").alias("src"), F.col("to").alias("dst"))
    return LabelledGraph.of(pages.select(F.col("page_id").alias("vid"), F.lit(0).alias("label")).unionByName(targets.select(F.col("to").alias("vid"), F.lit(1).alias("label"))), edges)


def turn_chain(spark: SparkSession, sf_dir: str) -> LabelledGraph:
    """Turns of conversations (id: conv_id * 1000 + turn, label: number of the role), each linked to the next."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role").distinct()
    roles = _codes(turns, "role")
    vid = F.col("conv_id") * 1000 + F.col("turn")
    w = Window.partitionBy("conv_id").orderBy("turn")
    edges = turns.select(vid.alias("src"), F.lead(vid).over(w).alias("dst"))
    return LabelledGraph.of(turns.join(F.broadcast(roles), "role").select(vid.alias("vid"), F.col("code").alias("label")).distinct(), edges)


def synthetic(spark: SparkSession, n: int, degree: int = 12, labels: int = 11, seed: int = 1) -> LabelledGraph:
    """n vertices and about degree / 2 * n pseudo-random edges by modular arithmetic, the same on every machine."""
    prime = 2_147_483_629
    ids = spark.range(n).select(F.col("id").alias("vid"))
    label = ((F.col("vid") * 48_271 + seed * 7919) % prime) % labels
    j = F.explode(F.sequence(F.lit(1), F.lit(degree // 2)))
    pairs = ids.select(F.col("vid").alias("src"), j.alias("j")).select("src", (((F.col("src") * 69_621 + F.col("j") * 40_692 + seed * 104_729) % prime) * 16_807 % prime % n).alias("dst"))
    return LabelledGraph.of(ids.withColumn("label", label.cast("int")), pairs)


GRAPHS = {"part_thin": part_thin, "part_dense": part_dense, "part_scaled": part_scaled, "trade": trade, "geo": geo, "user_succession": user_succession, "similar_vectors": similar_vectors, "shared_lines": shared_lines, "page_links": page_links, "turn_chain": turn_chain}

_STORED: dict[tuple, LabelledGraph] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, **options) -> LabelledGraph:
    """The graph with its arcs written, once for each Spark application, tables and options: tables that change under a path
    need forget()."""
    key = (spark.sparkContext.applicationId, sf_dir, name, tuple(sorted(options.items())))
    if key not in _STORED:
        _STORED[key] = (synthetic(spark, **options) if name == "synthetic" else GRAPHS[name](spark, sf_dir, **options)).stored()
    return _STORED[key]


def forget(sf_dir: str | None = None) -> None:
    """Lets stored graphs (of a folder, or all) be made anew when they are asked for."""
    for key in [k for k in _STORED if sf_dir in (None, k[1])]:
        del _STORED[key]
