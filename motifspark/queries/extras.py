"""Operators around the methods: graphs, joins, windows, aggregates, functions, and batch twins of the streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from motifspark.common import table
from motifspark.functions import expressions as X
from motifspark.operators import matcher as M
from motifspark.operators import splitting
from motifspark.operators.components import connected_components
from motifspark.operators.graph import LabelledGraph
from motifspark.plans.pattern import CATALOGUE
from motifspark.sources import derived
from motifspark.streaming import windows as W

from . import sqltext as S
from .core import _D, _FOLLOW, DENSE, PACKED, QUERIES, SNAKE, THIN, add, assigned, dealt_sql, fixed, graph, load_sql, prepared

# graphs: their edges, vertices by label, and the pairs of labels
_GRAPHS = {
    "part_thin": ({}, THIN),
    "part_dense": ({}, DENSE),
    "trade": ({"labels": "mid"}, S.trade_sql("mid")),
    "user_succession": ({}, f"{_FOLLOW},\ne as materialized (select distinct least(user_id, nxt) as src, greatest(user_id, nxt) as dst from ev where nxt is not null and nxt <> user_id),\n{S.ARCS}"),
    "shared_lines": ({}, f"""v as materialized (select doc_id as vid, cast(dense_rank() over (order by lang) - 1 as integer) as label from documents),
ln as materialized (select distinct doc_id, trim(line, ' ') as line from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) where length(trim(line, ' ')) >= 20),
few as materialized (select line from ln group by line having count(*) between 2 and 20),
e as materialized (select distinct a.doc_id as src, b.doc_id as dst from ln a join ln b on a.line = b.line and a.doc_id < b.doc_id join few on few.line = a.line),
{S.ARCS}"""),
    "turn_chain": ({}, f"""t as materialized (select distinct conv_id, turn, role from conversations), v as materialized (select distinct conv_id * 1000 + turn as vid, cast(dense_rank() over (order by role) - 1 as integer) as label from t),
n as materialized (select conv_id * 1000 + turn as src, lead(conv_id * 1000 + turn) over (partition by conv_id order by turn) as dst from t), e as materialized (select distinct src, dst from n where dst is not null and src <> dst),
{S.ARCS}"""),
}
for name, (o, sql) in _GRAPHS.items():
    add(f"graph_{name}_edges", lambda s, d, name=name, o=o: graph(s, d, name, **o).edges, f"with {sql}\nselect src, dst from e")
    add(f"graph_{name}_labels", lambda s, d, name=name, o=o: graph(s, d, name, **o).vertices.groupBy("label").agg(F.count("*").alias("n")), f"with {sql}\nselect label, count(*) as n from v group by 1")
add("graph_geo_edges", lambda s, d: graph(s, d, "geo").edges, f"with {S.trade_sql()}\nselect src, dst from arcs where src < dst and sl in (1, 2, 3, 4) and dl in (1, 2, 3, 4)")
add("graph_page_links_edges", lambda s, d: graph(s, d, "page_links").edges, """with h as materialized (select distinct page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as href from pages),
t as materialized (select href, 1000000000000 + row_number() over (order by href) as dst from (select distinct href from h))
select page_id as src, dst from h join t using (href)""")
add("graph_similar_vectors_edges", lambda s, d: derived.similar_vectors(s, d).edges, """with x as materialized (select vec_id, cast(embedding as double[]) as e from embeddings)
select a.vec_id as src, b.vec_id as dst from x a join x b on a.vec_id < b.vec_id where list_cosine_similarity(a.e, b.e) >= 0.25""")
add("graph_faults", lambda s, d: graph(s, d, "part_thin").faults(), "select * from (values ('loop', 0), ('parallel', 0), ('dangling', 0), ('double_vertex', 0)) t(kind, n)")
add("graph_induced", lambda s, d: (lambda g: g.induced(g.vertices.filter("label < 3").select("vid")).edges)(graph(s, d, "part_thin")), f"with {THIN}\nselect src, dst from arcs where src < dst and sl < 3 and dl < 3")
_PAIRS = f"with {THIN},\np as (select sl as src_label, dl as dst_label from arcs)\n"
add("label_pairs", lambda s, d: graph(s, d, "part_thin").label_pairs(), _PAIRS + "select src_label, dst_label, count(*) as n from p group by 1, 2")
for kind in ("cube", "rollup"):
    add(f"label_pair_{kind}", lambda s, d, kind=kind: getattr(graph(s, d, "part_thin").arcs, kind)("src_label", "dst_label").agg(F.count("*").alias("n")), _PAIRS + f"select src_label, dst_label, count(*) as n from p group by {kind}(src_label, dst_label)")
add("label_pair_grouping_sets", lambda s, d: s.sql("select src_label, dst_label, count(*) as n from {a} group by grouping sets ((src_label), (dst_label))", a=graph(s, d, "part_thin").arcs), _PAIRS + "select src_label, dst_label, count(*) as n from p group by grouping sets ((src_label), (dst_label))")
add("label_pair_pivot", lambda s, d: graph(s, d, "part_thin").arcs.filter("src_label < 3 and dst_label < 3").groupBy("src_label").pivot("dst_label", [0, 1, 2]).count().select("src_label", *(F.coalesce(F.col(f"`{x}`"), F.lit(0)).alias(f"to_{x}") for x in range(3))), _PAIRS + "select src_label, count(*) filter (dst_label = 0) as to_0, count(*) filter (dst_label = 1) as to_1, count(*) filter (dst_label = 2) as to_2 from p where src_label < 3 and dst_label < 3 group by 1")
add("connected_components_shared_lines", lambda s, d: connected_components(graph(s, d, "shared_lines")), f"""with recursive {_GRAPHS["shared_lines"][1]},
reach as (select vid, vid as here from v union select r.vid, a.dst as here from reach r join arcs a on a.src = r.here)
select vid, min(here) as component from reach group by vid""")

# scans, projections, filters, set operations, limits
for t, key in {"part": "p_partkey", "orders": "o_orderkey", "events": "event_id"}.items():
    add(f"scan_{t}", lambda s, d, t=t, key=key: table(s, d, t).agg(F.count("*").alias("n"), F.sum(key).alias("total")), f"select count(*) as n, cast(sum({key}) as bigint) as total from {t}")
add("project_labels", lambda s, d: table(s, d, "part").select("p_partkey", X.label_of("p_brand").alias("brand"), F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("size")), "select p_partkey, cast(regexp_extract(p_brand, '(\\d+)$', 1) as integer) as brand, case when p_size < 10 then 'small' when p_size < 30 then 'middle' else 'large' end as size from part")
add("filter_vertex_predicate", lambda s, d: M.match(LabelledGraph(graph(s, d, "part_thin").vertices.join(table(s, d, "part").filter(F.col("p_size").between(5, 35) & F.col("p_brand").like("Brand#1%")).select(F.col("p_partkey").alias("vid")), "vid", "left_semi"), graph(s, d, "part_thin").edges), CATALOGUE["edge"], method="edge_join"), f"with {THIN}, k as (select p_partkey from part where p_size between 5 and 35 and p_brand like 'Brand#1%')\nselect a.src as m0, a.dst as m1 from arcs a where a.sl = 0 and a.dl = 1 and a.src in (select p_partkey from k) and a.dst in (select p_partkey from k)")
add("match_theta_size", lambda s, d: (lambda p: M.match(graph(s, d, "part_thin"), CATALOGUE["wedge"], method="vertex_extend").join(p.select(F.col("p_partkey").alias("m0"), F.col("p_size").alias("a")), "m0").join(p.select(F.col("p_partkey").alias("m2"), F.col("p_size").alias("b")), "m2").filter("a < b").select("m0", "m1", "m2"))(table(s, d, "part")), S.match_sql(THIN, CATALOGUE["wedge"], "m0, m1, m2", more=" join part x on x.p_partkey = m0 join part y on y.p_partkey = m2", where="x.p_size < y.p_size"))
_BOTH = f"with {THIN},\n{S.match_ctes(CATALOGUE['triangle'], 'three')},\n{S.match_ctes(CATALOGUE['edge'], 'two')}\n"
_A, _B = "select m0 as a, m1 as b from three", "select m0 as a, m1 as b from two"


def _sides(s, d):
    g = graph(s, d, "part_thin")
    one = M.match(g, CATALOGUE["triangle"], method="edge_join").select(F.col("m0").alias("a"), F.col("m1").alias("b"))
    return one, M.match(g, CATALOGUE["edge"], method="edge_join").select(F.col("m0").alias("a"), F.col("m1").alias("b"))


for op, (f, word) in {"union": (lambda x, y: x.union(y).distinct(), "union"), "union_all": (lambda x, y: x.unionAll(y), "union all"), "intersect": (lambda x, y: x.intersect(y), "intersect"), "intersect_all": (lambda x, y: x.intersectAll(y), "intersect all"), "except": (lambda x, y: y.subtract(x), "except"), "except_all": (lambda x, y: y.exceptAll(x), "except all")}.items():
    first, second = (_B, _A) if "except" in op else (_A, _B)
    add(f"setop_{op}", lambda s, d, f=f: f(*_sides(s, d)), f"{_BOTH}{first} {word} {second}")
add("topk_degrees", lambda s, d: graph(s, d, "part_dense").degrees().orderBy(F.desc("degree"), "vid").limit(20), f"with {DENSE}\nselect src as vid, count(*) as degree from arcs group by 1 order by 2 desc, 1 limit 20")
add("first_k_count", lambda s, d: M.match(graph(s, d, "part_dense"), CATALOGUE["triangle"], method="vertex_extend", limit=10).agg(F.count("*").alias("n")), S.match_sql(DENSE, CATALOGUE["triangle"], "least(10, count(*)) as n"))
add("sample_mod", lambda s, d: table(s, d, "part").filter("p_partkey % 60 < 3").select("p_partkey"), "select p_partkey from part where p_partkey % 60 < 3")

# joins
add("join_interval_events", lambda s, d: X.interval_join(table(s, d, "events").select("event_id", "user_id", "ts"), 600), "select a.event_id as first_id, b.event_id as second_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 600 seconds")
add("asof_events", lambda s, d: X.asof_join(table(s, d, "events")), "select a.event_id, max_by(b.event_id, (b.ts, b.event_id)) as last_click from events a left join events b on b.user_id = a.user_id and b.event_type = 'click' and b.ts < a.ts where a.event_type = 'purchase' group by 1")
add("lateral_topk", lambda s, d: s.sql("select v.vid, t.dst, t.r from {v} v, lateral (select dst, rank() over (order by dst) as r from {a} a where a.src = v.vid order by dst limit 2) t where v.label = 0", v=graph(s, d, "part_thin").vertices, a=graph(s, d, "part_thin").arcs.select("src", "dst")), f"with {THIN}\nselect vid, dst, r from (select v.vid, a.dst, row_number() over (partition by a.src order by a.dst) as r from arcs a join v on v.vid = a.src where v.label = 0) where r <= 2")
add("join_salted", lambda s, d: X.salted_degree_join(graph(s, d, "trade", labels="kind"), 8), f"with {S.trade_sql()},\ng as (select src, count(*) as n from arcs group by 1)\nselect a.dst as vid, max(g.n) as most from arcs a join g on g.src = a.src group by 1")

# windows and aggregates
add("rank_degrees", lambda s, d: (lambda w: graph(s, d, "part_thin").degrees().join(graph(s, d, "part_thin").vertices, "vid").select("vid", F.row_number().over(w.orderBy(F.desc("degree"), "vid")).alias("rn"), F.rank().over(w.orderBy(F.desc("degree"))).alias("rk"), F.dense_rank().over(w.orderBy(F.desc("degree"))).alias("dr")))(Window.partitionBy("label")), f"with {THIN},\ng as (select v.vid, v.label, count(a.src) as n from v left join arcs a on a.src = v.vid group by 1, 2)\nselect vid, row_number() over (partition by label order by n desc, vid) as rn, rank() over (partition by label order by n desc) as rk, dense_rank() over (partition by label order by n desc) as dr from g")
add("degree_percentiles", lambda s, d: graph(s, d, "part_dense").degrees().agg(*(F.expr(f"percentile(degree, {p})").alias(f"p{int(100 * p)}") for p in (0.5, 0.9, 0.99)), F.stddev_samp("degree").alias("sd")).select("p50", "p90", "p99", F.round("sd", 6).alias("sd")), f"with {DENSE},\ng as (select v.vid, count(a.src) as n from v left join arcs a on a.src = v.vid group by 1)\nselect quantile_cont(n, 0.5) as p50, quantile_cont(n, 0.9) as p90, quantile_cont(n, 0.99) as p99, round(stddev_samp(n), 6) as sd from g")
add("user_gaps", lambda s, d: (lambda w: table(s, d, "events").select("event_id", F.timestamp_diff("SECOND", F.lag("ts").over(w), "ts").alias("gap"), F.sum("value").over(w.rowsBetween(-2, 0)).alias("v3")).select("event_id", "gap", F.round("v3", 4).alias("v3")))(Window.partitionBy("user_id").orderBy("ts", "event_id")), "select event_id, cast(floor((epoch_us(ts) - epoch_us(lag(ts) over w)) / 1000000) as bigint) as gap, round(sum(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 4) as v3 from events window w as (partition by user_id order by ts, event_id)")
add("distinct_parts", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("n")), "select l_returnflag, count(distinct l_partkey) as n from lineitem group by 1")
add("distinct_parts_sketch", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg((F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")) / F.countDistinct("l_partkey") - 1) < 0.05).alias("near")), "select distinct l_returnflag, true as near from lineitem")

# functions
add("fn_arrays", lambda s, d: X.array_facts(graph(s, d, "part_thin")), f"with {THIN},\nn as (select src as vid, list(dst order by dst) as x from arcs group by 1)\nselect vid, len(x) as n, list_contains(x, 1) as has_one, x[1] as first, list_sum(x) as total, len(list_filter(x, lambda i: i % 2 = 0)) as even from n")
add("fn_json_props", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")), "select event_id, json_extract_string(props, '$.k') as k from events")
add("fn_strings", lambda s, d: table(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", r"^https?://([^/]+)", 1)).alias("host"), F.length("url").alias("n")), "select page_id, lower(regexp_extract(url, '^https?://([^/]+)', 1)) as host, length(url) as n from pages")
add("fn_dates", lambda s, d: table(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month")).agg(F.count("*").alias("n")), "select cast(date_trunc('month', o_orderdate) as date) as month, count(*) as n from orders group by 1")
add("fn_nlf_maps", lambda s, d: X.label_histograms(graph(s, d, "part_thin"), {1: 1, 2: 2}), f"with {THIN}\nselect src as vid from arcs group by 1 having count(*) filter (dl = 1) >= 1 and count(*) filter (dl = 2) >= 2")
add("fn_pattern_udtf", lambda s, d: X.pattern_rows(X.line_patterns(table(s, d, "lineitem"))), """with p as (select l_linenumber as x, cast(floor(l_quantity) as integer) as y, count(*) as n from lineitem where l_linenumber is not null and l_quantity is not null group by 1, 2)
select '(a:' || x || ')-(b:' || y || '),(b)-(c:2),(a)-(c)' as pattern, n, u1, u2, case u1 when 0 then x else y end as label1, case u2 when 1 then y else 2 end as label2 from p, (values (0, 1), (1, 2), (0, 2)) e(u1, u2)""")

# batch twins of the streams
add("stream_twin_tumbling", lambda s, d: W.tumbling(table(s, d, "events")), "select time_bucket(interval 1 hour, ts, timestamp '1970-01-01') as start, event_type, count(*) as n from events group by 1, 2")
add("stream_twin_pairs", lambda s, d: W.interval_pairs(table(s, d, "events"), table(s, d, "events"), 300), "select a.user_id, a.event_id as click_id, b.event_id as purchase_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 300 seconds")
add("stream_twin_sessions", lambda s, d: W.sessions(table(s, d, "events"), "2 hours"), """with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 2 hours then 0 else 1 end as fresh from events),
k as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as session from g)
select user_id, min(ts) as start, count(*) as n from k group by user_id, session""")

# aggregates and functions around loads and assignments
_PLAN = fixed(_D)
_SPLIT = ",\n" + S.split_ctes(_PLAN, 30)
add("branch_load_product", lambda s, d: prepared(graph(s, d, "part_thin"), _D).loads.child_sum.filter("child_u in (1, 2)").groupBy("parent_v").agg(F.product("s").cast("long").alias("load"), F.count("*").alias("n")).filter("n = 2").select("parent_v", "load"), load_sql(THIN, _D, "select v as parent_v, load from l0"))
add("balance_pivot", lambda s, d: assigned(s, d, "snake").select("worker", "load", F.lit("snake").alias("how")).unionByName(assigned(s, d, "prefix_sum").select("worker", "load", F.lit("prefix_sum").alias("how"))).groupBy("worker").pivot("how", ["snake", "prefix_sum"]).agg(F.sum("load").cast("long")).na.fill(0), f"with a as ({dealt_sql(SNAKE)}), b as ({dealt_sql(PACKED)})\nselect worker, cast(sum(s) as bigint) as snake, cast(sum(p) as bigint) as prefix_sum from (select worker, load as s, 0 as p from a union all select worker, 0, load from b) group by 1")
add("load_percentiles", lambda s, d: splitting.split_prefixes(graph(s, d, "part_dense"), prepared(graph(s, d, "part_dense"), _D).loads, 30).rows().agg(*(F.round(F.expr(f"percentile(load, {p})"), 6).alias(f"p{int(100 * p)}") for p in (0.5, 0.9, 0.99))), load_sql(DENSE, _D, f"select round(quantile_cont(load, 0.5), 6) as p50, round(quantile_cont(load, 0.9), 6) as p90, round(quantile_cont(load, 0.99), 6) as p99 from ({S.light_sql(_PLAN, 30)})", more=_SPLIT))
add("join_full_outer", lambda s, d: (lambda a, b: a.join(b, "vid", "full").select("vid", "low", "high"))(graph(s, d, "part_thin").degrees().filter("vid % 3 > 0").select("vid", F.col("degree").alias("low")), graph(s, d, "part_thin").degrees().filter("vid % 2 = 0").select("vid", F.col("degree").alias("high"))), f"with {THIN},\ng as materialized (select v.vid, count(a.src) as n from v left join arcs a on a.src = v.vid group by 1), x as (select vid, n as low from g where vid % 3 > 0), y as (select vid, n as high from g where vid % 2 = 0)\nselect vid, low, high from x full join y using (vid)")
add("udf_common_neighbours", lambda s, d: (lambda g: (lambda n: g.arcs.filter("src_label = 0 and dst_label = 1").select("src", "dst").join(n.select(F.col("vid").alias("src"), F.col("nbrs").alias("x")), "src").join(n.select(F.col("vid").alias("dst"), F.col("nbrs").alias("y")), "dst").select("src", "dst", X.common_neighbours(F.col("x"), F.col("y")).alias("n")))(g.neighbours()))(graph(s, d, "part_thin")), f"with {THIN}\nselect t.src, t.dst, count(b.dst) as n from (select src, dst from arcs where sl = 0 and dl = 1) t join arcs a on a.src = t.src left join arcs b on b.src = t.dst and b.dst = a.dst group by 1, 2")
add("udaf_makespan", lambda s, d: assigned(s, d, "lpt").agg(X.makespan(F.col("load"), 30).alias("most")), load_sql(THIN, _D, "select cast(max(n) as bigint) as most from (select sum(load) as n from g where k > 0 group by worker)", more=_SPLIT + ",\n" + S.dealt_ctes(S.light_sql(_PLAN, 30), 4, 30), recursive=True))
add("arrow_label_summary", lambda s, d: X.label_summary(graph(s, d, "part_thin")), f"with {THIN}\nselect label, (select count(*) from v x where x.label = l.label) as vertices, (select count(*) from arcs where sl = l.label) as arcs from (select distinct label from v) l")
add("arrow_widest_pair", lambda s, d: X.widest_pair(graph(s, d, "part_thin")), f"with {THIN}\nselect label, other, n from (select sl as label, dl as other, count(*) as n, row_number() over (partition by sl order by count(*) desc, dl) as r from arcs group by 1, 2) where r = 1")
add("fn_math", lambda s, d: table(s, d, "part").select("p_partkey", F.pmod(F.lit(7) - F.col("p_size"), F.lit(5)).cast("int").alias("p"), F.expr("p_partkey div 7").alias("q"), F.ceil(F.col("p_size") / 4).alias("c"), F.round(F.log("p_size"), 6).alias("l"), F.greatest("p_size", F.lit(10)).alias("g"), F.try_multiply(F.col("p_partkey"), F.lit(2**61)).isNull().alias("over")), "select p_partkey, cast(((7 - p_size) % 5 + 5) % 5 as integer) as p, p_partkey // 7 as q, cast(ceil(p_size / 4) as bigint) as c, round(ln(p_size), 6) as l, greatest(p_size, 10) as g, p_partkey * 2305843009213693952::hugeint > 9223372036854775807 as over from part")
add("fn_hashes", lambda s, d: table(s, d, "part").select("p_partkey", F.md5("p_brand").alias("m"), F.sha2("p_type", 256).alias("h")), "select p_partkey, md5(p_brand) as m, sha256(p_type) as h from part")
add("fn_vectors", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double")), F.lit(0.0), lambda a, x: a + x * x), 4).alias("squares")), "select vec_id, len(embedding) as n, round(list_sum(list_transform(cast(embedding as double[]), lambda x: x * x)), 4) as squares from embeddings")

__all__ = ["QUERIES"]
