"""Queries for the methods, variants, baselines, measures and workloads, with their SQL."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifspark.operators import baselines, filters, loads, measures, splitting
from motifspark.operators import matcher as M
from motifspark.operators.assignment import assign_workers, balance, numbered, worker_loads
from motifspark.operators.batch import contains, match_batch, match_shapes, random_walks, walk_queries
from motifspark.operators.enumeration import enumerate_prefixes
from motifspark.operators.graph import LabelledGraph
from motifspark.operators.index import build_index, index_stats
from motifspark.plans.pattern import CATALOGUE, QueryGraph
from motifspark.plans.planner import bfs_tree, make_plan
from motifspark.sources import derived

from . import sqltext as S

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, run, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def graph(spark, d, name, **options) -> LabelledGraph:
    return derived.stored(spark, d, name, **options)


def graph_sql(name: str, **o) -> str:
    if name == "trade":
        return S.trade_sql(**o)
    if name == "synthetic":
        return S.synthetic_sql(**o)
    if name == "part_scaled":
        return S.part_sql(True, o.get("labels", 11), o["k"])
    return S.part_sql(name == "part_dense", **o)


def fixed(q: QueryGraph, root: int = 0):
    """A plan that doesn't depend on data: breadth first from a vertex."""
    return make_plan(q, given=bfs_tree(q, root).sequence)


def prepared(g: LabelledGraph, q: QueryGraph, refine: str = "none", names=("label", "degree"), root: int = 0, mode: str = "bigint") -> M.Prepared:
    plan = fixed(q, root)
    index = build_index(g, plan, names, refine)
    return M.Prepared(plan, index, loads.branch_loads(index, mode))


def load_sql(g: str, q: QueryGraph, tail: str, refine: str = "none", names=("label", "degree"), root: int = 0, more: str = "", recursive: bool = False) -> str:
    plan = fixed(q, root)
    passes, name = S.index_ctes(plan, refine)
    return f"with {'recursive ' * recursive}{g},\n{S.candidate_ctes(q, names)}{passes},\n{S.load_ctes(plan, name)}{more}\n{tail}"


def flat(prefixes: splitting.Prefixes):
    n = prefixes.plan.query.size
    return prefixes.rows().select("depth", *(F.get("m", F.lit(u)).alias(f"m{u}") for u in range(n)), F.col("load").cast("long").alias("load"))


THIN, DENSE = graph_sql("part_thin"), graph_sql("part_dense")


def add_match(name: str, graph_name: str, pattern: QueryGraph, count: bool = False, options: dict | None = None, **how) -> None:
    options = options or {}
    kinds = graph_name == "trade" and options.get("labels") == "kind"  # each kind's pairs are tables of their own
    usable = {"only": tuple(sorted({tuple(sorted((pattern.labels[a], pattern.labels[b]))) for a, b in pattern.edges}))} if kinds else {}

    def run(spark, d):
        rows = M.match(graph(spark, d, graph_name, **options, **usable), pattern, **how)
        return rows.agg(F.count("*").alias("n")) if count else rows

    add(name, run, (S.count_sql if count else S.match_sql)(graph_sql(graph_name, **options), pattern))


# matching, all patterns, by the decomposed method
for p, on in {"edge": "part_thin", "wedge": "part_thin", "star3": "part_thin", "triangle": "part_dense", "square": "part_dense", "tailed_triangle": "part_dense", "diamond": "part_dense", "house": "part_dense", "bowtie_tail": "part_thin", "path5": "part_thin", "binary_tree7": "part_thin", "clique4": "part_dense"}.items():
    add_match(f"match_{p}_{on}", on, CATALOGUE[p])
add_match("match_house_part_thin_empty", "part_thin", CATALOGUE["house"])
for p in ("ops_triangle", "local_supply"):
    add_match(f"match_{p}_trade", "trade", CATALOGUE[p], options={"labels": "kind"})
for w, a in ((3, "lpt"), (30, "snake"), (30, "prefix_sum"), (30, "hybrid")):
    add_match(f"decomposed_house_w{w}_{a}", "part_dense", CATALOGUE["house"], workers=w, assign=a)
add_match("decomposed_house_tables", "part_dense", CATALOGUE["house"], place="tables")
add_match("decomposed_house_join", "part_dense", CATALOGUE["house"], mode="join")
add_match("decomposed_house_sampled", "part_dense", CATALOGUE["house"], load_model="sampled")
add_match("decomposed_triangle_sampled_tables", "part_dense", CATALOGUE["triangle"], load_model="sampled", place="tables")
add_match("serial_diamond_tables", "part_dense", CATALOGUE["diamond"], method="serial", place="tables")
add_match("backtrack_diamond_tables", "part_dense", CATALOGUE["diamond"], method="backtrack", place="tables")
add_match("decomposed_diamond_fixpoint", "part_dense", CATALOGUE["diamond"], refine="fixpoint", filters=("label", "degree", "nlf", "mnd"))

# baselines
for m in ("serial", "naive", "backtrack"):
    add_match(f"{m}_house", "part_dense", CATALOGUE["house"], method=m)
for m in baselines.METHODS:
    for p in ("diamond", "house"):
        add_match(f"{m}_{p}", "part_dense", CATALOGUE[p], method=m)
add_match("hypercube_triangle_shares", "part_dense", CATALOGUE["triangle"], method="hypercube", shares=(3, 2, 2))
for o in ("bfs", "connected", "rarest_first", "core_first"):
    add_match(f"order_{o}_tailed_triangle", "part_dense", CATALOGUE["tailed_triangle"], order=o)
add("order_invariance", lambda s, d: M.match(graph(s, d, "part_dense"), CATALOGUE["diamond"], given=(3, 1, 2, 0)).agg(F.count("*").alias("n")), S.count_sql(DENSE, CATALOGUE["diamond"]))

# variants
add("count_star3_leaves", lambda s, d: M.count_matches(graph(s, d, "part_dense"), CATALOGUE["star3"], method="vertex_extend"), S.count_sql(DENSE, CATALOGUE["star3"]))
add("count_bowtie_leaves", lambda s, d: M.count_matches(graph(s, d, "part_dense"), CATALOGUE["bowtie_tail"]), S.count_sql(DENSE, CATALOGUE["bowtie_tail"]))
add("count_house_expand", lambda s, d: M.count_matches(graph(s, d, "part_dense"), CATALOGUE["house"], leaf_mode="expand", method="edge_join"), S.count_sql(DENSE, CATALOGUE["house"]))
for p in ("triangle", "house"):
    add(f"exists_{p}", lambda s, d, p=p: s.createDataFrame([(M.exists_match(graph(s, d, "part_thin"), CATALOGUE[p], method="vertex_extend"),)], "found boolean"), S.match_sql(THIN, CATALOGUE[p], "count(*) > 0 as found"))
add("validate_house", lambda s, d: M.faults(M.match(graph(s, d, "part_dense"), CATALOGUE["house"]), graph(s, d, "part_dense"), CATALOGUE["house"]), "select * from (values ('label', 0), ('injectivity', 0), ('edge', 0)) t(kind, n)")
add_match("match_twins_star3", "part_thin", CATALOGUE["star3"], merge_twins=True)
add_match("match_twins_bowtie", "part_thin", CATALOGUE["bowtie_tail"], merge_twins=True, method="edge_join")
add_match("match_unlabelled_wedge_count", "part_thin", QueryGraph((0, 0, 0), ((0, 1), (1, 2))), count=True, options={"labels": "one"}, method="vertex_extend")
add("subgraphs_unlabelled_triangle", lambda s, d: M.match(graph(s, d, "part_thin", labels="one"), CATALOGUE["same3"], method="vertex_extend", distinct_subgraphs=True), S.match_sql(S.part_sql(False, "one"), CATALOGUE["same3"], where="m0 < m1 and m1 < m2"))
add("subgraphs_star3", lambda s, d: M.match(graph(s, d, "part_thin"), CATALOGUE["star3"], distinct_subgraphs=True), S.match_sql(THIN, CATALOGUE["star3"], where="m2 < m3"))
add("match_induced_square", lambda s, d: M.match(graph(s, d, "part_dense"), CATALOGUE["square"], induced=True), S.match_sql(DENSE, CATALOGUE["square"], induced=True))

_FOLLOW = """ev as materialized (select user_id, ts, event_id, event_type, lead(user_id) over (order by ts, event_id) as nxt from events),
k as materialized (select user_id, event_type, count(*) as n from events group by 1, 2),
codes as materialized (select event_type, row_number() over (order by event_type) - 1 as code from (select distinct event_type from events)),
v as materialized (select user_id as vid, cast(code as integer) as label from (select user_id, code, row_number() over (partition by user_id order by n desc, code) as r from k join codes using (event_type)) where r = 1)"""
_DIRECTED = QueryGraph((0, 1, 2), ((0, 1), (1, 2), (2, 0)), directed=True)
add("match_directed_cycle", lambda s, d: M.match(graph(s, d, "user_succession", directed=True), _DIRECTED, filters=("label",)), f"""with {_FOLLOW},
e as materialized (select distinct user_id as src, nxt as dst from ev where nxt is not null and nxt <> user_id),
t as materialized (select e.src, e.dst, a.label as sl, b.label as dl from e join v a on a.vid = e.src join v b on b.vid = e.dst),
r0 as (select src as m0, dst as m1 from t where sl = 0 and dl = 1), r1 as (select src as m1, dst as m2 from t where sl = 1 and dl = 2), r2 as (select src as m2, dst as m0 from t where sl = 2 and dl = 0)
select m0, m1, m2 from r0 join r1 using (m1) join r2 using (m2, m0)""")
_LABELLED = QueryGraph((6, 5, 3), ((0, 1), (0, 2), (1, 2)), edge_labels=(1, 2, 3))
add("match_edgelabel_triangle", lambda s, d: M.match(_relation_graph(s, d), _LABELLED, method="vertex_extend"), f"""with {S.trade_sql("relation")},
r1 as materialized (select dst as m0, src as m1 from e where relation = 1), r2 as materialized (select dst as m0, src as m2 from e where relation = 2), r3 as materialized (select dst as m1, src as m2 from e where relation = 3)
select m0, m1, m2 from r1 join r2 using (m0) join r3 using (m1, m2)""")


def _relation_graph(spark, d):
    return graph(spark, d, "trade", labels="relation")


# neighbourhoods and candidates
add("degrees", lambda s, d: graph(s, d, "part_dense").degrees(), f"with {DENSE}\nselect v.vid, count(a.src) as degree from v left join arcs a on a.src = v.vid group by 1")
add("nbr_list", lambda s, d: graph(s, d, "part_thin").neighbours().select("vid", F.array_join(F.transform("nbrs", lambda x: x.cast("string")), ",").alias("nbrs")), f"with {THIN}\nselect src as vid, string_agg(cast(dst as varchar), ',' order by dst) as nbrs from arcs group by 1")


def cand(names, pattern="house", **o):
    return lambda s, d: filters.candidates(graph(s, d, "part_dense"), CATALOGUE[pattern], names, **o)


def cand_sql(names, q=None) -> str:
    q = q or CATALOGUE["house"]
    return f"with {DENSE},\n{S.candidate_ctes(q, names)}\n" + " union all ".join(f"select {u} as u, v from c{u}" for u in range(q.size))


for k, names in {"label": ("label",), "degree": ("label", "degree"), "nlf": ("label", "degree", "nlf"), "mnd": ("label", "degree", "mnd")}.items():
    add(f"cand_{k}", cand(names), cand_sql(names))
_H = CATALOGUE["diamond"]
_HOP = f"""with {THIN}, {S.candidate_ctes(_H, ("label",))},
h2 as materialized (select distinct x.src as a, y.dst as b from arcs x join arcs y on x.dst = y.src where x.src <> y.dst),
hop as materialized (select src as a, dst as b from arcs union select a, b from h2), r as materialized (select a, label as l, count(*) as c from hop join v on v.vid = hop.b group by 1, 2)
""" + " union all ".join(f"select {u} as u, v from c{u} where " + " and ".join(f"v in (select a from r where l = {x} and c >= {n})" for x, n in filters._reach(_H, u, 2).items()) for u in range(_H.size))
add("cand_khop2", lambda s, d: filters.candidates(graph(s, d, "part_thin"), _H, ("label", "khop")), _HOP)
add("cand_core", lambda s, d: filters.candidates(graph(s, d, "part_thin"), _H, ("label", "core")), f"with {THIN},\n{S.candidate_ctes(_H, ('label',), two_core=8)}\n" + " union all ".join(f"select {u} as u, v from c{u}" for u in range(_H.size)))
# candidates by label: neighbours of one label have the same options, so different images exist if there are enough of each
add("cand_bijection", cand(("label", "bijection"), "bowtie_tail"), cand_sql(("label", "nlf"), CATALOGUE["bowtie_tail"]))


# index and loads
def index_sql(refine: str, what: str) -> str:
    q = CATALOGUE["house"]
    plan = fixed(q)
    passes, name = S.index_ctes(plan, refine)
    if what == "candidates":
        tail = " union all ".join(f"select {u} as u, v from {name[u]}" for u in range(q.size))
    else:
        tail = " union all ".join(f"select {p} as parent_u, {w} as child_u, a.src as parent_v, a.dst as child_v from arcs a join {name[p]} x on x.v = a.src join {name[w]} y on y.v = a.dst where a.sl = {q.labels[p]} and a.dl = {q.labels[w]}" for w in plan.tree.sequence[1:] for p in [plan.tree.parent[w]])
    if what == "stats":
        found = " union all ".join(f"select v from {name[u]}" for u in range(q.size))
        tail = f"select (select count(*) from ({found})) as candidates, (select count(*) from ({tail})) as index_edges, (select count(*) * {q.size} from arcs) as bound"
    return f"with {DENSE},\n{S.candidate_ctes(q)}{passes}\n{tail}"


def index_of(spark, d, refine: str, g: str = "part_dense"):
    return build_index(graph(spark, d, g), fixed(CATALOGUE["house"]), refine=refine)


add("index_topdown", lambda s, d: index_of(s, d, "top_down").candidates, index_sql("top_down", "candidates"))
add("index_refined", lambda s, d: index_of(s, d, "bottom_up").candidates, index_sql("bottom_up", "candidates"))
add("index_fixpoint", lambda s, d: index_of(s, d, "fixpoint").candidates, index_sql("fixpoint", "candidates"))
add("index_edges", lambda s, d: index_of(s, d, "bottom_up").edges, index_sql("bottom_up", "edges"))
add("index_stats", lambda s, d: index_stats(graph(s, d, "part_dense"), index_of(s, d, "bottom_up")), index_sql("bottom_up", "stats"))


def both_loads(q: QueryGraph) -> str:
    return " union all ".join(f"select {u} as u, v, load from l{u}" for u in range(q.size))


for p in ("diamond", "house", "binary_tree7"):
    q = CATALOGUE[p]
    add(f"branch_load_{p}", lambda s, d, q=q: prepared(graph(s, d, "part_thin"), q).loads.branch_load, load_sql(THIN, q, both_loads(q)))
    add(f"child_sum_{p}", lambda s, d, q=q: prepared(graph(s, d, "part_thin"), q).loads.child_sum, load_sql(THIN, q, " union all ".join(f"select {w} as child_u, pv as parent_v, s from s{w}" for w in fixed(q).tree.sequence[1:])))
for mode in ("decimal", "double"):
    q = CATALOGUE["house"]
    add(f"branch_load_{mode}", lambda s, d, q=q, mode=mode: prepared(graph(s, d, "part_thin"), q, mode=mode).loads.branch_load.select("u", "v", F.col("load").cast("long").alias("load")), load_sql(THIN, q, both_loads(q)))
add("branch_load_refined", lambda s, d: prepared(graph(s, d, "part_dense"), CATALOGUE["house"], "bottom_up", filters.DEFAULT).loads.branch_load, load_sql(DENSE, CATALOGUE["house"], both_loads(CATALOGUE["house"]), "bottom_up", filters.DEFAULT))
add("tree_count_path5", lambda s, d: loads.tree_count(prepared(graph(s, d, "part_dense"), CATALOGUE["path5"]).loads), S.count_sql(DENSE, CATALOGUE["path5"]))
add("tree_count_binary_tree7", lambda s, d: loads.tree_count(prepared(graph(s, d, "part_thin"), CATALOGUE["binary_tree7"]).loads), S.count_sql(THIN, CATALOGUE["binary_tree7"]))


def two_deep(spark, d):
    p = prepared(graph(spark, d, "part_thin"), CATALOGUE["diamond"])
    rows = splitting.extend(splitting.roots(p.loads), 1, graph(spark, d, "part_thin"), p.loads)
    return p, rows


_D = CATALOGUE["diamond"]
_TWO = load_sql(THIN, _D, "select m0, m1, load from p2", more=",\n" + S.split_ctes(fixed(_D), 1, 0))
add("prefix_load", lambda s, d: (lambda p, r: loads.prefix_load(r.drop("load"), 2, p.loads).select("m0", "m1", "load"))(*two_deep(s, d)), _TWO)
add("extend_diamond", lambda s, d: two_deep(s, d)[1], _TWO)
for h in ("broadcast", "merge", "shuffle_hash"):
    add(f"extend_{h}", lambda s, d, h=h: (lambda p: splitting.extend(splitting.roots(p.loads), 1, graph(s, d, "part_thin"), p.loads, h))(prepared(graph(s, d, "part_thin"), _D)), _TWO)
add("resume_two_steps", lambda s, d: (lambda p, r: enumerate_prefixes({2: r.drop("load")}, graph(s, d, "part_thin"), p.loads, steps=1))(*two_deep(s, d)), load_sql(THIN, _D, "select m0, m1, m2 from p3", more=",\n" + S.split_ctes(fixed(_D), 1, 0)))


def split_query(p: str, g: str, workers: int = 30, **how):
    def run(spark, d):
        x = prepared(graph(spark, d, g), CATALOGUE[p])
        return flat(splitting.split_prefixes(graph(spark, d, g), x.loads, workers, **how))

    return run


def split_sql(p: str, g: str, workers: int = 30, delta=None) -> str:
    q = CATALOGUE[p]
    return load_sql(g, q, S.light_sql(fixed(q), workers, delta), more=",\n" + S.split_ctes(fixed(q), workers, delta))


for p in ("triangle", "diamond", "house"):
    for w in (3, 30):
        add(f"split_{p}_w{w}", split_query(p, "part_dense", w), split_sql(p, DENSE, w))
for delta in (1, 10, 1000):
    add(f"split_diamond_delta{delta}", split_query("diamond", "part_thin", delta=delta), split_sql("diamond", THIN, 30, delta))
add("split_depth2_diamond", split_query("diamond", "part_thin", split_depth=2), load_sql(THIN, _D, "select 2 as depth, m0, m1, cast(null as bigint) as m2, cast(null as bigint) as m3, load from p2", more=",\n" + S.split_ctes(fixed(_D), 1, 0)))
add("delta_eq", lambda s, d: (lambda t: s.createDataFrame([(int(t), 30, round(int(t) / 30, 6))], "total long, workers int, delta double"))(prepared(graph(s, d, "part_dense"), CATALOGUE["house"]).loads.total()), load_sql(DENSE, CATALOGUE["house"], "select cast(sum(load) as bigint) as total, 30 as workers, round(sum(load) * 1.0 / 30, 6) as delta from l0"))

WORKERS = (1, 3, 6, 12, 18, 24, 30)


def curve(p: str, how: str, naive: bool = False):
    """For each number of workers: subtasks, total, most and least loaded, idle."""

    def run(spark, d):
        g = graph(spark, d, "part_dense")
        x = prepared(g, CATALOGUE[p])
        parts = []
        for w in WORKERS:
            found = splitting.split_prefixes(g, x.loads, w, split_depth=1 if naive else None)
            parts.append(balance(assign_workers(numbered(found.rows()), w, how), w))
        return functools.reduce(DataFrame.unionByName, parts)

    return run


def curve_sql(p: str, naive: bool = False) -> str:
    """Splits for each number of workers, dealt by the rule, and the sums of each worker."""
    q = CATALOGUE[p]
    plan, more, tails = fixed(q), "", []
    for w in WORKERS:
        tag = f"_{w}_"
        if naive:
            more += f",\ng{tag} as materialized (select (row_number() over (order by v) - 1) % {w} as worker, load from l{plan.order[0]})"
        else:
            more += ",\n" + S.split_ctes(plan, w, tag=tag) + ",\n" + S.dealt_ctes(S.light_sql(plan, w, tag=tag), q.size, w, tag)
        rows = f"select worker, load from g{tag}" + ("" if naive else " where k > 0")
        sums = f"select cast(range as integer) as worker, coalesce(sum(load), 0) as load, count(load) as n from range({w}) left join ({rows}) t on t.worker = range group by 1"
        tails.append(f"select count(*) as workers, cast(sum(n) as bigint) as subtasks, cast(sum(load) as bigint) as total_load, cast(max(load) as bigint) as most, cast(min(load) as bigint) as least, count(*) filter (n = 0) as idle from ({sums})")
    return load_sql(DENSE, q, " union all ".join(tails), more=more, recursive=True)


for p in ("diamond", "house"):
    add(f"balance_{p}_lpt", curve(p, "lpt"), curve_sql(p))
    add(f"balance_{p}_naive", curve(p, "naive", True), curve_sql(p, True))


def assigned(spark, d, how: str, workers: int = 30, p: str = "diamond", g: str = "part_thin"):
    x = prepared(graph(spark, d, g), CATALOGUE[p])
    return assign_workers(numbered(splitting.split_prefixes(graph(spark, d, g), x.loads, workers).rows()), workers, how)


SNAKE, PACKED = "case when (k // 30) % 2 = 0 then k % 30 else 29 - k % 30 end", "least(ahead * 30 // greatest(total, 1), 29)"
TEXT = "concat_ws('-', m0, m1, m2, m3) as m"


def greedy_sql(head: int | None = None) -> str:
    """The largest first, each to the least loaded; beyond head, in snake order."""
    plan = fixed(_D)
    rest = "" if head is None else f" union all select {TEXT}, load, cast(case when ((k - {head + 1}) // 30) % 2 = 0 then (k - {head + 1}) % 30 else 29 - (k - {head + 1}) % 30 end as integer) as worker from o where k > {head}"
    tail = f"select {TEXT}, o.load, g.worker from o join g on g.k = o.k{rest}"
    return load_sql(THIN, _D, tail, more=",\n" + S.split_ctes(plan, 30) + ",\n" + S.dealt_ctes(S.light_sql(plan, 30), 4, 30, head=head), recursive=True)


def dealt_sql(worker: str) -> str:
    """m as text, load, worker; rows in the order of (load descending, images)."""
    q = _D
    key = "m0, coalesce(m1, -1), coalesce(m2, -1), coalesce(m3, -1)"
    text = TEXT
    return load_sql(THIN, q, f"select {text}, load, cast({worker} as integer) as worker from (select *, row_number() over (order by load desc, {key}) - 1 as k, coalesce(sum(load) over (order by load desc, {key} rows between unbounded preceding and 1 preceding), 0) as ahead, sum(load) over () as total from ({S.light_sql(fixed(q), 30)}))", more=",\n" + S.split_ctes(fixed(q), 30))


def as_text(df):
    return df.select(F.concat_ws("-", F.transform("m", lambda x: x.cast("string"))).alias("m"), F.col("load").cast("long").alias("load"), "worker")


add("assign_snake", lambda s, d: as_text(assigned(s, d, "snake")), dealt_sql(SNAKE))
add("assign_prefix_sum", lambda s, d: as_text(assigned(s, d, "prefix_sum")), dealt_sql(PACKED))
add("assign_lpt", lambda s, d: as_text(assigned(s, d, "lpt")), greedy_sql())
add("assign_hybrid", lambda s, d: as_text(assign_workers(assigned(s, d, "lpt").drop("worker"), 30, "hybrid", head=50)), greedy_sql(50))
add("lpt_totals", lambda s, d: worker_loads(assigned(s, d, "lpt", p="house", g="part_dense"), 30).agg(F.count("*").alias("workers"), F.sum("load").alias("total_load"), F.sum("subtasks").alias("subtasks")), load_sql(DENSE, CATALOGUE["house"], f"select cast(30 as bigint) as workers, cast(sum(load) as bigint) as total_load, count(*) as subtasks from ({S.light_sql(fixed(CATALOGUE['house']), 30)})", more=",\n" + S.split_ctes(fixed(CATALOGUE["house"]), 30)))
add("idle_workers", lambda s, d: balance(assigned(s, d, "lpt"), 30).select("subtasks", "idle"), load_sql(THIN, _D, f"select cast(count(*) as bigint) as subtasks, cast(greatest(30 - count(*), 0) as bigint) as idle from ({S.light_sql(fixed(_D), 30)})", more=",\n" + S.split_ctes(fixed(_D), 30)))
add("split_stats_house", lambda s, d: (lambda g: splitting.split_stats(splitting.split_prefixes(g, prepared(g, CATALOGUE["house"]).loads, 30), 30).select("workers", "subtasks", "deepest", "total_load", "largest"))(graph(s, d, "part_dense")), load_sql(DENSE, CATALOGUE["house"], f"select 30 as workers, count(*) as subtasks, max(depth) as deepest, (select total from t) as total_load, cast(max(load) as bigint) as largest from ({S.light_sql(fixed(CATALOGUE['house']), 30)})", more=",\n" + S.split_ctes(fixed(CATALOGUE["house"]), 30)))


def accuracy(spark, d):
    g = graph(spark, d, "part_dense")
    x = prepared(g, _D)
    rows = measures.load_accuracy(g, x, splitting.split_prefixes(g, x.loads, 30))
    return rows.agg(F.sum("load").alias("estimate"), F.sum("matches").alias("matches"))


add("load_accuracy_total", accuracy, load_sql(DENSE, _D, f"select (select cast(sum(load) as bigint) from ({S.light_sql(fixed(_D), 30)})) as estimate, (select count(*) from m) as matches", more=",\n" + S.split_ctes(fixed(_D), 30) + ",\n" + S.match_ctes(_D)))


def led_to(q: QueryGraph, columns: str, source: str = "p") -> str:
    """columns and matches (embeddings that begin with it) of the prefixes that are put out. source: tables by depth."""
    plan, parts = fixed(q), []
    for k in range(1, q.size + 1):
        same = " and ".join(f"m.m{u} = x.m{u}" for u in plan.order[:k])
        parts.append(f"select {columns}, count(m.m0) as matches from (select * from light where depth = {k}) x left join m on {same} group by all")
    return " union all ".join(parts)


def light_ctes(q: QueryGraph) -> str:
    return ",\n" + S.split_ctes(fixed(q), 30) + f",\nlight as materialized ({S.light_sql(fixed(q), 30)}),\n" + S.match_ctes(q)


_LED = led_to(_D, ", ".join(f"x.m{u}" for u in range(4)) + ", x.depth, x.load")
add("load_accuracy_prefixes", lambda s, d: (lambda g: (lambda x: measures.load_accuracy(g, x, splitting.split_prefixes(g, x.loads, 30)).select("depth", "load", "matches", F.round("q_error", 6).alias("q_error")))(prepared(g, _D)))(graph(s, d, "part_dense")), load_sql(DENSE, _D, f"select depth, load, matches, round(greatest(greatest(load, 1) / greatest(matches, 1), greatest(matches, 1) / greatest(load, 1)), 6) as q_error from ({_LED})", more=light_ctes(_D)))
add("load_sampled_scale", lambda s, d: (lambda g: (lambda x: measures.sampled_scale(g, x, splitting.split_prefixes(g, x.loads, 30)).select("depth", F.round("scale", 6).alias("scale")))(prepared(g, _D)))(graph(s, d, "part_dense")), load_sql(DENSE, _D, f"select depth, round(sum(matches) / greatest(sum(load), 1), 6) as scale from ({_LED}) where (coalesce(m0, 0) + coalesce(m1, 0) + coalesce(m2, 0) + coalesce(m3, 0)) % 10 = 0 group by 1", more=light_ctes(_D)))
_FIVE = ", ".join(f"x.m{u}" for u in range(5))
add("worker_matches_house", lambda s, d: (lambda g: (lambda x: M.worker_matches(g, x, M.assigned_prefixes(x, splitting.split_prefixes(g, x.loads, 30), 30, "lpt"), 30))(prepared(g, CATALOGUE["house"])))(graph(s, d, "part_dense")), load_sql(DENSE, CATALOGUE["house"], f"""select cast(range as integer) as worker, cast(coalesce(sum(t.load), 0) as bigint) as load, count(t.load) as subtasks, cast(coalesce(sum(t.matches), 0) as bigint) as matches
from range(30) left join (select g.worker, o.load, f.matches from g join o on o.k = g.k join ({led_to(CATALOGUE["house"], _FIVE + ", x.load")}) f on {" and ".join(f"f.m{u} is not distinct from o.m{u}" for u in range(5))}) t on t.worker = range group by 1""", more=light_ctes(CATALOGUE["house"]) + ",\n" + S.dealt_ctes("select * from light", 5, 30), recursive=True))


def spent(spark, d):
    """What each worker did: its prefixes and embeddings, and that its times were taken."""
    rows = M.work(graph(spark, d, "part_dense"), CATALOGUE["house"], given=fixed(CATALOGUE["house"]).order, filters=("label", "degree", "nlf")).spent()
    return rows.groupBy("worker").agg(F.sum("matches").alias("matches"), (F.sum("cpu_ms") >= 0).alias("timed")).agg(F.sum("matches").alias("matches"), F.min("timed").alias("timed"))


add("worker_times_house", spent, S.match_sql(DENSE, CATALOGUE["house"], "count(*) as matches, true as timed"))

# batches, walks and workloads
_BATCH = {i: QueryGraph((i, (i + 1) % 11, (i + 2) % 11), ((0, 1), (1, 2), (0, 2))) for i in range(4)} | {9: CATALOGUE["square"], 10: CATALOGUE["wedge"]}


def batch_sql(ids) -> str:
    parts = ",\n".join(S.match_ctes(_BATCH[i], f"q{i}") for i in ids)
    rows = (f"select {i} as query_id, concat_ws('-', {', '.join(f'm{u}' for u in range(_BATCH[i].size))}) as m from q{i}" for i in ids)
    return f"with {THIN},\n{parts}\n" + " union all ".join(rows)


_BATCH_SQL = batch_sql(_BATCH)
add("batch_match", lambda s, d: match_batch(graph(s, d, "part_thin"), _BATCH), _BATCH_SQL)
add("batch_match_tables", lambda s, d: match_batch(graph(s, d, "part_thin"), {0: _BATCH[0], 10: _BATCH[10]}, place="tables"), batch_sql((0, 10)))
add("batch_shapes", lambda s, d: match_shapes(graph(s, d, "part_thin"), _BATCH), _BATCH_SQL)


def walks_ctes(g: str, walks: int, steps: int) -> str:
    """walk (walk_id, step, vid); needs WITH RECURSIVE."""
    return f"""{g},
nb as materialized (select src as vid, list(dst order by dst) as nbrs from (select distinct src, dst from arcs) group by 1),
ids as materialized (select vid, row_number() over (order by vid) - 1 as r from nb),
w0 as materialized (select range as walk_id, (range * 7919 + 1) % (select count(*) from v) % (select count(*) from ids) as r from range({walks})),
walk as (select cast(w0.walk_id as integer) as walk_id, 0 as step, ids.vid from w0 join ids using (r)
union all select walk_id, step + 1, nbrs[cast((31 + (step + 1) * 17 + walk.vid) % len(nbrs) as integer) + 1] from walk join nb on nb.vid = walk.vid where step < {steps - 1})"""


add("walk_paths", lambda s, d: random_walks(graph(s, d, "part_thin"), 5, 12), f"with recursive {walks_ctes(THIN, 5, 12)}\nselect walk_id, step, vid from walk")


def patterns_ctes(g: str, size: int, sparse: bool, count: int) -> str:
    """Patterns by walks: met (walk_id, u, vid, label), inside (walk_id, u1, u2: all edges between), chosen (walk_id, n: edges
    kept). Needs WITH RECURSIVE."""
    most = 3 * size // 2
    rule = "" if sparse else f" where 2 * n > 3 * {size}"
    return f"""{walks_ctes(g, 3 * count, 4 * size)},
first as materialized (select walk_id, vid, min(step) as step from walk group by 1, 2),
met as materialized (select walk_id, u, vid, label from (select *, row_number() over (partition by walk_id order by step) - 1 as u, count(*) over (partition by walk_id) as many from first) join v using (vid) where u < {size} and many >= {size}),
inside as materialized (select a.walk_id, a.u as u1, b.u as u2 from met a join arcs e on e.src = a.vid join met b on b.walk_id = a.walk_id and b.vid = e.dst where a.u < b.u),
sums as materialized (select walk_id, count(*) as n from inside group by 1),
chosen as materialized (select walk_id, {f"least(n, {most})" if sparse else "n"} as n from sums{rule} order by walk_id limit {count})"""


#: Patterns of a set at every size, as many as the paper's sets have.
WHOLE = {"qset_100n_hprd": 100, "qset_100n_yeast": 100, "qset_100s_hprd": 100, "qset_100s_yeast": 100}


#: Patterns of the other sets, by the tables' size.
def set_size(d: str) -> int:
    return 100 if d.rstrip("/").endswith("sf0.1") else 5 if d.rstrip("/").endswith("sf0.001") else 20


def qset(name: str, size: int, sparse: bool, count: int | None = None, **options):
    """One row for each walked pattern: its size, edges, and whether the method finds the walk's own embedding. count: patterns
    of the set, whatever the tables' size."""

    def run(spark, d):
        g = graph(spark, d, name, **options)
        found = walk_queries(g, size, sparse, count or set_size(d))
        every = tuple(w.query for w in found.values())
        rows = [(i, size, len(w.query.edges), contains(g, w, every[k:])) for k, (i, w) in enumerate(found.items())]
        return spark.createDataFrame(rows, "query_id int, vertices int, edges int, contained boolean")

    return run


def qset_counts(name: str, size: int, **options):
    """How often each sparse walked pattern occurs."""

    def run(spark, d):
        g = graph(spark, d, name, **options)
        found = walk_queries(g, size, True, set_size(d))
        rows = match_batch(g, {i: w.query for i, w in found.items()})
        return rows.groupBy("query_id").agg(F.count("*").alias("embeddings"))

    return run


def qset_counts_sql(g: str, size: int) -> str:
    """Every pattern's vertices are mapped one after the other, to neighbours of all mapped ones that they are linked to."""
    parts = [f"qe as materialized (select i.* from inside i join chosen using (walk_id))", "p0 as materialized (select walk_id, v.vid as m0 from met join chosen using (walk_id) join v on v.label = met.label where met.u = 0)"]
    for k in range(1, size):
        cols = ", ".join(f"p.m{u}" for u in range(k))
        image = "case e.u1 " + " ".join(f"when {u} then p.m{u}" for u in range(k)) + " end"
        apart = " and ".join(f"x.dst <> p.m{u}" for u in range(k))
        parts.append(f"s{k} as materialized (select walk_id, count(*) as need from qe where u2 = {k} group by 1)")
        parts.append(f"p{k} as materialized (select p.walk_id, {cols}, x.dst as m{k} from p{k - 1} p join qe e on e.walk_id = p.walk_id and e.u2 = {k} join met t on t.walk_id = p.walk_id and t.u = {k} join arcs x on x.src = {image} and x.dl = t.label join s{k} on s{k}.walk_id = p.walk_id where {apart} group by p.walk_id, {cols}, x.dst, need having count(*) = need)")
    return f"with recursive {patterns_ctes(g, size, True, 20)},\n" + ",\n".join(parts) + f"\nselect walk_id as query_id, count(*) as embeddings from p{size - 1} group by 1"


def qset_sql(g: str, size: int, sparse: bool, count: int | None = None) -> str:
    return f"with recursive {patterns_ctes(g, size, sparse, count or 20)}\nselect walk_id as query_id, {size} as vertices, cast(n as integer) as edges, true as contained from chosen"


_SYNTH = {"n": 100_000, "degree": 8, "labels": 50}
SETS = {"hprd": ("trade", {"labels": "fine"}), "yeast": ("trade", {"labels": "mid"}), "synth": ("synthetic", _SYNTH), "human": ("part_dense", {"labels": "size"})}
for name, (on, o) in SETS.items():
    for size in (10, 15, 20) if name == "human" else (25, 50, 100):
        for sparse in (True, False):
            query = f"qset_{size}{'s' if sparse else 'n'}_{name}"
            add(query, qset(on, size, sparse, WHOLE.get(query), **o), qset_sql(graph_sql(on, **o), size, sparse, WHOLE.get(query)))
for size in (3, 4):
    for name, (on, o) in {"synth": ("synthetic", {"n": 10_000, "degree": 8, "labels": 50}), "thin": ("part_thin", {"labels": "size"})}.items():
        add(f"qset_{size}_{name}_counts", qset_counts(on, size, **o), qset_counts_sql(graph_sql(on, **o), size))

_MID = QueryGraph((6001, 5003, 3005), ((0, 1), (0, 2), (1, 2)))
_FINE = QueryGraph((6001, 5030, 3005, 2001), ((0, 1), (0, 2), (1, 2), (2, 3)))
add_match("w_yeast_triangle", "trade", _MID, options={"labels": "mid"})
add_match("w_hprd_tailed_triangle", "trade", _FINE, options={"labels": "fine"})
add_match("w_human_diamond", "part_dense", CATALOGUE["diamond"], options={"labels": "size"})
add_match("w_human_house", "part_dense", CATALOGUE["house"], options={"labels": "size"})
for p in ("triangle", "wedge", "star3"):
    add_match(f"w_synth_{p}", "synthetic", CATALOGUE[p], options=_SYNTH)


def social(spark, d) -> LabelledGraph:
    """The social stand-in has as many vertices as there are customers, times ten."""
    n = 10 * spark.read.parquet(f"{d}/customer.parquet").count()
    return graph(spark, d, "synthetic", n=n, degree=12, labels=11)


_SOCIAL = S.synthetic_sql("(select 10 * count(*) from customer)", 12, 11)
for p in ("diamond", "house", "wedge"):
    add(f"w_social_{p}", lambda s, d, p=p: M.match(social(s, d), CATALOGUE[p]), S.match_sql(_SOCIAL, CATALOGUE[p]))
for k in (1, 3, 10, 30, 60):
    for p in ("diamond", "house"):
        add_match(f"scale_v_k{k}_{p}", "part_scaled", CATALOGUE[p], count=True, options={"k": k})
for x in (5, 10, 15, 20):
    for p in ("diamond", "house"):
        add_match(f"scale_l_{x}_{p}", "part_thin", CATALOGUE[p], count=True, options={"labels": x})

# ablations: what filters leave, what a limit's factor does
_FILTERS = {"label": ("label",), "degree": ("label", "degree"), "nlf": ("label", "degree", "nlf"), "mnd": ("label", "degree", "nlf", "mnd")}
_HOUSE = CATALOGUE["house"]


def left_by(names, u: int) -> str:
    tests = [f"label = {_HOUSE.labels[u]}"]
    tests += [f"d >= {_HOUSE.degree(u)}"] * ("degree" in names) + [f"n_{x} >= {k}" for x, k in _HOUSE.label_needs(u).items()] * ("nlf" in names)
    return " and ".join(tests + [f"m >= {max(_HOUSE.degree(w) for w in _HOUSE.neighbours[u])}"] * ("mnd" in names))


def ablate_filters(spark, d):
    out = None
    for k, names in _FILTERS.items():
        part = filters.candidates(graph(spark, d, "part_thin"), _HOUSE, names).agg(F.count("*").alias("candidates")).select(F.lit(k).alias("filters"), "candidates")
        out = part if out is None else out.unionByName(part)
    return out


add("ablate_filters", ablate_filters, f"with {THIN},\n{S.candidate_ctes(_HOUSE, ('label', 'mnd'))}\n" + " union all ".join(f"select '{k}' as filters, cast({' + '.join(f'(select count(*) from profile where {left_by(names, u)})' for u in range(5))} as bigint) as candidates" for k, names in _FILTERS.items()))


def ablate_delta(spark, d):
    g = graph(spark, d, "part_dense")
    x = prepared(g, _HOUSE)
    out = None
    for f in (0.25, 0.5, 1.0, 2.0, 4.0):
        part = splitting.split_prefixes(g, x.loads, 30, delta_factor=f).rows().agg(F.count("*").alias("subtasks"), F.max("load").alias("largest")).select(F.lit(f).alias("factor"), "subtasks", "largest")
        out = part if out is None else out.unionByName(part)
    return out


_LIMITS = {f: f"_{i}_" for i, f in enumerate((0.25, 0.5, 1.0, 2.0, 4.0))}
_ABLATED = "".join(",\n" + S.split_ctes(fixed(_HOUSE), 30, f"(select greatest(1, cast(floor(sum(load) * {f} / 30) as bigint)) from l0)", tag) for f, tag in _LIMITS.items())
add("ablate_delta_factor", ablate_delta, load_sql(DENSE, _HOUSE, " union all ".join(f"select cast({f} as double) as factor, count(*) as subtasks, max(load) as largest from ({S.light_sql(fixed(_HOUSE), 30, f'(select greatest(1, cast(floor(sum(load) * {f} / 30) as bigint)) from l0)', tag)})" for f, tag in _LIMITS.items()), more=_ABLATED))


def ablate_load_model(spark, d):
    """Embeddings of the most and least loaded worker do not depend on how loads are corrected; their sum doesn't either."""
    g, parts = graph(spark, d, "part_dense"), []
    for model in ("tree", "sampled"):
        rows = M.work(g, _HOUSE, load_model=model).spent()
        parts.append(rows.agg(F.sum("matches").alias("matches")).select(F.lit(model).alias("model"), "matches"))
    return functools.reduce(DataFrame.unionByName, parts)


add("ablate_load_model", ablate_load_model, S.match_sql(DENSE, _HOUSE, "model, matches", more=" join (select count(*) as matches from m) on true join (values ('tree'), ('sampled')) t(model) on true limit 2").replace("from m join", "from (select 1) join"))

# worked examples: small graphs with all numbers known
_F1 = ([(0, 0), (1, 1), (2, 2), (3, 1), (4, 3)], [(0, 1), (0, 2), (0, 3), (1, 2), (2, 3), (2, 4)])
_F2_LABELS = {0: (0, 1), 1: (2, 4, 6), 2: (3, 5, 7), 3: (8, 9, 10), 4: (11, 12, 13), 5: (14, 15), 6: (16, 19), 7: (17, 18, 20)}
_F2_EDGES = [(0, 2), (0, 4), (0, 3), (0, 5), (1, 6), (1, 7), (2, 8), (2, 11), (2, 12), (4, 9), (4, 13), (6, 10), (6, 13), (3, 14), (5, 14), (7, 15), (11, 16), (11, 17), (12, 16), (12, 17), (12, 18), (13, 19), (13, 20)]
DEMO = QueryGraph((0, 1, 2, 3), ((0, 1), (0, 2), (1, 2), (2, 3)))
TREE8 = QueryGraph(tuple(range(8)), ((0, 1), (0, 2), (1, 3), (1, 4), (2, 5), (4, 6), (4, 7)))


def small(spark, vertices, edges) -> LabelledGraph:
    return LabelledGraph.of(spark.createDataFrame(vertices, "vid long, label int"), spark.createDataFrame(edges, "src long, dst long"))


def demo(spark) -> LabelledGraph:
    return small(spark, *_F1)


def tree_demo(spark) -> LabelledGraph:
    return small(spark, [(v, x) for x, vs in _F2_LABELS.items() for v in vs], _F2_EDGES)


# the first example's pattern on parts, whose labels are the pattern's four
add("example_matches", lambda s, d: M.match(graph(s, d, "part_thin", labels=4), DEMO, workers=3), S.match_sql(graph_sql("part_thin", labels=4), DEMO))


def example_split(spark, d):
    plan = make_plan(TREE8, given=(0, 2, 1, 3, 4, 5, 6, 7))
    g = tree_demo(spark)
    found = splitting.split_prefixes(g, loads.branch_loads(build_index(g, plan, ("label",), "none")), 3, delta=4)
    return flat(found).select("depth", "m0", "m2", "load")


add("example_split", example_split, "select * from (values (1, 1, null, 1), (2, 0, 3, 4), (2, 0, 5, 4)) t(depth, m0, m2, load)")
add("example_branch_loads", lambda s, d: loads.branch_loads(build_index(tree_demo(s), make_plan(TREE8, given=(0, 2, 1, 3, 4, 5, 6, 7)), ("label",), "none")).branch_load.filter("u in (0, 1) or v = 12"), "select * from (values (0, 0, 8), (0, 1, 1), (1, 2, 3), (1, 4, 1), (1, 6, 1), (4, 12, 2)) t(u, v, load)")

#: What the package gives as its flagship.
FLAGSHIP = functools.partial(M.match, q=CATALOGUE["house"])
