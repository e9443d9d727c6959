"""DuckDB SQL that states results from their definitions: graphs, matches, candidates, indexes, loads, splits."""

from __future__ import annotations

from motifspark.plans.pattern import QueryGraph
from motifspark.plans.planner import Plan


def label_sql(labels) -> str:
    if labels == "brand":
        return "cast(regexp_extract(p_brand, '(\\d+)$', 1) as integer) - 1"
    if labels == "size":
        return "p_size % 44"
    if labels == "one":
        return "0"
    return f"p_partkey % {labels}"


def part_sql(dense: bool, labels=11, scaled: int | None = None) -> str:
    """CTEs v (vid, label), e (src, dst) and arcs."""
    same = "" if dense else " and a.l_returnflag = b.l_returnflag and a.l_linestatus = b.l_linestatus"
    cut = "" if scaled is None else f" where p_partkey % 60 < {scaled}"
    inside = "" if scaled is None else f" where l_partkey % 60 < {scaled}"
    return f"""v as materialized (select p_partkey as vid, cast({label_sql(labels)} as integer) as label from part{cut}),
lines as materialized (select distinct l_orderkey, l_partkey, l_returnflag, l_linestatus from lineitem{inside}),
e as materialized (select distinct a.l_partkey as src, b.l_partkey as dst from lines a join lines b on a.l_orderkey = b.l_orderkey{same} where a.l_partkey < b.l_partkey),
{ARCS}"""


#: Every edge from both ends, with both labels. All graphs' CTEs end with it.
ARCS = """ways as (select src, dst from e union all select dst, src from e),
arcs as materialized (select t.src, t.dst, a.label as sl, b.label as dl from ways t join v a on a.vid = t.src join v b on b.vid = t.dst)"""
_K = 10**12


def trade_sql(labels: str = "kind") -> str:
    brand = "cast(regexp_extract(p_brand, '(\\d+)$', 1) as integer)"
    kind = labels == "kind"
    code = {
        1: ("region", "r_regionkey", "0"),
        2: ("nation", "n_nationkey", "n_regionkey" if labels == "fine" else "0"),
        3: ("supplier", "s_suppkey", "s_nationkey"),
        4: ("customer", "c_custkey", "dense_rank() over (order by c_mktsegment) - 1"),
        5: ("part", "p_partkey", f"{brand} * 10 + dense_rank() over (order by p_type) - 1" if labels == "fine" else brand),
        6: ("orders", "o_orderkey", "(dense_rank() over (order by o_orderpriority) - 1) * 3 + dense_rank() over (order by o_orderstatus) - 1"),
    }
    v = " union all ".join(f"select {k}*{_K} + {key} as vid, cast({k if kind else f'{k}*1000 + {c}'} as integer) as label from {t}" for k, (t, key, c) in code.items())
    links = [("orders", 6, "o_orderkey", 4, "o_custkey"), ("lineitem", 6, "l_orderkey", 5, "l_partkey"), ("lineitem", 6, "l_orderkey", 3, "l_suppkey"), ("lineitem", 5, "l_partkey", 3, "l_suppkey"), ("customer", 4, "c_custkey", 2, "c_nationkey"), ("supplier", 3, "s_suppkey", 2, "s_nationkey"), ("nation", 2, "n_nationkey", 1, "n_regionkey")]
    e = " union ".join(f"select least({ka}*{_K} + {a}, {kb}*{_K} + {b}) as src, greatest({ka}*{_K} + {a}, {kb}*{_K} + {b}) as dst, {i} as relation from {t}" for i, (t, ka, a, kb, b) in enumerate(links))
    return f"v as materialized ({v}),\ne as materialized (select distinct src, dst{', relation' if labels == 'relation' else ''} from ({e})),\n{ARCS}"


def synthetic_sql(n: int | str, degree: int = 12, labels: int = 11, seed: int = 1) -> str:
    p = 2_147_483_629
    return f"""v as materialized (select range as vid, cast(((range * 48271 + {seed * 7919}) % {p}) % {labels} as integer) as label from range({n})),
raw as materialized (select i.range as a, ((((i.range * 69621 + j.range * 40692 + {seed * 104729}) % {p}) * 16807) % {p}) % {n} as b from range({n}) i, range(1, {degree // 2 + 1}) j),
e as materialized (select distinct least(a, b) as src, greatest(a, b) as dst from raw where a <> b),
{ARCS}"""


def joined(q: QueryGraph) -> list[tuple[int, int]]:
    """The pattern's edges in the order to join them: each touches those before, and one that closes a cycle comes first."""
    left, out, seen = list(q.edges), [], set()
    while left:
        e = max(left, key=lambda x: (len(set(x) & seen), -left.index(x)))
        left.remove(e)
        out.append(e)
        seen |= set(e)
    return out


def match_ctes(q: QueryGraph, name: str = "m", induced: bool = False) -> str:
    """CTE with the embeddings m0, m1, ...: one relation for each query edge, joined one after the other."""
    n = q.size
    if not q.edges:
        return f"{name} as materialized (select vid as m0 from v where label = {q.labels[0]})"
    parts, chain, seen = [], "", set()
    for i, (a, b) in enumerate(joined(q)):
        parts.append(f"{name}_r{i} as materialized (select src as m{a}, dst as m{b} from arcs where sl = {q.labels[a]} and dl = {q.labels[b]})")
        shared = ", ".join(f"m{u}" for u in (a, b) if u in seen)
        chain += f" join {name}_r{i} using ({shared})" if seen else f"{name}_r{i}"
        seen |= {a, b}
    tests = [f"m{a} <> m{b}" for a in range(n) for b in range(a) if q.labels[a] == q.labels[b]]
    if induced:
        there = {frozenset(e) for e in q.edges}
        for a in range(n):
            for b in range(a):
                if frozenset((a, b)) not in there:
                    chain += f" left join arcs x{a}_{b} on x{a}_{b}.src = m{a} and x{a}_{b}.dst = m{b}"
                    tests.append(f"x{a}_{b}.src is null")
    where = f" where {' and '.join(tests)}" if tests else ""
    columns = ", ".join(f"m{u}" for u in range(n))
    return ",\n".join([*parts, f"{name} as materialized (select {columns} from {chain}{where})"])


def match_sql(graph: str, q: QueryGraph, select: str = "*", where: str = "", more: str = "", induced: bool = False) -> str:
    """All embeddings from the definition, by joining the edges' relations. more: further tables."""
    return f"with {graph},\n{match_ctes(q, induced=induced)}\nselect {select} from m{more}{' where ' + where if where else ''}"


def count_sql(graph: str, q: QueryGraph) -> str:
    return match_sql(graph, q, "count(*) as n")


def candidate_ctes(q: QueryGraph, filters=("label", "degree", "nlf"), two_core: int = 0) -> str:
    """c0, c1, ... (v) by label, degree, neighbour labels, neighbours' largest degree, and (two_core: rounds of dropping
    vertices with fewer than two neighbours, enough for none to be left) the 2-core."""
    labels = sorted(set(q.labels))
    sums = "".join(f", count(*) filter (dl = {x}) as n_{x}" for x in labels)
    parts = [f"near as materialized (select src as vid, count(*) as d{sums} from arcs group by src)"]
    columns, joins = "", ""
    if "mnd" in filters:
        parts.append("mx as materialized (select a.src as vid, max(t.d) as m from arcs a join near t on t.vid = a.dst group by 1)")
        columns, joins = ", coalesce(mx.m, 0) as m", " left join mx on mx.vid = v.vid"
    if two_core:
        parts.append("peel0 as (select src, dst from arcs)")
        for k in range(two_core):
            parts.append(f"keep{k} as materialized (select src as vid from peel{k} group by src having count(*) >= 2)")
            parts.append(f"peel{k + 1} as materialized (select p.src, p.dst from peel{k} p join keep{k} a on a.vid = p.src join keep{k} b on b.vid = p.dst)")
        parts.append(f"core as materialized (select distinct src as vid from peel{two_core})")
        columns += ", case when core.vid is null then 1 else 2 end as core"
        joins += " left join core on core.vid = v.vid"
    counts = "".join(f", coalesce(t.n_{x}, 0) as n_{x}" for x in labels)
    parts.append(f"profile as materialized (select v.vid, v.label, coalesce(t.d, 0) as d{counts}{columns} from v left join near t on t.vid = v.vid{joins})")
    for u in range(q.size):
        tests = [f"label = {q.labels[u]}"]
        if "degree" in filters:
            tests.append(f"d >= {q.degree(u)}")
        if "nlf" in filters:
            tests += [f"n_{x} >= {k}" for x, k in q.label_needs(u).items()]
        if "mnd" in filters:
            tests.append(f"m >= {max(q.degree(w) for w in q.neighbours[u])}")
        if two_core and q.cores[u] >= 2:
            tests.append("core >= 2")
        parts.append(f"c{u} as materialized (select vid as v from profile where {' and '.join(tests)})")
    return ",\n".join(parts)


def index_ctes(plan: Plan, refine: str, rounds: int = 6) -> tuple[str, dict[int, str]]:
    """CTEs of the passes, and the name of each vertex's final set. "fixpoint": so many rounds, enough for no change."""
    q, seq = plan.query, plan.tree.sequence
    name = {u: f"c{u}" for u in range(q.size)}
    parts = []

    def prune(u: int, others: list[int], tag: str) -> None:
        if others:
            seen = [f"v in (select a.src from arcs a join {name[w]} o on o.v = a.dst where a.sl = {q.labels[u]} and a.dl = {q.labels[w]})" for w in others]
            parts.append(f"{tag}{u} as materialized (select v from {name[u]} where {' and '.join(seen)})")
            name[u] = f"{tag}{u}"

    for k in range({"none": 0, "fixpoint": rounds}.get(refine, 1)):
        for i, u in enumerate(seq):
            prune(u, [w for w in seq[:i] if w in q.neighbours[u]], f"d{k}_")
        if refine != "top_down":
            for i, u in reversed(list(enumerate(seq))):
                prune(u, [w for w in seq[i + 1 :] if w in q.neighbours[u]], f"b{k}_")
    return "".join(f",\n{p}" for p in parts), name


def load_ctes(plan: Plan, name: dict[int, str]) -> str:
    """s<u> (pv, s): sums over u's candidates; l<u> (v, load)."""
    q, parts = plan.query, []
    for u in reversed(plan.tree.sequence):
        kids = plan.tree.children(u)
        for w in kids:
            pair = f"a.sl = {q.labels[u]} and a.dl = {q.labels[w]}"
            parts.append(f"s{w} as materialized (select p.v as pv, cast(sum(c.load) as bigint) as s from arcs a join l{w} c on c.v = a.dst join {name[u]} p on p.v = a.src where {pair} group by 1)")
        product = " * ".join(["cast(1 as bigint)", *(f"s{w}.s" for w in kids)])
        joins = "".join(f" join s{w} on s{w}.pv = x.v" for w in kids)
        parts.append(f"l{u} as materialized (select x.v, {product} as load from {name[u]} x{joins})")
    return ",\n".join(parts)


def split_ctes(plan: Plan, workers: int, delta: str | int | None = None, tag: str = "") -> str:
    """p<tag>1, p<tag>2, ...: prefixes by depth, those below an unsplit parent left out; t<tag>: the total."""
    q, order = plan.query, plan.order
    heavy = f"load > {delta}" if delta is not None else f"load * {workers} > greatest((select total from t{tag}), {workers})"
    parts = [f"t{tag} as materialized (select coalesce(cast(sum(load) as bigint), 0) as total from l{order[0]})", f"p{tag}1 as materialized (select v as m{order[0]}, load from l{order[0]})"]
    for k in range(1, q.size):
        u, done = order[k], order[: k + 1]
        par = plan.tree.parent[u]
        tests = [f"p.m{w} <> x.v" for w in order[:k] if q.labels[w] == q.labels[u]]
        closing = "".join(f" join arcs b{w} on b{w}.src = p.m{w} and b{w}.dst = x.v" for w in plan.back(u))
        factors, joins = ["cast(1 as bigint)"], ""
        for a in done:
            for w in plan.tree.children(a):
                if w not in done:
                    here = "x.v" if a == u else f"p.m{a}"
                    joins += f" join s{w} on s{w}.pv = {here}"
                    factors.append(f"s{w}.s")
        cols = ", ".join(f"p.m{w}" for w in order[:k])
        where = f" where a.sl = {q.labels[par]} and a.dl = {q.labels[u]}" + "".join(f" and {t}" for t in tests)
        parts.append(f"h{tag}{k} as materialized (select * from p{tag}{k} where {heavy})")
        parts.append(f"p{tag}{k + 1} as materialized (select {cols}, x.v as m{u}, {' * '.join(factors)} as load from h{tag}{k} p join arcs a on a.src = p.m{par} join l{u} x on x.v = a.dst{closing}{joins}{where})")
    return ",\n".join(parts)


def light_sql(plan: Plan, workers: int, delta: str | int | None = None, tag: str = "") -> str:
    """depth, m0, m1, ..., load of the prefixes that are put out."""
    q, order = plan.query, plan.order
    light = f"load <= {delta}" if delta is not None else f"load * {workers} <= greatest((select total from t{tag}), {workers})"
    out = []
    for k in range(1, q.size + 1):
        cols = ", ".join(f"m{u}" if u in order[:k] else f"cast(null as bigint) as m{u}" for u in range(q.size))
        out.append(f"select {k} as depth, {cols}, load from p{tag}{k}" + ("" if k == q.size else f" where {light}"))
    return " union all ".join(out)


def dealt_ctes(light: str, size: int, workers: int, tag: str = "", head: int | None = None) -> str:
    """o<tag>: light_sql()'s rows numbered (k from 1) by descending load, then images; g<tag> (k, worker): each of them (the
    first head, if given) to the worker with the least so far, the lowest of equals. Needs WITH RECURSIVE."""
    key = ", ".join(f"coalesce(m{u}, -1)" for u in range(size))
    zero = f"list_transform(range({workers}), lambda x: cast(0 as bigint))"
    added = f"list_transform(range({workers}), lambda i: case when i = g.worker then g.sums[i + 1] + g.load else g.sums[i + 1] end)"
    last = "" if head is None else f" where o.k <= {head}"
    return f"""o{tag} as materialized (select *, row_number() over (order by load desc, {key}) as k from ({light})),
g{tag} as (select cast(0 as bigint) as k, {zero} as sums, 0 as worker, cast(0 as bigint) as load
union all select o.k, n.sums, cast(list_position(n.sums, list_min(n.sums)) - 1 as integer) as worker, cast(o.load as bigint) as load
from (select g.k, {added} as sums from g{tag} g) n join o{tag} o on o.k = n.k + 1{last})"""
