"""DuckDB SQL for the queries: graph derivations, and loops unrolled into chains of materialised CTEs."""

from __future__ import annotations

_MIX = "(({id} * 2654435761 + {add}) % 2147483647)"


def _both(sql: str) -> str:
    return f"select src, dst, max(ew) as ew from (select src, dst, ew from ({sql}) union all select dst, src, ew from ({sql})) group by src, dst"


_PS = "select l_partkey * 2 as src, l_suppkey * 2 + 1 as dst, cast(sum(l_quantity) as bigint) as ew from lineitem group by 1, 2"
_CS = "select o_custkey * 2 as src, l_suppkey * 2 + 1 as dst, count(*) as ew from orders join lineitem on o_orderkey = l_orderkey group by 1, 2"
_KEYS = "select event_id, ts, user_id, cast(json_extract_string(props, '$.k') as bigint) as k from events"
_KT = f"select k as src, nk as dst, count(*) as ew from (select k, lead(k) over (partition by user_id order by ts, event_id) as nk from ({_KEYS})) where k is not null and nk is not null group by 1, 2"
_UK = f"select user_id * 2 + 1 as src, k * 2 as dst, count(*) as ew from ({_KEYS}) where k is not null group by 1, 2"
_LINES = "select distinct doc_id, line from (select doc_id, trim(unnest(string_split(text, chr(10))), ' ') as line from documents) where length(line) >= 40"
_COS = "list_cosine_similarity(cast(a.embedding as double[]), cast(b.embedding as double[]))"
_HREF = "select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as href from pages"
_TURN = "select distinct conv_id, turn, conv_id * 1000 + turn as id from conversations"


def _arc(frm: str, a: str, ka: int, b: str, kb: int) -> str:
    return f"select distinct cast({a} as bigint) * 8 + {ka} as src, cast({b} as bigint) * 8 + {kb} as dst, cast(1 as bigint) as ew from {frm}"


EDGES = {
    "part_supplier": _both(_PS),
    "cust_supplier": _both(_CS),
    "nation_flow": "select cast(c_nationkey as bigint) as src, cast(s_nationkey as bigint) as dst, count(*) as ew from orders join lineitem on o_orderkey = l_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2",
    "copart": "with l as (select distinct l_orderkey, l_partkey from lineitem) select a.l_partkey as src, b.l_partkey as dst, count(*) as ew from l a join l b using (l_orderkey) where a.l_partkey <> b.l_partkey group by 1, 2",
    "key_transition": _KT,
    "user_key": _UK,
    "user_key_flow": f"{_UK} union all select src * 2, dst * 2, ew from ({_KT})",
    "order_chain": "select o_orderkey as src, nk as dst, cast(1 as bigint) as ew from (select o_orderkey, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) as nk from orders) where nk is not null",
    "schema_hierarchy": " union all ".join([
        _arc("nation", "n_regionkey", 0, "n_nationkey", 1), _arc("customer", "c_nationkey", 1, "c_custkey", 2), _arc("supplier", "s_nationkey", 1, "s_suppkey", 3),
        _arc("orders", "o_custkey", 2, "o_orderkey", 4), _arc("orders join lineitem on o_orderkey = l_orderkey", "l_orderkey", 4, "l_partkey", 5), _arc("lineitem", "l_suppkey", 3, "l_partkey", 5),
    ]),
    "doc_line": f"with l as ({_LINES}) select a.doc_id as src, b.doc_id as dst, count(*) as ew from l a join l b using (line) where a.doc_id <> b.doc_id group by 1, 2",
    "embed_knn": _both(f"select src, dst, cast(1 as bigint) as ew from (select a.vec_id as src, b.vec_id as dst, row_number() over (partition by a.vec_id order by {_COS} desc, b.vec_id) as r from embeddings a join embeddings b on a.vec_id <> b.vec_id) where r <= 8"),
    "page_link": f"with h as ({_HREF}), n as (select href, dense_rank() over (order by href) as r from (select distinct href from h)) select page_id * 2 as src, r * 2 + 1 as dst, count(*) as ew from h join n using (href) group by 1, 2",
    "turn_chain": f"select id as src, nx as dst, cast(1 as bigint) as ew from (select id, lead(id) over (partition by conv_id order by turn) as nx from ({_TURN})) where nx is not null",
}
#: Place of an order in the chain of its customer.
CHAIN = "select o_orderkey as id, cast(row_number() over (partition by o_custkey order by o_orderdate, o_orderkey) - 1 as integer) as level from orders"
NODES = {
    "nation_flow": "select cast(n_nationkey as bigint) as id from nation",
    "order_chain": "select o_orderkey as id from orders",
    "turn_chain": f"select id from ({_TURN})",
}


def start(name: str) -> str:
    """CTEs e (edges) and n (nodes) of a named graph, or of the edges that a query gives."""
    nodes = NODES.get(name, "select src as id from e union select dst from e")
    return f"with recursive e as materialized ({EDGES.get(name, name)}), n as materialized ({nodes})"


def fold(name: str, init: str, expr: str, agg: str, rounds: int, out: str, both: bool = False, back: bool = False) -> str:
    """Unrolled: v becomes agg over its own value and those sent along e, both ways, or against it."""
    arcs = "select src, dst, ew from e union all select dst, src, ew from e" if both else "select dst as src, src as dst, ew from e" if back else "select src, dst, ew from e"
    ctes = [f"a as materialized ({arcs})", f"v0 as materialized ({init})"]
    for k in range(1, rounds + 1):
        p = f"v{k - 1}"
        ctes.append(f"v{k} as materialized (select id, {agg}(vw) as vw from (select id, vw from {p} union all select a.dst, {expr.format(v=p)} from a join {p} on a.src = {p}.id) group by id)")
    return f"{start(name)}, {', '.join(ctes)} {out.format(v=f'v{rounds}')}"


def levels(name: str, source: str, rounds: int) -> str:
    """First round that reaches each node."""
    ctes = [f"v0 as materialized (select id, 0 as level from n where {source})"]
    for k in range(1, rounds + 1):
        p = f"v{k - 1}"
        ctes.append(f"v{k} as materialized (select id, min(level) as level from (select id, level from {p} union all select e.dst, {k} from e join {p} on e.src = {p}.id where {p}.level = {k - 1}) group by id)")
    return f"{start(name)}, {', '.join(ctes)} select id, 1 as visited, level from v{rounds}"


def pagerank(name: str, mode: str = "teleport", init: str = "1.0 / (select count(*) from n)", iters: int = 15, c: float = 0.85, out: str | None = None, weighted: bool = False, dangling: bool = False) -> str:
    base = f"{1 - c!r} / (select count(*) from n)".replace(repr(1 - c), f"(1 - {c})")
    total, part = ("sum(ew)", "ew::double / deg") if weighted else ("count(*)", "1.0::double / deg")
    ctes = [f"d as (select src, {total} as deg from e group by src)", f"w as materialized (select e.src, e.dst, {part} as ew from e join d using (src))", f"v0 as materialized (select id, cast({init} as double) as vw from n)"]
    for k in range(1, iters + 1):
        p = f"v{k - 1}"
        sent = f"select w.dst as id, {c} * sum(w.ew * {p}.vw) + cast({base} as double) as vw from w join {p} on w.src = {p}.id group by w.dst"
        body = {
            "teleport": f"select n.id, coalesce(s.vw, cast({base} as double)) as vw from n left join ({sent}) s on n.id = s.id",
            "keep": f"select {p}.id, coalesce(s.vw, {p}.vw) as vw from {p} left join ({sent}) s on {p}.id = s.id",
            "drop": sent,
        }[mode]
        if dangling:
            body = f"select id, vw + {c} * (select coalesce(sum(vw), 0) from {p} where id not in (select src from e)) / (select count(*) from n) as vw from ({body})"
        ctes.append(f"v{k} as materialized ({body})")
    return f"{start(name)}, {', '.join(ctes)} " + (out or f"select id, round(vw, 6) as rank from v{iters}").replace("{v}", f"v{iters}")


def restart(name: str, seeds: str, iters: int = 15, c: float = 0.85) -> str:
    ctes = ["d as (select src, count(*) as deg from e group by src)", "w as materialized (select e.src, e.dst, 1.0::double / deg as ew from e join d using (src))", f"p as materialized (select n.id, coalesce(s.vw, 0.0::double) as vw from n left join ({seeds}) s on n.id = s.id)", "v0 as (select id, vw from p)"]
    for k in range(1, iters + 1):
        q = f"v{k - 1}"
        ctes.append(f"v{k} as materialized (select p.id, {c} * coalesce(s.vw, 0.0::double) + (1 - {c}) * p.vw as vw from p left join (select w.dst as id, sum(w.ew * {q}.vw) as vw from w join {q} on w.src = {q}.id group by w.dst) s on p.id = s.id)")
    return f"{start(name)}, {', '.join(ctes)} select id, round(vw, 6) as rank from v{iters}"


def hits(name: str, printed: bool, missing: str, iters: int = 15, norm: str = "l2") -> str:
    size = (lambda x: f"sqrt(sum({x} * {x}))") if norm == "l2" else (lambda x: f"sum(abs({x}))")
    src, dst = ("dst", "src") if printed else ("src", "dst")
    ctes = ["h0 as (select id, 1.0::double as hub, 1.0::double as authority from n)"]
    for k in range(1, iters + 1):
        p = f"h{k - 1}"
        ctes.append(f"a{k} as materialized (select e.{dst} as id, sum({p}.hub) as authority from e join {p} on e.{src} = {p}.id group by 1)")
        ctes.append(f"b{k} as materialized (select e.{src} as id, sum(a{k}.authority) as hub from e join a{k} on e.{dst} = a{k}.id group by 1)")
        met = f"select b{k}.id, hub, authority from b{k} join a{k} using (id)" if missing == "drop" else f"select n.id, coalesce(hub, 0.0::double) as hub, coalesce(authority, 0.0::double) as authority from n left join b{k} on n.id = b{k}.id left join a{k} on n.id = a{k}.id"
        ctes.append(f"m{k} as materialized ({met})")
        ctes.append(f"h{k} as materialized (select id, hub / (select {size('hub')} from m{k}) as hub, authority / (select {size('authority')} from m{k}) as authority from m{k})")
    return f"{start(name)}, {', '.join(ctes)} select id, round(hub, 6) as hub, round(authority, 6) as authority from h{iters}"


def simrank(name: str, decay: float = 0.8, iters: int = 3, out: str | None = None) -> str:
    ctes = ["d as (select dst, count(*) as deg from e group by dst)", "w as materialized (select e.dst as src, e.src as dst, 1.0::double / deg as ew from e join d using (dst))", "k0 as (select id as src, id as dst, 1.0::double as ew from n)"]
    for k in range(1, iters + 1):
        ctes.append(f"x{k} as materialized (select w.src, y.dst, sum(w.ew * y.ew) as ew from w join k{k - 1} y on w.dst = y.src group by 1, 2)")
        ctes.append(f"z{k} as materialized (select x.src, w.src as dst, {decay} * sum(x.ew * w.ew) as ew from x{k} x join w on x.dst = w.dst group by 1, 2)")
        ctes.append(f"k{k} as materialized (select src, dst, max(ew) as ew from (select * from z{k} union all select * from k0) group by 1, 2)")
    return f"{start(name)}, {', '.join(ctes)} " + (out or "select src, dst, round(ew, 6) as score from {k}").replace("{k}", f"k{iters}")


def squaring(name: str, rounds: int) -> str:
    ctes = ["d0 as materialized (select src, dst, min(ew) as ew from (select src, dst, ew from e union all select id, id, 0 from n) group by 1, 2)"]
    for k in range(1, rounds + 1):
        p = f"d{k - 1}"
        ctes.append(f"d{k} as materialized (select a.src, b.dst, min(a.ew + b.ew) as ew from {p} a join {p} b on a.dst = b.src group by 1, 2)")
    return f"{start(name)}, {', '.join(ctes)} select src, dst, ew as dist from d{rounds}"


def majority(name: str, labels: str, iters: int) -> str:
    ctes = [f"v0 as materialized ({labels})"]
    for k in range(1, iters + 1):
        p = f"v{k - 1}"
        votes = f"select e.dst as id, {p}.label, count(*) as n from e join {p} on e.src = {p}.id group by 1, 2"
        best = f"select id, label from (select id, label, row_number() over (partition by id order by n desc, label) as r from ({votes})) where r = 1"
        ctes.append(f"v{k} as materialized (select {p}.id, coalesce(b.label, {p}.label) as label from {p} left join ({best}) b on {p}.id = b.id)")
    return f"{start(name)}, {', '.join(ctes)} select id, label from v{iters}"


def independent(name: str, seed: int, rounds: int, order: str = "<", out: str | None = None) -> str:
    ctes = ["a0 as materialized (select distinct * from (select src, dst from e union all select dst, src from e) where src <> dst)", "l0 as materialized (select id from n)"]
    for k in range(1, rounds + 1):
        p, mix = k - 1, lambda x: _MIX.format(id=x, add=k * 40503 + seed)  # noqa: B023
        better = f"select 1 from a{p} where a{p}.dst = l{p}.id and ({mix('a%d.src' % p)} {order} {mix('l%d.id' % p)} or ({mix('a%d.src' % p)} = {mix('l%d.id' % p)} and a{p}.src < l{p}.id))"
        ctes.append(f"w{k} as materialized (select id from l{p} where not exists ({better}))")
        ctes.append(f"g{k} as materialized (select id from w{k} union select dst from a{p} join w{k} on src = id)")
        ctes.append(f"l{k} as materialized (select id from l{p} where id not in (select id from g{k}))")
        ctes.append(f"a{k} as materialized (select src, dst from a{p} where src not in (select id from g{k}) and dst not in (select id from g{k}))")
    every = " union all ".join(f"select id, {k} as round from w{k}" for k in range(1, rounds + 1))
    return f"{start(name)}, {', '.join(ctes)} " + (out.replace("{every}", every) if out else every)


def matching_edges(name: str, rounds: int) -> str:
    """Each node prefers its heaviest edge; ties go to the smaller ends."""
    ctes = ["a0 as materialized (select src, dst, max(ew) as w from (select src, dst, ew from e union all select dst, src, ew from e) where src <> dst group by 1, 2)"]
    for k in range(1, rounds + 1):
        p = k - 1
        ctes.append(f"b{k} as materialized (select src, dst from (select src, dst, row_number() over (partition by src order by w desc, least(src, dst), greatest(src, dst)) as r from a{p}) where r = 1)")
        ctes.append(f"m{k} as materialized (select x.src as a, x.dst as b from b{k} x join b{k} y on x.src = y.dst and x.dst = y.src where x.src < x.dst)")
        ctes.append(f"g{k} as (select a as id from m{k} union all select b from m{k})")
        ctes.append(f"a{k} as materialized (select src, dst, w from a{p} where src not in (select id from g{k}) and dst not in (select id from g{k}))")
    out = " union all ".join(f"select a, b, {k} as round from m{k}" for k in range(1, rounds + 1))
    return f"{start(name)}, {', '.join(ctes)} {out}"


def matching(name: str, weight: str, rounds: int) -> str:
    ctes = ["a0 as materialized (select distinct * from (select src, dst from e union all select dst, src from e) where src <> dst)", f"w as materialized (select id, {weight} as vw from n)"]
    for k in range(1, rounds + 1):
        p = k - 1
        ctes.append(f"b{k} as materialized (select src, dst from (select src, dst, row_number() over (partition by src order by vw desc, dst) as r from a{p} join w on dst = id) where r = 1)")
        ctes.append(f"m{k} as materialized (select x.src as a, x.dst as b from b{k} x join b{k} y on x.src = y.dst and x.dst = y.src where x.src < x.dst)")
        ctes.append(f"g{k} as (select a as id from m{k} union all select b from m{k})")
        ctes.append(f"a{k} as materialized (select src, dst from a{p} where src not in (select id from g{k}) and dst not in (select id from g{k}))")
    out = " union all ".join(f"select a, b, {k} as round from m{k}" for k in range(1, rounds + 1))
    return f"{start(name)}, {', '.join(ctes)} {out}"


def core(name: str, k: int, strict: bool, rounds: int, total: bool = False, out: str | None = None) -> str:
    """Peeling; the degree is that of outgoing arcs, or of both kinds."""
    ctes, op = ["c0 as materialized (select distinct src, dst from e)"], ">" if strict else ">="
    for r in range(1, rounds + 1):
        p = r - 1
        ends = f"(select src as id from c{p} union all select dst from c{p})" if total else f"(select src as id from c{p})"
        ctes.append(f"k{r} as materialized (select id from {ends} group by id having count(*) {op} {k})")
        ctes.append(f"c{r} as materialized (select src, dst from c{p} where src in (select id from k{r}) and dst in (select id from k{r}))")
    return f"{start(name)}, {', '.join(ctes)} " + (out or f"select src, dst from c{rounds}")


def core_numbers(name: str, rounds: int, both: bool = False) -> str:
    """Core numbers as the limit of h-indices: a node's value is the largest h such that h neighbours have h or more."""
    first = "select src, dst from e union select dst, src from e" if both else "select distinct src, dst from e"
    ctes = [f"a as materialized ({first})", "v0 as materialized (select src as id, count(*) as core from a group by 1)"]
    for k in range(1, rounds + 1):
        ranked = f"select a.src, v.core, row_number() over (partition by a.src order by v.core desc) as r from a join v{k - 1} v on a.dst = v.id"
        ctes.append(f"v{k} as materialized (select src as id, max(least(core, r)) as core from ({ranked}) group by 1)")
    every = f"select n.id, coalesce(core, 0) as core from n left join v{rounds} v on n.id = v.id"
    return f"{start(name)}, {', '.join(ctes)} select cast(core as integer) as core, count(*) as n from ({every}) group by 1"


def topo(name: str, rounds: int) -> str:
    """Levels of what can be ordered: a round sorts the nodes all of whose predecessors are sorted."""
    ctes = ["l0 as materialized (select id, 0 as level from n where id not in (select dst from e))"]
    for k in range(1, rounds + 1):
        p = f"l{k - 1}"
        ctes.append(f"o{k} as (select distinct dst as id from e where src not in (select id from {p}))")
        ctes.append(f"l{k} as materialized (select * from {p} union all select id, {k} from n where id not in (select id from {p}) and id not in (select id from o{k}) and exists (select 1 from {p} where level = {k - 1}))")
    return f"{start(name)}, {', '.join(ctes)} select id, level from l{rounds}"


def bisimulation(name: str, labels: str, rounds: int) -> str:
    """Blocks named by their smallest member, refined by the blocks that arcs lead to."""
    ctes = [f"b0 as materialized (select id, min(id) over (partition by label) as block from ({labels}))", "d as materialized (select distinct src, dst from e)"]
    for k in range(1, rounds + 1):
        p = f"b{k - 1}"
        ctes.append(f"t{k} as (select d.src as id, list_sort(list(distinct {p}.block)) as ends from d join {p} on d.dst = {p}.id group by 1)")
        ctes.append(f"b{k} as materialized (select {p}.id, min({p}.id) over (partition by {p}.block, t.ends) as block from {p} left join t{k} t on {p}.id = t.id)")
    return f"{start(name)}, {', '.join(ctes)} select id, block from b{rounds}"


def markov(name: str, r: float, prune: float, iters: int) -> str:
    """Expansion, inflation, pruning, always with stochastic columns."""
    ctes = [
        "f as (select src, dst, max(ew) as ew from (select src, dst, cast(ew as double) as ew from e union all select id, id, 1.0::double from n) group by 1, 2)",
        "m0 as materialized (select src, dst, ew / sum(ew) over (partition by dst) as ew from f)",
    ]
    for k in range(1, iters + 1):
        p = f"m{k - 1}"
        ctes.append(f"w{k} as materialized (select a.src, b.dst, sum(a.ew * b.ew) as ew from {p} a join {p} b on a.dst = b.src group by 1, 2)")
        ctes.append(f"s{k} as materialized (select src, dst, pow(ew, {r}) / sum(pow(ew, {r})) over (partition by dst) as ew from w{k})")
        ctes.append(f"m{k} as materialized (select src, dst, ew / sum(ew) over (partition by dst) as ew from s{k} where ew >= {prune})")
    return f"{start(name)}, {', '.join(ctes)} select dst as id, src as cluster from (select *, row_number() over (partition by dst order by round(ew, 9) desc, src) as turn from m{iters}) where turn = 1"


def truss(name: str, k: int, rounds: int) -> str:
    ctes = ["t0 as materialized (select distinct least(src, dst) as a, greatest(src, dst) as b from e where src <> dst)"]
    for r in range(1, rounds + 1):
        p = f"t{r - 1}"
        ctes.append(f"x{r} as materialized (select p.a, p.b, q.b as c from {p} p join {p} q on p.b = q.a join {p} s on s.a = p.a and s.b = q.b)")
        ctes.append(f"t{r} as materialized (select a, b from (select a, b from x{r} union all select a, c from x{r} union all select b, c from x{r}) group by a, b having count(*) >= {k - 2})")
    return f"{start(name)}, {', '.join(ctes)} select a as src, b as dst from t{rounds}"


def closure(name: str) -> str:
    return f"{start(name)}, r as (select src, dst from e union select r.src, e.dst from r join e on r.dst = e.src) select src, dst from r"


def growth(name: str, rounds: int) -> str:
    """Exact distances by growing neighbourhoods."""
    ctes = ["f0 as materialized (select id as src, id as dst from n)", "p0 as materialized (select *, 0 as d from f0)"]
    for k in range(1, rounds + 1):
        q = k - 1
        ctes.append(f"f{k} as materialized (select distinct f.src, e.dst from f{q} f join e on f.dst = e.src where not exists (select 1 from p{q} p where p.src = f.src and p.dst = e.dst))")
        ctes.append(f"p{k} as materialized (select * from p{q} union all select *, {k} from f{k})")
    return (
        f"{start(name)}, {', '.join(ctes)}, c as (select d, sum(count(*)) over (order by d) as c, sum(count(*)) over () as t from p{rounds} group by d) "
        "select max(d) as diameter, min(case when c >= 0.9 * t then d end) as effective_diameter_90, cast(max(t) as bigint) as pairs from c"
    )
