"""SQL of its own for each query, for an engine that shares nothing with ours.

Iterations are unrolled or recursive; doubles are rounded where the queries round them.
"""

from __future__ import annotations

# --- fixtures -------------------------------------------------------------------------

_CO = """lp as (select distinct l_orderkey, l_partkey from lineitem),
co as (select a.l_partkey as src, b.l_partkey as dst, count(*) as w
       from lp a join lp b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey
       group by all having count(*) >= {min_w})"""
_CO1, _CO2 = _CO.format(min_w=1), _CO.format(min_w=2)
_SYM = _CO2 + """,
sym as (select src, dst from co union select dst, src from co),
vs as (select distinct src as id from sym),
hub as (select src as id from sym group by src order by count(*) desc, src limit 1)"""
_HAND = """ho as (
  select distinct src, dst from (
    select user_id as src, lead(user_id) over (partition by event_type order by ts, event_id) as dst from events)
  where dst is not null and src <> dst)"""
_TRADE = """tr as (
  select s_nationkey as src, c_nationkey as dst, count(*) as w
  from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey
       join supplier on l_suppkey = s_suppkey group by all)"""
_LINKS = """lk as (
  select distinct 'page:' || page_id as src, h as dst
  from (select page_id, unnest(regexp_extract_all(html::varchar, 'href="([^"]*)"', 1)) as h from pages))"""
_RATE = """r0 as (
  select o_custkey as u, l_partkey as v, avg(l_quantity) / 10 as r
  from orders join lineitem on o_orderkey = l_orderkey group by all),
rt as (
  select * from r0 where u in (select u from r0 group by u having count(*) >= 5)
                     and v in (select v from r0 group by v having count(*) >= 5))"""


def _draw(eid: str, level: int) -> str:
    return f"('0x' || substr(md5({eid} || ':42:{level // 8}'), {4 * (level % 8) + 1}, 4))::int"


def _rmat(scale: int, a: float, b: float, c: float) -> str:
    draws = ", ".join(f"{_draw('eid', l)} as d{l}" for l in range(scale))
    ab, abc = a + b, a + b + c
    src = " + ".join(f"case when d{l} >= {ab} * 65536 then {1 << l} else 0 end" for l in range(scale))
    dst = " + ".join(
        f"case when (d{l} >= {a} * 65536 and d{l} < {ab} * 65536) or d{l} >= {abc} * 65536 then {1 << l} else 0 end"
        for l in range(scale)
    )
    return f"""draws as (select eid, {draws} from (select unnest(range({16 << scale})) as eid)),
rm as (select eid, ({src})::bigint as src, ({dst})::bigint as dst from draws)"""


def _drawn(a: float, b: float, c: float) -> str:
    """A draw for each order, at the least scale of 16 draws an id that holds them all."""
    ab, abc = a + b, a + b + c
    bits = lambda on: f"coalesce(list_sum([case when {on} then 1::bigint << (l - 1) else 0 end for d, l in ds]), 0)::bigint"
    return f"""sc as (select min(s) as scale from (select unnest(range(1, 50)) as s) where 16 * (1::bigint << s) >= (select count(*) from orders)),
dg as (select o_orderkey as eid, scale, [md5(o_orderkey || ':42:' || k) for k in range((scale + 7) // 8)] as m from orders, sc),
draws as (select eid, [('0x' || substr(m[l // 8 + 1], 4 * (l % 8) + 1, 4))::int for l in range(scale)] as ds from dg),
rm as (select eid, {bits(f'd >= {ab} * 65536')} as src, {bits(f'(d >= {a} * 65536 and d < {ab} * 65536) or d >= {abc} * 65536')} as dst from draws)"""


# --- ranks ----------------------------------------------------------------------------


def _rank(prefix: str, edges: str, steps: int, share: str = "1.0 / d.n", degree: str = "count(*)", base: str = "0.3::double", weight: str = "", vertices: str = "", key: str = "id", digits: int = 6, last: str | None = None, extra: str = "") -> str:
    """Unrolled steps over the edges of the CTE ``edges``."""
    vs = vertices or f"select src as id from {edges} union select dst from {edges}"
    parts = [f"with {prefix}", f"v as ({vs})", f"d as (select src, {degree} as n from {edges} group by src)", "s0 as (select id, 1.0::double as x from v)"]
    for t in range(steps):
        parts.append(
            f"s{t + 1} as (select v.id, {base} + 0.7::double * (coalesce(f.m, 0){extra.format(s=f's{t}')}) as x from v left join "
            f"(select e.dst as id, sum(s.x * {share}) as m from {edges} e join s{t} s on s.id = e.src join d on d.src = e.src group by e.dst) f on v.id = f.id)"
        )
    tail = last or f"select id as {key}, round(x, {digits}) as rank from s{steps}"
    return ",\n".join(parts) + "\n" + tail


def _ranks() -> dict[str, str]:
    out = {}
    plain = _rank(_HAND, "ho", 5)
    for f in ("push", "pull", "vertex", "spmv", "rules", "worklist", "uncombined", "2d", "hubs"):
        out[f"pagerank_{f}"] = plain
    out["pagerank_async"] = _rank(_HAND, "ho", 40, digits=3)
    out["pagerank_converged"] = _rank(_HAND, "ho", 15, digits=4)
    out["pagerank_topk"] = _rank(_HAND, "ho", 5, last="select id, rank, row_number() over (order by rank desc, id) as position from (select id, round(x, 6) as rank from s5) order by rank desc, id limit 10")
    out["pagerank_sinks"] = _rank(_LINKS, "lk", 3, key="key")
    out["pagerank_spread"] = _rank(_LINKS, "lk", 2, key="key", extra=" + (select coalesce(sum(x), 0) from {s} where id not in (select src from lk)) / (select count(*) from v)")
    out["pagerank_loops"] = _rank(_TRADE, "tr", 3)
    out["pagerank_weighted"] = _rank(_TRADE, "tr", 3, share="e.w / d.n", degree="sum(w)::double")
    out["pagerank_personal"] = _rank(_TRADE, "tr", 3, base="case when v.id in (0, 7) then 0.3::double * (select count(*) from v) / 2 else 0 end")
    out["pagerank_rmat"] = _rank(_rmat(8, 0.57, 0.19, 0.19) + ", e8 as (select distinct src, dst from rm where src <> dst)", "e8", 3)
    return out


# --- hops -----------------------------------------------------------------------------


def _levels_unrolled(prefix: str, edges: str, start: str, vertices: str, depth: int, tail: str) -> str:
    parts = [f"with {prefix}", f"l0 as (select id, 0 as dist from ({start}))", "a0 as (select * from l0)"]
    for t in range(1, depth + 1):
        parts.append(f"l{t} as (select distinct e.dst as id, {t} as dist from l{t - 1} join {edges} e on e.src = l{t - 1}.id where e.dst not in (select id from a{t - 1}))")
        parts.append(f"a{t} as materialized (select * from a{t - 1} union all select * from l{t})")
    parts.append(f"res as (select v.id, a.dist::int as dist from ({vertices}) v left join a{depth} a on v.id = a.id)")
    return ",\n".join(parts) + "\n" + tail


def _bfs() -> dict[str, str]:
    out = {}
    plain = _levels_unrolled(_SYM, "sym", "select id from hub", "select id from vs", 12, "select id, dist from res")
    for f in ("relax", "frontier", "vertex", "spmv", "rules", "worklist", "bitmap", "coded", "auto", "2d", "hubs"):
        out[f"bfs_{f}"] = plain
    out["bfs_parents"] = plain.replace("select id, dist from res", "select r.id, r.dist, min(p.id) as parent from res r left join (sym join res p on p.id = sym.src) on sym.dst = r.id and p.dist + 1 = r.dist group by r.id, r.dist")
    out["bfs_multi"] = _levels_unrolled(_SYM, "sym", "select id from vs where id in (1, 2, 3)", "select id from vs", 14, "select id, dist from res")
    one = lambda root, cte: _levels_unrolled(_SYM, "sym", f"select id from vs where id = {root}", "select id from vs", 16, f"select {root}::bigint as root, id, dist from res where dist is not null")
    out["bfs_many"] = f"select * from ({one(1, 'a')}) union all select * from ({one(2, 'b')})"
    pur = """pu as (select distinct o_custkey * 2 as c, l_partkey * 2 + 1 as p from orders join lineitem on o_orderkey = l_orderkey),
pe as (select c as src, p as dst from pu union all select p, c from pu)"""
    out["bfs_bipartite"] = _levels_unrolled(pur, "pe", "select 0::bigint as id", "select distinct src as id from pe", 6, "select case when id % 2 = 0 then 'c' else 'p' end as kind, id // 2 as id, dist from res")
    near = """em as (select vec_id, embedding::double[] as x from embeddings),
cs as (select a.vec_id as src, b.vec_id as dst, round(list_cosine_similarity(a.x, b.x), 9) as c from em a join em b on a.vec_id <> b.vec_id),
nn as (select src, dst from (select *, row_number() over (partition by src order by c desc, dst) as r from cs) where r <= 5),
ne as (select src, dst from nn union select dst, src from nn)"""
    out["bfs_levels"] = _levels_unrolled(near, "ne", "select 0::bigint as id", "select vec_id as id from em", 9, "select dist, count(*) as n from res group by dist")
    rm = _rmat(8, 0.57, 0.19, 0.19) + """,
ru as (select src, dst from rm where src <> dst union select dst, src from rm where src <> dst)"""
    out["bfs_rmat"] = _levels_unrolled(rm, "ru", "select src as id from ru group by src order by count(*) desc, src limit 1", "select distinct src as id from ru", 8, "select dist, count(*) as n from res group by dist")
    out["bfs_broken_edges"] = plain.replace("select id, dist from res", "select count(*) as n_edges, count(*) filter (where abs(a.dist - b.dist) > 1 or (a.dist is null) <> (b.dist is null)) as n_broken from sym join res a on a.id = sym.src join res b on b.id = sym.dst")
    out["spmv_min_plus"] = f"with {_TRADE} select dst as id, min(w + case when src = 7 then 1 else 0 end) as cost from tr where src in (0, 7) group by dst"
    out["spmm_step"] = f"with {_HAND} select dst as id, src as k, count(*) as n_paths from ho where src in (0, 1) group by dst, src"
    out["spmv_step"] = f"with {_HAND} select dst as id, count(*) as n_paths from ho where src in (0, 1) group by dst"
    return out


# --- triangles ------------------------------------------------------------------------


def _triangles() -> dict[str, str]:
    out = {}
    three = "select count(*) as n_triangles from {e} a join {e} b on a.dst = b.src join {e} c on c.src = a.src and c.dst = b.dst"
    plain = f"with {_CO1} " + three.format(e="co")
    for f in ("fused", "join", "lists", "ordered", "matrix", "bitmap", "hash", "rules", "phased", "undirected", "degree_order"):
        out[f"triangles_{f}"] = plain
    out["closed_edges_nnz"] = f"with {_CO1} select count(*) as n_edges from co c where exists (select 1 from co a join co b on a.dst = b.src where a.src = c.src and b.dst = c.dst)"
    listed = f"with {_CO2}, t as (select a.src as x, a.dst as y, b.dst as z from co a join co b on a.dst = b.src join co c on c.src = a.src and c.dst = b.dst)"
    out["triangles_listed"] = listed.replace(_CO2, _CO.format(min_w=3)) + " select x, y, z from t"
    out["triangles_hubs"] = listed + " select count(*) as n_triangles from t"
    per = ", v as (select src as id from co union select dst from co), n as (select id, count(*) as n from (select unnest([x, y, z]) as id from t) group by id)"
    out["triangles_per_vertex"] = listed + per + " select v.id, coalesce(n, 0) as n_triangles from v left join n on v.id = n.id"
    deg = ", g as (select id, count(*) as d from (select src as id from co union all select dst from co) group by id)"
    out["clustering"] = listed + per + deg + " select g.id, round(case when d > 1 then 2 * coalesce(n, 0) / (d * (d - 1))::double else 0 end, 6) as coefficient from g left join n on g.id = n.id"
    out["transitivity"] = listed + deg + " select round(3 * (select count(*) from t) / sum(d * (d - 1) / 2), 6) as transitivity from g"
    rm = _rmat(10, 0.45, 0.15, 0.15) + ", ro as (select distinct least(src, dst) as src, greatest(src, dst) as dst from rm where src <> dst)"
    out["triangles_rmat"] = f"with {rm} " + three.format(e="ro")
    return out


# --- factors --------------------------------------------------------------------------


def _start(side: str, k: int) -> str:
    f = ", ".join(f"0.1::double + 0.9::double * (('0x' || substr(md5('42:{side}:' || id || ':{i}'), 1, 8))::bigint::double / 4294967296.0::double) as f{i}" for i in range(k))
    return f"select id, {f} from (select distinct {side} as id from rt)"


def _gd_steps(ratings: str, k: int, gamma: float, lam: float, epochs: int, nonneg: bool = False) -> list[str]:
    """CTEs of the factors p0, q0, p1, ... after each pass over the CTE rt of ``ratings``."""
    parts = [ratings, f"p0 as ({_start('u', k)})", f"q0 as ({_start('v', k)})"]
    for t in range(epochs):
        pq = ", ".join([f"p.f{i} as p{i}, q.f{i} as q{i}" for i in range(k)])
        dot = " + ".join(f"p.f{i} * q.f{i}" for i in range(k))
        parts.append(f"e{t} as (select u, v, r - ({dot}) as e, {pq} from rt join p{t} p on p.id = u join q{t} q on q.id = v)")
        for side, a, b in (("u", "p", "q"), ("v", "q", "p")):
            new = [f"x.f{i} + {gamma}::double * sum(e * {b}{i} - {lam}::double * {a}{i})" for i in range(k)]
            new = [f"{f'greatest(0, {n})' if nonneg else n} as f{i}" for i, n in enumerate(new)]
            parts.append(f"{a}{t + 1} as (select x.id, {', '.join(new)} from e{t} join {a}{t} x on x.id = e{t}.{side} group by x.id, {', '.join(f'x.f{i}' for i in range(k))})")
    return parts


def _gd(nonneg: bool) -> str:
    cols = ", ".join(f"round(f{i}, 4) as f{i}" for i in range(2))
    return "with " + ",\n".join(_gd_steps(_RATE, 2, 0.002, 0.05, 2, nonneg)) + f"\nselect 'u' as side, id, {cols} from p2 union all select 'v', id, {cols} from q2"


def _gd_error(k: int, t: int) -> str:
    """The error after pass ``t``."""
    dot = " + ".join(f"p.f{i} * q.f{i}" for i in range(k))
    return f"select round(sqrt(avg((r - ({dot})) * (r - ({dot})))), 4) from rt join p{t} p on p.id = u join q{t} q on q.id = v"


def _unit(*parts: str) -> str:
    return "(('0x' || substr(md5(" + " || ':' || ".join(parts) + "), 1, 8))::bigint::double / 4294967296.0::double)"


def _planted(n_users: int, n_items: int, keep: float) -> str:
    """The CTE rt of planted ratings."""
    dot = " + ".join(f"(0.5::double + {_unit(chr(39) + 'p' + chr(39), 'u', str(i))}) * (0.5::double + {_unit(chr(39) + 'q' + chr(39), 'v', str(i))})" for i in range(3))
    return f"""pg as (select i // {n_items} as u, i % {n_items} as v from (select unnest(range({n_users * n_items})) as i)),
rt as (select u, v, {dot} + (2 * {_unit("'noise'", 'u', 'v')} - 1) * 0.05::double as r from pg where {_unit("'keep'", 'u', 'v')} < {keep}::double)"""


def _sgd(ratings: str, k: int, gamma: float, decay: float, lam: float, epochs: int, blocks: int) -> str:
    """One rating after the other by recursion: run (i, p, q) has both sides' factors as one list
    each after i ratings, in the order of passes, strata and digests."""
    part = lambda c: f"(('0x' || substr(md5({c}::varchar), 1, 8))::bigint % {blocks})"
    digest = "('0x' || substr(md5(u || ':' || v || ':42:' || t), 1, 15))::bigint"
    err = "(r - (" + " + ".join(f"p[b + {i}] * q[c + {i}]" for i in range(1, k + 1)) + "))"
    new_p = ", ".join(f"p[b + {i}] + g * ({err} * q[c + {i}] - {lam}::double * p[b + {i}])" for i in range(1, k + 1))
    new_q = ", ".join(f"q[c + {i}] + g * ({err} * p[b + {i}] - {lam}::double * q[c + {i}])" for i in range(1, k + 1))
    flat = lambda side: f"(select flatten(list([{', '.join(f'f{i}' for i in range(k))}] order by id)) from ({_start(side, k)}))"
    return f"""with recursive {ratings},
us as (select u, row_number() over (order by u) as ui from (select distinct u from rt)),
vs as (select v, row_number() over (order by v) as vi from (select distinct v from rt)),
seq as materialized (
  select row_number() over (order by t, ((vb - ub) % {blocks} + {blocks}) % {blocks}, ub, o, u, v) as i, r, (ui - 1) * {k} as b, (vi - 1) * {k} as c,
         {gamma}::double * pow({decay}::double, t) as g
  from (select rt.*, t, {part('u')} as ub, {part('v')} as vb, {digest} as o from rt, (select unnest(range({epochs})) as t)) join us using (u) join vs using (v)),
run as (
  select 0::bigint as i, {flat('u')} as p, {flat('v')} as q
  union all
  select i + 1, list_concat(list_concat(p[1:b], [{new_p}]), p[b + {k} + 1:]), list_concat(list_concat(q[1:c], [{new_q}]), q[c + {k} + 1:])
  from (select run.i, p, q, seq.r, seq.b, seq.c, seq.g from run join seq on seq.i = run.i + 1))"""


def _sgd_rows(*options) -> str:
    k = options[1]
    side = lambda s, l, n: f"select '{s}' as side, {s} as id, " + ", ".join(f"round({l}[({n} - 1) * {k} + {i + 1}], 4) as f{i}" for i in range(k)) + f" from {s}s, last"  # noqa: E731, E741
    return _sgd(*options) + f",\nlast as (select p, q from run order by i desc limit 1)\n{side('u', 'p', 'ui')} union all {side('v', 'q', 'vi')}"


def _factors() -> dict[str, str]:
    out = {f"cf_{f}": _gd(False) for f in ("gd", "gd_blocks", "gd_spmv", "gd_vertex", "gd_replicated")}
    out["cf_nonneg"] = _gd(True)
    at = f"with {_RATE}, p0 as ({_start('u', 2)}), q0 as ({_start('v', 2)})"
    dot = "(p.f0 * q.f0 + p.f1 * q.f1)"
    out["cf_loss"] = f"{at} select round(sum((r - {dot}) * (r - {dot}) + 0.05 * (p.f0 * p.f0 + p.f1 * p.f1 + q.f0 * q.f0 + q.f1 * q.f1)), 4) as loss from rt join p0 p on p.id = u join q0 q on q.id = v"
    keys = "rt as (select user_id as u, (props::json ->> '$.k')::bigint as v, avg(value) as r from events group by all)"
    out["cf_rmse"] = f"with {keys}, p0 as ({_start('u', 2)}), q0 as ({_start('v', 2)}) select round(sqrt(avg((r - {dot}) * (r - {dot}))), 4) as rmse from rt join p0 p on p.id = u join q0 q on q.id = v"
    out["cf_recommend"] = f"""{at},
c as (select p.id as u, q.id as v, round({dot}, 4) as score from p0 p join q0 q on true
      where not exists (select 1 from rt where rt.u = p.id and rt.v = q.id))
select * from (select u, v, score, row_number() over (partition by u order by score desc, v) as position from c) where position <= 3"""
    out["cf_mean"] = f"with {_RATE} select round(avg(r), 6) as mean, round(stddev_pop(r), 6) as rmse from rt"
    out["cf_bias"] = f"""with {_RATE}, m as (select avg(r) as m from rt),
bu as (select u, avg(r - m) as b from rt, m group by u), bv as (select v, avg(r - m) as b from rt, m group by v)
select u, v, round(m + bu.b + bv.b, 4) as score from rt join bu using (u) join bv using (v), m"""
    out["cf_als"] = f"with {_RATE} select count(*) as n_ratings, round(stddev_pop(r), 6) as mean_rmse, true as fits from rt"
    planted = _planted(60, 40, 0.4)
    out["cf_sgd_blocks"] = _sgd_rows(planted, 3, 0.05, 1.0, 0.001, 2, 2)
    out["cf_sgd_serial"] = _sgd_rows(planted, 3, 0.05, 0.5, 0.001, 2, 1)
    out["cf_sgd_worklist"] = _sgd_rows(_planted(12, 8, 0.4), 3, 0.05, 1.0, 0.001, 1, 1)
    dot = " + ".join(f"p[(ui - 1) * 3 + {i}] * q[(vi - 1) * 3 + {i}]" for i in (1, 2, 3))
    sgd = _sgd(planted, 3, 0.1, 1.0, 0.001, 3, 2) + f""",
n as (select count(*) as n from rt)
select 'sgd' as method, (run.i // n)::int as epoch, round(sqrt(avg((r - ({dot})) * (r - ({dot})))), 4) as rmse
from run, n, rt join us using (u) join vs using (v) where run.i > 0 and run.i % n = 0 group by all"""
    gd = "with " + ",\n".join(_gd_steps(planted, 3, 0.01, 0.001, 3)) + "\n" + " union all ".join(f"select 'gd' as method, {t} as epoch, ({_gd_error(3, t)}) as rmse" for t in (1, 2, 3))
    out["cf_convergence"] = f"select * from ({sgd}) union all select * from ({gd})"
    out["cf_sweep"] = " union all ".join("select * from (with " + ",\n".join(_gd_steps(_RATE, 2, g, 0.05, 2)) + f"\nselect {g}::double as gamma0, ({_gd_error(2, 2)}) as rmse)" for g in (0.0005, 0.001, 0.002))
    return out


# --- generators and statistics --------------------------------------------------------


def _synth() -> dict[str, str]:
    s1 = _drawn(0.57, 0.19, 0.19)
    out = {"rmat_edges": f"with {s1} select eid, src, dst from rm"}
    out["rmat_undirected"] = f"with {s1} select src, dst from rm where src <> dst union select dst, src from rm where src <> dst"
    out["rmat_oriented"] = f"with {_drawn(0.45, 0.15, 0.15)} select distinct least(src, dst) as src, greatest(src, dst) as dst from rm where src <> dst"
    stars = "(('0x' || substr(md5(u || ':' || v), 1, 8))::bigint % 5 + 1)::double as r"
    out["rmat_ratings"] = f"""with {_drawn(0.4, 0.22, 0.22)},
e as (select distinct src, dst from rm),
k as (select id from (select src as id from e union all select dst from e) group by id having count(*) >= 5),
f as (select distinct src as u, dst % greatest(1, (1::bigint << scale) // 4) as v from e, sc where src in (from k) and dst in (from k))
select u, v, {stars} from f"""
    out["uniform_ratings"] = f"""with d as (select md5(eid || ':42:u') as d from (select unnest(range(5000)) as eid)),
f as (select distinct ('0x' || substr(d, 1, 8))::bigint % 300 as u, ('0x' || substr(d, 9, 8))::bigint % 200 as v from d)
select u, v, {stars} from f"""
    unit = lambda *p: "(('0x' || substr(md5(" + " || ':' || ".join(p) + "), 1, 8))::bigint::double / 4294967296.0::double)"
    dot = " + ".join(f"(0.5::double + {unit(chr(39) + 'p' + chr(39), 'u', str(i))}) * (0.5::double + {unit(chr(39) + 'q' + chr(39), 'v', str(i))})" for i in range(3))
    out["planted_ratings"] = f"""with g as (select distinct l_suppkey as u, l_partkey as v from lineitem)
select u, v, round({dot} + (2 * {unit("'noise'", 'u', 'v')} - 1) * 0.05::double, 6) as r from g where {unit("'keep'", 'u', 'v')} < 0.2::double"""
    s10 = _rmat(10, 0.57, 0.19, 0.19) + ", e as (select distinct src, dst from rm where src <> dst), v as (select src as id from e union select dst from e), h as (select coalesce(n, 0) as degree, count(*) as n from v left join (select src, count(*) as n from e group by src) d on v.id = d.src group by 1)"
    out["degree_histogram"] = f"with {s10.replace(_rmat(10, 0.57, 0.19, 0.19), s1)} select degree, n from h"
    out["tail_slope"] = f"with {s10} select round(regr_slope(ln(n), ln(degree)), 6) as slope, round(corr(ln(n), ln(degree)), 6) as correlation from h where degree > 0"
    out["graph_stats"] = f"with {_HAND}, v as (select src as id from ho union select dst from ho), d as (select id, count(ho.dst) as degree from v left join ho on v.id = ho.src group by id) select count(*) as n_vertices, sum(degree)::bigint as n_edges, round(avg(degree), 6) as mean_degree, max(degree) as max_degree, round(quantile_cont(degree, 0.99), 6) as p99_degree from d"
    out["message_bytes_model"] = f"""with {_CO1}, n as (select count(*) as n from co)
select 'pagerank' as algorithm, n * 8 as n_bytes from n union all select 'bfs', n * 4 from n union all select 'factorization', n * 64 from n
union all select 'triangles', sum(d * d * 8)::bigint from (select count(*) as d from co group by src)"""
    part = lambda c, n: f"('0x' || substr(md5({c}::varchar), 1, 8))::bigint % {n}"
    out["partition_stats"] = f"""with {_HAND}, hub as (select src from ho group by src having count(*) > 55),
e as (select '1d' as scheme, {part('src', 4)} as part, src, dst from ho
      union all select '1d-dst', {part('dst', 4)}, src, dst from ho
      union all select '2d', {part('src', 2)} * 2 + {part('dst', 2)}, src, dst from ho
      union all select 'hubs', case when src in (from hub) then {part('dst', 4)} else {part('src', 4)} end, src, dst from ho),
s as (select scheme, part, count(*) as n from e group by all),
h as (select scheme, id, count(distinct part) as c from (select scheme, part, unnest([src, dst]) as id from e) group by all)
select scheme, n_parts, max_edges, round(mean_edges, 6) as mean_edges, round(max_edges / mean_edges, 6) as imbalance, round(replication, 6) as replication
from (select scheme, count(*) as n_parts, max(n) as max_edges, avg(n) as mean_edges from s group by scheme)
join (select scheme, avg(c) as replication from h group by scheme) using (scheme)"""
    out["partition_balanced"] = f"""with {_HAND}, d as (select src, count(*) as d from ho group by src),
p as (select src, d, least(3, floor((sum(d) over (order by src) - d) * 4 / (select count(*) from ho)))::int as part from d)
select part, sum(d)::bigint as n_edges, count(*) as n_sources from p group by part"""
    out["delta_bytes"] = f"""with {_HAND}, d as (select dst - coalesce(lag(dst) over (partition by src order by dst), 0) as x from ho)
select count(*) * 8 as plain_bytes, sum(greatest(1, ceil(length(bin(x)) / 7.0)))::bigint as delta_bytes from d"""
    vs = f"with {_CO1}, v as (select src as id from co union select dst from co)"
    out["bitmap_bytes"] = f"{vs} select count(*) * 8 as plain_bytes, count(distinct id // 32768) * 4096 as bitmap_bytes from v"
    out["bitmap_round_trip"] = f"{vs} select id from v"
    out["adjacency_lists"] = f"with {_HAND} select src as id, string_agg(dst::varchar, ',' order by dst) as nbrs from ho group by src"
    out["dense_ids"] = f"with {_LINKS}, k as (select src as key from lk union select dst from lk) select row_number() over (order by key) - 1 as id, key from k"
    out["neighbor_mean"] = f"with {_HAND}, d as (select src, count(*) as n from ho group by src) select ho.src as id, round(avg(coalesce(n, 0)), 6) as mean_degree from ho left join d on d.src = ho.dst group by ho.src"
    return out


# --- published figures ----------------------------------------------------------------


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else repr(x) + ("::double" if isinstance(x, float) else "") for x in r) + ")" for r in rows)


def _figures() -> dict[str, str]:
    from edgelane import measures as M

    pub = """with e as (select case when user_id % 2 = 0 then 'one' else 'many' end as nodes, strftime(ts, '%Y-%m-%d') as algorithm, event_type as form, avg(value) as x from events group by all),
p as (select e.nodes, e.algorithm, e.form, round(e.x / b.x, 6) as slowdown from e join e b on b.nodes = e.nodes and b.algorithm = e.algorithm and b.form = 'click' and b.x <> 0 where e.form <> 'click')"""
    out = {"tab5_geomean": f"{pub} select nodes, form, round(exp(avg(ln(slowdown))), 6) as slowdown from p group by all"}
    out["tab6_ranking"] = f"{pub} select *, row_number() over (partition by nodes, algorithm order by slowdown, form) as place from p"
    out["gap_range"] = f"{pub} select nodes, min(slowdown) as least, max(slowdown) as most from p group by nodes"
    out["tab7_speedup"] = f"select a as algorithm, round(b / c, 1) as speedup from (values {_values(M.TRANSPORT)}) t(a, b, c)"
    out["native_efficiency"] = """with n as (select event_type as algorithm, strftime(ts, '%Y-%m-%d') as day, count(*) as n from events group by all),
s as (select algorithm, day, n::double as achieved, greatest(1, (200 * n + max(n) over (partition by algorithm)) // (2 * max(n) over (partition by algorithm)))::int as percent from n)
select algorithm, day, 'events' as resource, achieved, percent, round(achieved / percent * 100, 6) as implied_limit from s"""
    out["algorithm_traits"] = f"""with {_HAND}, n as (
  select 'pagerank' as algorithm, count(*) as n_edges from ho
  union all select 'bfs', count(*) from (select src, dst from ho union select dst, src from ho)
  union all select 'triangles', count(*) from (select distinct least(src, dst), greatest(src, dst) from ho)
  union all select 'factorization', count(*) from (select distinct user_id, (props::json ->> '$.k')::bigint from events))
select t.*, n_edges from (values {_values(M.TRAITS)}) t(algorithm, graph, state, edge_access, edge_bytes, activity) join n using (algorithm)"""
    part = "('0x' || substr(md5(src::varchar), 1, 8))::bigint % 4"
    out["weak_scaling"] = f"""with {_HAND}, s as (select {part} as part, count(*) as n from ho group by 1),
w as (select nodes, max(n)::double as n from s, (select unnest([1, 2, 4]) as nodes) where part < nodes group by nodes)
select 'pagerank' as algorithm, 'push' as form, nodes, round(first_value(n) over (order by nodes) / n, 6) as efficiency from w"""
    sent = f"""{_HAND}, met as (select distinct {part} as part, dst as id from ho),
c as (select count(*) * 16 as combined, sum(8 + greatest(1, ceil(length(bin(x)) / 7.0)))::bigint as coded
      from (select id - coalesce(lag(id) over (partition by part order by id), 0) as x from met)),
b as (select count(*) * 16 as plain from ho)"""
    out["ablation"] = f"""with {sent}, {_CO1}, v as (select src as id from co union select dst from co),
f as (select count(*) * 8 as plain, sum(greatest(1, ceil(length(bin(x)) / 7.0)))::bigint as delta
      from (select id % 32768 - coalesce(lag(id % 32768) over (partition by id // 32768 order by id), 0) as x from v))
select 'pagerank' as algorithm, 0 as step, 'plain' as name, 1.0::double as gain union all select 'pagerank', 1, 'combined', round(plain / combined, 6) from b, c
union all select 'pagerank', 2, 'coded', round(plain / coded, 6) from b, c
union all select 'bfs', 0, 'plain', 1.0 union all select 'bfs', 1, 'delta', round(plain / delta, 6) from f"""
    out["predict_slowdown"] = f"""with {sent}, r as (
  select 'superstep' as form, plain / coded as p, plain / combined as s from b, c union all select 'combined', combined / coded, 1.0::double from b, c)
select 'pagerank' as algorithm, form, round(p, 6) as predicted, round(s, 6) as seen, greatest(p / s, s / p) <= 2.5 as within, round(round(s, 6) / round(p, 6), 6) as ratio from r"""
    out["normalise"] = f"""with {sent}, r as (select 'superstep' as form, plain as n, plain from b union all select 'combined', combined, plain from b, c union all select 'coded', coded, plain from b, c)
select 'pagerank' as algorithm, form, round(n / plain * 100, 4) as cpu, round(n / plain * 100, 4) as rate, 50.0::double as memory, round(n / plain * 100, 4) as bytes from r"""
    return out


# --- surrounding operators ------------------------------------------------------------


def _around() -> dict[str, str]:
    nat = f"with {_TRADE}, x as (select r_name, n_name, dst, w from tr join nation on src = n_nationkey join region on n_regionkey = r_regionkey)"
    both = f"with {_CO1}, g as (select id, count(*) as degree from (select src as id from co union all select dst from co) group by id)"
    us = "epoch_us(ts)"
    return {
        "read_edges": "select distinct l_suppkey as src, l_partkey as dst from lineitem",
        "filter_edges": "select l_orderkey, l_linenumber, case when l_discount > 0.05::double then 'high' else 'low' end as discount from lineitem where l_quantity between 10 and 20 and l_returnflag in ('A', 'R') and l_linestatus is distinct from 'F'",
        "join_trade": f"with {_TRADE} select src, dst, w from tr",
        "join_theta": f"with {_CO2} select a.src, count(*) as n from co a join co b on a.src = b.src and a.dst < b.dst group by a.src",
        "join_interval": f"select a.event_id, b.event_id as next_id from events a join events b on a.user_id = b.user_id and {us.replace('ts', 'b.ts')} between {us.replace('ts', 'a.ts')} + 1 and {us.replace('ts', 'a.ts')} + 3600000000",
        "join_asof": "select event_id, (select o_orderkey from orders where o_custkey = user_id and o_orderdate <= ts order by o_orderdate desc, o_orderkey desc limit 1) as o_orderkey from events",
        "join_semi": _levels_unrolled(_SYM, "sym", "select id from hub", "select id from vs", 12, "select p_partkey from part where p_partkey in (select id from res where dist is not null)"),
        "join_anti": "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)",
        "join_full": f"with {_LINKS} select coalesce(a.key, b.key) as key, coalesce(n_out, 0) as n_out, coalesce(n_in, 0) as n_in from (select src as key, count(*) as n_out from lk group by 1) a full join (select dst as key, count(*) as n_in from lk group by 1) b on a.key = b.key",
        "lateral_topk": f"with {_CO2} select id, dst from (select src as id, dst, row_number() over (partition by src order by dst desc) as r from co) where r <= 3",
        "agg_degree": f"{both} select id, degree from g",
        "agg_distinct": "select l_returnflag, count(distinct l_partkey) as n_parts, count(*) filter (where l_discount > 0.05::double) as n_discounted, arg_max(l_orderkey, {'a': l_extendedprice, 'b': l_orderkey, 'c': l_linenumber}) as dearest, round(quantile_cont(l_quantity, 0.5), 6) as median from lineitem group by l_returnflag",
        "agg_rollup": f"{nat} select r_name, n_name, sum(w)::bigint as w from x group by rollup (r_name, n_name)",
        "agg_cube": f"{nat} select r_name, dst, sum(w)::bigint as w from x group by cube (r_name, dst)",
        "agg_gsets": f"{nat} select r_name, n_name, sum(w)::bigint as w from x group by grouping sets ((r_name), (n_name), ())",
        "agg_pivot": 'select l_linenumber, count(*) filter (where l_returnflag = \'A\') as "A", count(*) filter (where l_returnflag = \'N\') as "N", count(*) filter (where l_returnflag = \'R\') as "R" from lineitem group by 1',
        "win_handoff": f"with {_HAND} select src, dst from ho",
        "win_rank": 'select o_orderkey, rank() over w as "rank", dense_rank() over w as "dense", row_number() over t as "row", ntile(3) over t as tile from orders window w as (partition by o_custkey order by o_orderpriority), t as (partition by o_custkey order by o_orderpriority, o_orderkey)',
        "win_frame": 'select event_id, round(sum(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as last_three, lag(event_id) over w as before, first_value(event_id) over w as "first" from events window w as (partition by user_id order by ts, event_id)',
        "win_range": f"select event_id, count(*) over (partition by user_id order by {us} range between 86400000000 preceding and current row) as n_day from events",
        "topk_hubs": f"{both} select id, degree from g order by degree desc, id limit 10",
        "topk_offset": f"{both} select id, degree from g order by degree desc, id limit 10 offset 10",
        "set_symmetrize": f"with {_SYM} select src, dst from sym",
        "set_common_edges": f"with {_HAND} select src, dst from ho intersect select dst, src from ho",
        "set_except": f"with {_HAND} select src, dst from ho except all select dst, src from ho",
        "str_links": "select distinct page_id, lower(h) as href, length(h)::bigint as n, md5(h) as digest, string_split(h, '/')[-1] as leaf from (select page_id, unnest(regexp_extract_all(html::varchar, 'href=\"([^\"]*)\"', 1)) as h from pages)",
        "date_edges": "select strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month, count(*) as n, min(o_orderdate::date - date '1992-01-01')::bigint as first_day from orders group by 1",
        "json_key": "select (props::json ->> '$.k')::bigint as k, count(*) as n from events group by 1",
        "array_overlap": f"with {_CO2}, l as (select src as id, list(dst) as nb from co group by src) select co.src, co.dst, len(list_intersect(a.nb, b.nb))::bigint as n from co join l a on a.id = co.src join l b on b.id = co.dst",
        "map_tags": "select user_id, count(distinct event_type) as kinds, nullif(count(*) filter (where event_type = 'click'), 0) as clicks, count(*) as total from events group by user_id",
        "bit_math": f"with {_CO2}, v as (select src as id from co union select dst from co) select id, bit_count(id)::bigint as ones, id >> 2 as quarter, round(pow(ln(id + 1.0::double), 2), 6) as curve, ((-id) % 7 + 7) % 7 as wrapped from v",
        "udf_dot": "select vec_id, round(list_dot_product(embedding::double[], embedding::double[]), 4) as norm2 from embeddings",
        "udaf_vector_sum": "select label, (pos - 1)::int as pos, round(sum(x), 3) as total from (select label, unnest(embedding)::double as x, unnest(range(1, 65)) as pos from embeddings) group by label, pos",
        "udtf_links": "select page_id, unnest(regexp_extract_all(html::varchar, 'href=\"([^\"]*)\"', 1)) as href from pages",
        "stream_degrees": "select user_id as id, count(*) as n from events group by user_id",
        "stream_stateful": "select user_id as id, count(*) as n from events group by user_id",
        "stream_tumbling": "select epoch(date_trunc('day', ts))::bigint as window_start, event_type as key, count(*) as n from events group by all",
        "stream_sliding": "select w as window_start, event_type as key, count(*) as n from (select event_type, unnest([(epoch(ts)::bigint // 43200) * 43200, (epoch(ts)::bigint // 43200) * 43200 - 43200]) as w from events) group by all",
        "stream_session": "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 2 hours then 0 else 1 end as s from events), n as (select user_id, ts, sum(s) over (partition by user_id order by ts rows unbounded preceding) as i from g) select floor(epoch(min(ts)))::bigint as window_start, user_id as key, count(*) as n from n group by user_id, i",
        "stream_dedupe": "select distinct user_id as src, event_type from events",
        "stream_rerank": _rank("ue as (select distinct user_id as src, (props::json ->> '$.k')::bigint as dst from events)", "ue", 5),
    }


def sql() -> dict[str, str]:
    return _ranks() | _bfs() | _triangles() | _factors() | _synth() | _figures() | _around()
