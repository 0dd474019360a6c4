"""DuckDB SQL for the registered queries, put together from shared parts."""

from __future__ import annotations

# Views ---------------------------------------------------------------------------------------------

_STEPS = """
ev as (
  select user_id, ts, event_id, 2 * regexp_extract(props, '"k": *([0-9]+)', 1)::bigint - 99 as dx,
         2 * floor(value)::bigint - 99 as dy from events)"""


def _walk_view(name: str, path_id: str) -> str:
    return f"""{_STEPS},
{name}_p as (
  select {path_id} as path_id, ts, event_id,
    (((6 * user_id) % 41 - 20) * 100 + sum(dx) over w)::bigint as x, ((user_id % 37 - 18) * 100 + sum(dy) over w)::bigint as y
  from ev window w as (partition by {path_id} order by ts, event_id rows between unbounded preceding and current row)),
{name} as (
  select path_id, count(*) as n, list(struct_pack(x := x::double, y := y::double) order by ts, event_id) as pts
  from {name}_p group by path_id)"""


_WEEK = "user_id::varchar || '|' || strftime(date_trunc('week', ts), '%Y%m%d')"
_ITEM_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus"


def _item_view(name: str, key: str) -> str:
    return f"""{name} as (
  select {key} as path_id, count(*) as n,
    list(struct_pack(x := l_quantity::double, y := floor(l_extendedprice / 2100)::double) order by {_ITEM_ORDER}) as pts
  from lineitem group by {key})"""


_VIEW = {
    "walks": _walk_view("walks", "user_id::varchar"),
    "weekly": _walk_view("weekly_all", _WEEK) + ",\nweekly as (select * from weekly_all where n >= 10)",
    "weekly_all": _walk_view("weekly_all", _WEEK),
    "part_paths": _item_view("part_paths", "l_partkey::varchar"),
    "supplier_paths": _item_view("supplier_paths", "l_suppkey::varchar"),
    "order_curves": """order_curves as (
  select o_custkey::varchar as path_id, count(*) as n,
    list(struct_pack(x := date_diff('day', date '1995-01-01', o_orderdate::date)::double, y := floor(o_totalprice / 1000)::double) order by o_orderdate, o_orderkey) as pts
  from orders group by o_custkey)""",
    "tours": """tours as (
  select o_custkey::varchar as path_id, count(*) as n,
    list(struct_pack(x := ((s_nationkey % 5) * 1000 + floor((s_acctbal + 1000) / 11)::bigint)::double,
                     y := ((s_nationkey // 5) * 1000 + (37 * s_suppkey) % 1000)::double)
         order by o_orderdate, o_orderkey, l_linenumber, l_shipdate, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) as pts
  from orders join lineitem on o_orderkey = l_orderkey join supplier on l_suppkey = s_suppkey group by o_custkey)""",
    "vector_paths": """vp as (
  select vec_id::varchar as path_id, t, round(embedding[2 * t + 1]::double * 10000)::bigint as dx, round(embedding[2 * t + 2]::double * 10000)::bigint as dy
  from (select vec_id, embedding, unnest(range(len(embedding) // 2)) as t from embeddings)),
vector_paths as (
  select path_id, count(*) as n, list(struct_pack(x := x::double, y := y::double) order by t) as pts from (
    select path_id, t, sum(dx) over w as x, sum(dy) over w as y from vp window w as (partition by path_id order by t)) group by path_id)""",
    "text_walks": """tw as (
  select path_id, i, length(w) - 5 as dx, 2 * (length(w) - length(replace(w, 'e', ''))) - 1 as dy from (
    select doc_id::varchar as path_id, unnest(ws) as w, unnest(range(len(ws))) as i from (
      select doc_id, list_filter(regexp_split_to_array(text, '[ \\t\\n\\r\\f]+'), lambda w: w <> '') as ws from documents))),
text_walks as (
  select path_id, count(*) as n, list(struct_pack(x := x::double, y := y::double) order by i) as pts from (
    select path_id, i, sum(dx) over w as x, sum(dy) over w as y from tw window w as (partition by path_id order by i)) group by path_id)""",
}


def _summary(view: str) -> str:
    return f"""with {_VIEW[view]}
select path_id, n::integer as n, pts[1].x as x_first, pts[1].y as y_first, pts[-1].x as x_last, pts[-1].y as y_last,
       list_sum(list_transform(pts, lambda p: p.x)) as x_sum, list_sum(list_transform(pts, lambda p: p.y)) as y_sum
from {view}"""


# Draws -----------------------------------------------------------------------------------------------


def _key(salt: str, *cols: str) -> str:
    return f"concat('0x', substr(md5(concat_ws('|', '{salt}', {', '.join(c + '::varchar' for c in cols)})), 1, 13))::bigint"


def _unit(salt: str, *cols: str) -> str:
    return f"(({_key(salt, *cols)}::double + 0.5) / 4503599627370496.0::double)"


def _part(view: str) -> str:
    u = _unit("split", "path_id")
    return f"""parts as (
  select *, case when {u} < 0.2::double then 'seed' when {u} < (0.2::double + 0.1::double) then 'tune' else 'test' end as part from {view})"""


# Measures --------------------------------------------------------------------------------------------

_RHO = "sqrt((a[k + 1].x - b[e].x) * (a[k + 1].x - b[e].x) + (a[k + 1].y - b[e].y) * (a[k + 1].y - b[e].y))"
_ORIGIN_A = "sqrt(a[k + 1].x * a[k + 1].x + a[k + 1].y * a[k + 1].y)"
_ORIGIN_B = "sqrt(b[e].x * b[e].x + b[e].y * b[e].y)"
_INF = "'inf'::double"
_CELL = {
    "dtw": f"{_RHO} + least(acc[-1], r[e + 1], r[e])",
    "frechet": f"greatest({_RHO}, least(acc[-1], r[e + 1], r[e]))",
    "erp": f"least(r[e] + {_RHO}, r[e + 1] + {_ORIGIN_A}, acc[-1] + {_ORIGIN_B})",
}
_START = f"list_concat([0.0::double], list_transform(b, lambda q: {_INF}))"
_FIRST = {
    "dtw": (_START, _INF),
    "frechet": (_START, _INF),
    "erp": (f"list_reduce(range(1, len(b) + 1), lambda acc, e: list_append(acc, acc[-1] + {_ORIGIN_B}), [0.0::double])", f"r[1] + {_ORIGIN_A}"),
}


def _measured(which: str, pairs: str = "pairs") -> str:
    """CTE ``dist(i, j, d)`` over ``pairs(i, j, a, b)``."""
    if which == "hausdorff":
        gap = "sqrt((p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y))"
        one = lambda u, v: f"list_max(list_transform({u}, lambda p: list_min(list_transform({v}, lambda q: {gap}))))"
        return f"dist as (select i, j, greatest({one('a', 'b')}, {one('b', 'a')}) as d from {pairs})"
    start, edge = _FIRST[which]
    return f"""fold as (
  select i, j, a, b, 0 as k, {start} as r from {pairs}
  union all
  select i, j, a, b, k + 1, list_reduce(range(1, len(b) + 1), lambda acc, e: list_append(acc, {_CELL[which]}), [{edge}]) from fold where k < len(a)),
dist as (select i, j, r[-1] as d from fold where k = len(a))"""


_SEED_PAIRS = """seeds as (select path_id, pts from parts where part = 'seed'),
pairs as (select p.path_id as i, q.path_id as j, p.pts as a, q.pts as b from seeds p join seeds q on p.path_id < q.path_id)"""


def _seed_distances(view: str, which: str) -> str:
    return f"""{_VIEW[view]}, {_part(view)}, {_SEED_PAIRS}, {_measured(which)}"""


_QUERY_PAIRS = """q as (select path_id, pts from parts where part = 'tune'),
pairs as (select q.path_id as i, c.path_id as j, q.pts as a, c.pts as b from q join parts c on q.path_id <> c.path_id)"""


def _ranked(source: str, name: str, k: int) -> str:
    return f"""{name} as (
  select * from (select i as qid, j as path_id, d as dist, row_number() over (partition by i order by d, j) as rank from {source}) where rank <= {k})"""


def _exact_topk(which: str, k: int, name: str = "truth") -> str:
    return f"{_VIEW['weekly']}, {_part('weekly')}, {_QUERY_PAIRS}, {_measured(which)}, {_ranked('dist', name, k)}"


# A stand-in embedding: four points of a path at even places, so that search can be checked without a trained model.
_SHAPE = """
shape as (
  select path_id, part, pts, list_transform(range(4), lambda t: struct_pack(lo := floor(t * (len(pts) - 1) / 3.0::double)::bigint, f := t * (len(pts) - 1) / 3.0::double - floor(t * (len(pts) - 1) / 3.0::double))) as spot from parts),
emb as (
  select path_id, part, flatten(list_transform(spot, lambda s: [
    (pts[s.lo + 1].x + s.f * (pts[least(s.lo + 2, len(pts))].x - pts[s.lo + 1].x)) / 1000,
    (pts[s.lo + 1].y + s.f * (pts[least(s.lo + 2, len(pts))].y - pts[s.lo + 1].y)) / 1000])) as e from shape),
near as (
  select a.path_id as i, b.path_id as j, sqrt(list_sum(list_transform(range(1, 9), lambda t: (a.e[t]::float::double - b.e[t]::float::double) * (a.e[t]::float::double - b.e[t]::float::double)))) as d
  from emb a join emb b on a.path_id <> b.path_id where a.part = 'tune')"""  # fmt: skip

SQL: dict[str, str] = {}

for _v in ("walks", "weekly_all", "part_paths", "supplier_paths", "order_curves", "tours", "vector_paths", "text_walks"):
    SQL[f"{_v.removesuffix('_all') if _v != 'weekly_all' else 'weekly_walks'}_summary"] = _summary(_v)

SQL["dialogue_paths_dropped"] = """
with d as (select conv_id, count(*) as n from conversations where turn is not null and text is not null and conv_id is not null group by conv_id)
select count(*) as paths, count(*) filter (where n >= 10) as kept from d"""

SQL["weekly_walk_lengths"] = f"""with {_VIEW['weekly']}
select path_id, round(coalesce(list_sum(list_transform(range(2, len(pts) + 1), lambda i:
  sqrt((pts[i].x - pts[i - 1].x) * (pts[i].x - pts[i - 1].x) + (pts[i].y - pts[i - 1].y) * (pts[i].y - pts[i - 1].y)))), 0), 5) as length from weekly"""

SQL["cropped_points"] = f"""with {_VIEW['walks']}
select path_id, count(*) as points from walks_p where x between -1500 and 1500 and y between -1500 and 1500 group by path_id"""

SQL["grid_cells"] = f"""with {_VIEW['walks']}
select floor(x / 100)::bigint as cx, floor(y / 100)::bigint as cy, count(*) as points from walks_p group by all"""

SQL["seed_split_counts"] = f"""with {_VIEW['weekly']}, {_part('weekly')} select part, count(*) as paths from parts group by part"""

SQL["drawn_seeds"] = f"""with {_VIEW['weekly']}
select (row_number() over (order by k, path_id) - 1)::integer as seed_idx, path_id from (
  select path_id, {_key('seeds', 'path_id')} as k from weekly order by k, path_id limit 100)"""

for _m in ("dtw", "hausdorff", "frechet", "erp"):
    _d = f"with recursive {_seed_distances('walks', _m)} select i, j, round(d, 5) as d from dist"
    SQL[f"seed_distances_{_m}"] = _d
    if _m in ("dtw", "frechet"):
        SQL[f"seed_distances_{_m}_sql_engine"] = _d
    SQL[f"exact_topk_{_m}"] = f"with recursive {_exact_topk(_m, 10)} select qid, rank, path_id, round(dist, 5) as dist from truth"
SQL["exact_topk_pruned_frechet"] = SQL["exact_topk_frechet"]
SQL["exact_topk_pruned_dtw"] = SQL["exact_topk_dtw"]

_SIM = f"""{_seed_distances('walks', 'hausdorff')},
full_d as (select i, j, d from dist union all select j, i, d from dist union all select path_id, path_id, 0 from seeds),
ex as (select i, j, d, exp(-(1 / (select avg(d) from full_d where i <> j)) * d) as x from full_d),
sim as (select i, j, x / sum(x) over (partition by i) as s from ex)"""

SQL["seed_similarity"] = f"with recursive {_SIM} select i, j, round(s, 8) as s from sim"


def _draws(kind: str) -> str:
    weight = "s" if kind == "similar" else "1 - s"
    by = "s desc" if kind == "similar" else "s"
    u = _unit("draw", "0", "i", "j", f"'{kind}'")
    return f"""{kind}_d as (
  select 0 as epoch, i as a, '{kind}' as kind, row_number() over (partition by i order by {by}, j) as l, j, s from (
    select i, j, s, row_number() over (partition by i order by -ln({u}) / greatest({weight}, 1e-300), j) as place from sim where i <> j)
  where place <= 10),
{kind}_r as (select epoch, a, kind, l::integer as l, j, s as sim, (1.0::double / l) / sum(1.0::double / l) over (partition by a) as r from {kind}_d)"""


for _k in ("similar", "dissimilar"):
    SQL[f"{_k}_draws"] = f"with recursive {_SIM}, {_draws(_k)} select epoch, a, kind, l, j, round(sim, 8) as sim, round(r, 8) as r from {_k}_r"

SQL["loss_terms"] = f"""with recursive {_SIM}, {_draws('similar')}, {_draws('dissimilar')},
c as (select path_id, [list_avg(list_transform(pts, lambda p: p.x)) / 1000, list_avg(list_transform(pts, lambda p: p.y)) / 1000] as e from seeds),
g as (
  select t.*, exp(-sqrt((x.e[1] - y.e[1]) * (x.e[1] - y.e[1]) + (x.e[2] - y.e[2]) * (x.e[2] - y.e[2]))) - sim as gap
  from (select * from similar_r union all select * from dissimilar_r) t join c x on x.path_id = a join c y on y.path_id = j)
select a, round(sum(case when kind = 'similar' then r * gap * gap else 0 end), 6) as loss_similar,
  round(sum(case when kind = 'dissimilar' then r * greatest(gap, 0) * greatest(gap, 0) else 0 end), 6) as loss_dissimilar from g group by a"""

SQL["sampling_entropy"] = f"""with recursive {_SIM},
w as (select i, s / sum(s) over (partition by i) as p, (1 - s) / sum(1 - s) over (partition by i) as q from sim where i <> j)
select i, round(sum(case when p > 0 then -p * ln(p) else 0 end), 6) as h_similar, round(sum(case when q > 0 then -q * ln(q) else 0 end), 6) as h_dissimilar from w group by i"""

# A two-number LSTM with weights from a formula, folded over the points.
_Z = lambda n: f"(px * {0.3 - 0.1 * n} + py * {0.1 * n - 0.2} + st.h1 * {0.05 * (n + 1)} + st.h2 * {0.2 - 0.05 * n} + {0.01 * n})"
_SIG = lambda n: f"(0.5 * (1 + tanh(0.5 * {_Z(n)})))"
_CAND = lambda n: f"tanh({_Z(n)})"
_LSTM = f"""with recursive {_VIEW['weekly']},
f as (
  select path_id, pts, 0 as k, 0.0::double as h1, 0.0::double as h2, 0.0::double as c1, 0.0::double as c2 from weekly
  union all
  select path_id, pts, k + 1, o1 * tanh(n1), o2 * tanh(n2), n1, n2 from (
    select path_id, pts, k, {_SIG(4).replace('st.', '')} as o1, {_SIG(5).replace('st.', '')} as o2,
      {_SIG(0).replace('st.', '')} * c1 + {_SIG(2).replace('st.', '')} * {_CAND(6).replace('st.', '')} as n1,
      {_SIG(1).replace('st.', '')} * c2 + {_SIG(3).replace('st.', '')} * {_CAND(7).replace('st.', '')} as n2
    from (select *, pts[k + 1].x / 1000 as px, pts[k + 1].y / 1000 as py from f where k < len(pts)))) """
SQL["lstm_embedding_fixed_weights"] = _LSTM + "select path_id, round(h1, 4) as e1, round(h2, 4) as e2 from f where k = len(pts)"

# The same with a grid memory: two numbers a cell from a formula, scan radius 1, reader weights from a formula.
_G = lambda n: f"(px * {0.3 - 0.05 * n} + py * {0.05 * n - 0.2} + h1 * {0.04 * (n + 1)} + h2 * {0.2 - 0.03 * n} + {0.01 * n})"
_S = lambda n: f"(0.5 * (1 + tanh(0.5 * {_G(n)})))"
_SLOT = lambda c: f"least(greatest(floor((pts[k + 1].{c} + 6000) / 100)::bigint, 0), 119)"
_R = lambda n: f"tanh(m1 * {0.5 - 0.2 * n} + m2 * {0.3 * n - 0.1} + x1 * {0.7 - 0.4 * n} + x2 * {0.2 + 0.3 * n} + {0.05 * n + 0.01})"
SQL["memory_embedding_fixed_weights"] = f"""with recursive {_VIEW['weekly']},
f as (
  select path_id, pts, 0 as k, 0.0::double as h1, 0.0::double as h2, 0.0::double as c1, 0.0::double as c2 from weekly
  union all
  select path_id, pts, k + 1, o1 * tanh(n1), o2 * tanh(n2), n1, n2 from (
    select path_id, pts, k, o1, o2, m1 + s1 * {_R(0)} as n1, m2 + s2 * {_R(1)} as n2 from (
      select *, list_sum(list_transform(range(1, 10), lambda q: win[q].a * e[q])) / list_sum(e) as x1, list_sum(list_transform(range(1, 10), lambda q: win[q].b * e[q])) / list_sum(e) as x2 from (
        select *, list_transform(win, lambda q: exp(q.a * m1 + q.b * m2)) as e from (
          select *, list_transform(range(9), lambda q: case when cx + q // 3 - 1 between 0 and 119 and cy + q % 3 - 1 between 0 and 119 then
              struct_pack(a := (((cx + q // 3 - 1) * 7 + (cy + q % 3 - 1) * 3) % 11 - 5) / 10.0::double, b := (((cx + q // 3 - 1) * 5 + (cy + q % 3 - 1) * 2) % 13 - 6) / 10.0::double)
              else struct_pack(a := 0.0::double, b := 0.0::double) end) as win from (
            select path_id, pts, k, {_SLOT('x')} as cx, {_SLOT('y')} as cy, {_S(4)} as s1, {_S(5)} as s2, {_S(6)} as o1, {_S(7)} as o2,
              {_S(0)} * c1 + {_S(2)} * tanh({_G(8)}) as m1, {_S(1)} * c2 + {_S(3)} * tanh({_G(9)}) as m2
            from (select *, pts[k + 1].x / 1000 as px, pts[k + 1].y / 1000 as py from f where k < len(pts))))))))
select path_id, round(h1, 4) as e1, round(h2, 4) as e2 from f where k = len(pts)"""

SQL["embedding_topk"] = """
with p as (
  select a.vec_id as i, b.vec_id as j, sqrt(list_sum(list_transform(range(1, len(a.embedding) + 1), lambda t: (a.embedding[t]::double - b.embedding[t]::double) * (a.embedding[t]::double - b.embedding[t]::double)))) as d
  from embeddings a join embeddings b on a.vec_id <> b.vec_id where a.vec_id % 20 = 0)
select * from (select i::varchar as qid, row_number() over (partition by i order by d, j::varchar) as rank, j::varchar as path_id, round(d, 6) as dist from p) where rank <= 10"""
SQL["embedding_similarity"] = """
select a.vec_id as i, b.vec_id as j, round(exp(-sqrt(list_sum(list_transform(range(1, len(a.embedding) + 1), lambda t: (a.embedding[t]::double - b.embedding[t]::double) * (a.embedding[t]::double - b.embedding[t]::double))))), 6) as g
from embeddings a join embeddings b on a.vec_id <> b.vec_id where a.vec_id % 20 = 0"""

_SEARCH = f"{_VIEW['weekly']}, {_part('weekly')}, {_SHAPE}, {_ranked('near', 'answer', 50)}"
_RERANK = f"""{_SEARCH},
pairs as (select qid as i, a.path_id as j, x.pts as a, y.pts as b from answer a join parts x on x.path_id = qid join parts y on y.path_id = a.path_id),
{_measured('frechet')}, {_ranked('dist', 'final', 10)}"""
SQL["rerank_topk"] = f"with recursive {_RERANK} select qid, rank, path_id, round(dist, 5) as dist from final"

_QUALITY = f"""{_SEARCH},
q as (select path_id, pts from parts where part = 'tune'),
pairs as (select q.path_id as i, c.path_id as j, q.pts as a, c.pts as b from q join parts c on q.path_id <> c.path_id),
{_measured('hausdorff')}, {_ranked('dist', 'truth', 50)},
ax as (select a.qid, a.rank, a.path_id, d.d as dist from answer a join dist d on d.i = a.qid and d.j = a.path_id),
ar as (select qid, row_number() over (partition by qid order by dist, path_id) as rank, dist from ax)"""
_HIT = lambda tk, ak, name, k: f"""select '{name}' as metric, {k} as k, avg(h) as value from (
  select t.qid, count(a.path_id) / {tk}.0::double as h from truth t left join answer a on a.qid = t.qid and a.path_id = t.path_id and a.rank <= {ak} where t.rank <= {tk} group by t.qid)"""  # noqa: E731
_DELTA = lambda src, k, name: f"""select '{name}' as metric, {k} as k, avg(a - t) as value from
  (select qid, avg(dist) as t from truth where rank <= {k} group by qid) x join (select qid, avg(dist) as a from {src} where rank <= {k} group by qid) y using (qid)"""  # noqa: E731
SQL["topk_quality"] = f"""with recursive {_QUALITY}
select metric, k, round(value, 5) as value from (
{_HIT(10, 10, 'HR@10', 10)} union all {_HIT(50, 50, 'HR@50', 50)} union all {_HIT(10, 50, 'R10@50', 50)}
union all {_DELTA('ax', 5, 'delta_H5')} union all {_DELTA('ax', 10, 'delta_H10')} union all {_DELTA('ar', 10, 'delta_R10')})"""

_BOX = """box as (
  select path_id, part, pts, list_min(list_transform(pts, lambda p: p.x)) as x0, list_max(list_transform(pts, lambda p: p.x)) as x1,
    list_min(list_transform(pts, lambda p: p.y)) as y0, list_max(list_transform(pts, lambda p: p.y)) as y1 from parts)"""
_BOX_HITS = f"""with {_VIEW['weekly']}, {_part('weekly')}, {_BOX},
hits as (
  select q.path_id as qid, c.path_id as path_id from box q join box c on q.path_id <> c.path_id and c.x0 <= q.x1 and c.x1 >= q.x0 and c.y0 <= q.y1 and c.y1 >= q.y0
  where q.part = 'tune')"""
SQL["box_candidates"] = f"{_BOX_HITS} select qid, path_id from hits"
SQL["involved_counts"] = f"""{_BOX_HITS} select (select count(*) from parts where part = 'tune') as queries, count(*) as candidates,
  count(*) / (select count(*) from parts where part = 'tune')::double as involved from hits"""
SQL["cell_candidates"] = f"""with {_VIEW['weekly']}, {_part('weekly')},
c as (select distinct path_id, part, floor(p.x / 100)::bigint as cx, floor(p.y / 100)::bigint as cy from (select path_id, part, unnest(pts) as p from parts))
select distinct q.path_id as qid, c.path_id as path_id from c q join c on q.path_id <> c.path_id and abs(q.cx - c.cx) <= 1 and abs(q.cy - c.cy) <= 1 where q.part = 'tune'"""

SQL["snapped_hausdorff"] = f"""with recursive {_VIEW['weekly']}, {_part('weekly')},
sn as (select path_id, part, list_distinct(list_transform(pts, lambda p: struct_pack(x := floor(p.x / 100) * 100 + 50.0::double, y := floor(p.y / 100) * 100 + 50.0::double))) as pts from parts),
pairs as (select q.path_id as i, c.path_id as j, q.pts as a, c.pts as b from sn q join sn c on q.path_id <> c.path_id where q.part = 'tune'),
{_measured('hausdorff')}, {_ranked('dist', 'top', 10)} select qid, rank, path_id, round(dist, 5) as dist from top"""


def _lsh() -> str:
    tables = []
    for level, size in enumerate((200, 400, 800, 1600)):
        for t in range(4):
            part = (t + 0.5) / 4
            sx, sy = size * part, size * ((part * 0.618) % 1)
            snap = lambda c, s: f"round((floor((p.{c} - {s}::double) / {size}::double) * {size} + {size / 2}::double + {s}::double) * 16)::bigint"
            tables.append(f"""select path_id, part, {level} as level, {t} as tbl, list_transform(pts, lambda p: {snap('x', sx)}::varchar || ',' || {snap('y', sy)}::varchar) as w from parts""")
    return f"""with {_VIEW['weekly']}, {_part('weekly')}, s as ({' union all '.join(tables)}),
h as (select path_id, part, level, tbl, md5(array_to_string(list_filter(w, lambda c, i: i = 1 or c <> w[i - 1]), ';')) as hash from s)
select q.path_id as qid, c.path_id as path_id, min(q.level)::integer as level from h q join h c on q.level = c.level and q.tbl = c.tbl and q.hash = c.hash and q.path_id <> c.path_id
where q.part = 'tune' group by all"""  # fmt: skip


SQL["curve_lsh_collisions"] = _lsh()

# Clusters over all walks, Hausdorff distance, at least three neighbours.
_ALL_PAIRS = f"""{_VIEW['walks']},
pairs as (select p.path_id as i, q.path_id as j, p.pts as a, q.pts as b from walks p join walks q on p.path_id < q.path_id),
{_measured('hausdorff')}"""


def _dbscan(eps: float, tag: str) -> str:
    return f"""e{tag} as (select i, j from dist where d <= {eps} union all select j, i from dist where d <= {eps}),
core{tag} as (select path_id from (select w.path_id, 1 + count(e.j) as n from walks w left join e{tag} e on e.i = w.path_id group by w.path_id) where n >= 3),
reach{tag} as (
  select path_id, path_id as root from core{tag} union
  select e.j, r.root from reach{tag} r join e{tag} e on e.i = r.path_id join core{tag} c on c.path_id = e.j),
root{tag} as (select path_id, min(root) as root from reach{tag} group by path_id),
num{tag} as (select root, row_number() over (order by root) - 1 as cluster from (select distinct root from root{tag})),
lab{tag} as (
  select w.path_id, coalesce(a.cluster, b.cluster, -1)::bigint as cluster, r.root is not null as core from walks w
  left join root{tag} r on r.path_id = w.path_id left join num{tag} a on a.root = r.root
  left join (select e.i, min(r.root) as root from e{tag} e join root{tag} r on r.path_id = e.j group by e.i) x on x.i = w.path_id left join num{tag} b on b.root = x.root)"""


SQL["dbscan_labels_exact"] = f"with recursive {_ALL_PAIRS}, {_dbscan(700, '1')} select path_id, cluster, core from lab1"
SQL["cluster_count_curve"] = f"with recursive {_ALL_PAIRS}, {_dbscan(500, '1')}, {_dbscan(700, '2')}, {_dbscan(900, '3')} " + " union all ".join(
    f"select {e}.0::double as eps, count(distinct cluster) filter (where cluster >= 0) as clusters, count(*) filter (where cluster < 0) as noise from lab{t}"
    for e, t in ((500, 1), (700, 2), (900, 3))
)
SQL["cluster_scores"] = f"""with recursive {_ALL_PAIRS}, {_dbscan(700, '1')}, {_dbscan(900, '2')},
c as (select a.cluster as t, b.cluster as p, count(*)::double as n from lab1 a join lab2 b using (path_id) group by all),
m as (select n, sum(n) over (partition by t) as nt, sum(n) over (partition by p) as np from c),
s as (select sum(n) as n, sum(n * ln(n / np)) as tp, sum(n * ln(n / nt)) as pt, ln(sum(n)) - sum(n * ln(nt)) / sum(n) as ht, ln(sum(n)) - sum(n * ln(np)) / sum(n) as hp,
  sum(n * (n - 1) / 2) as b, sum(n / nt * nt * (nt - 1) / 2) as it, sum(n / np * np * (np - 1) / 2) as ip from m),
o as (select case when ht < 1e-12 then 1 else 1 + tp / n / ht end as h, case when hp < 1e-12 then 1 else 1 + pt / n / hp end as c,
  (b - it * ip / (n * (n - 1) / 2)) / ((it + ip) / 2 - it * ip / (n * (n - 1) / 2)) as ari from s)
select round(h, 6) as homogeneity, round(c, 6) as completeness, round(2 * h * c / (h + c), 6) as v_measure, round(ari, 6) as ari from o"""

# Walks on the network of occupied cells.
_NET = f"""{_VIEW['weekly_all']},
cells as (select distinct floor(x / 100)::bigint as cx, floor(y / 100)::bigint as cy from weekly_all_p),
lo as (select min(cx) as cx, min(cy) as cy, max(cy) - min(cy) + 1 as nrow from cells),
node as (select (c.cx - lo.cx) * nrow + c.cy - lo.cy as node, c.cx, c.cy from cells c, lo),
edge as (select a.node as src, b.node as dst from node a join node b on a.node <> b.node and abs(a.cx - b.cx) <= 1 and abs(a.cy - b.cy) <= 1),
numbered as (select node, row_number() over (order by node) - 1 as at from (select distinct src as node from edge)),
around as (select src, list(dst order by dst) as outs from edge group by src)"""
SQL["simulated_walks"] = f"""with recursive {_NET},
w as (
  select walker, 0 as step, n.node from (select unnest(range(200)) as walker) x join numbered n on n.at = {_key('walk', 'walker', '0')} % (select count(*) from numbered)
  union all
  select walker, step + 1, outs[{_key('walk', 'walker', '(step + 1)')} % len(outs) + 1] from w join around on src = node where step < 12)
select walker, step, node from w"""

SQL["accuracy_cube"] = f"""with {_VIEW['weekly']}, {_part('weekly')}
select part, case when n >= 15 then 'long' else 'short' end as size, count(*) as paths, sum(n)::bigint as points from parts group by cube (1, 2)"""

SQL["setop_overlap"] = f"""with recursive {_QUALITY}
select qid, path_id from truth where rank <= 10 intersect select qid, path_id from answer where rank <= 10"""

SQL["asof_latest_order"] = """
select l_orderkey, l_linenumber, l_suppkey, l_shipdate, count(*) as n, max(last_order) as last_order from (
  select l.l_orderkey, l.l_linenumber, l.l_suppkey, l.l_shipdate,
    (select max(o2.o_orderdate) from orders o2 where o2.o_custkey = o.o_custkey and o2.o_orderdate <= l.l_shipdate) as last_order
  from lineitem l join orders o on o.o_orderkey = l.l_orderkey) group by all"""

SQL["interval_meetings"] = """
select a.user_id as u, b.user_id as v, count(*) as meetings from events a join events b
  on a.user_id < b.user_id and a.event_type = b.event_type and abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 group by all"""

SQL["session_paths_summary"] = f"""with {_STEPS},
g as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 12 hours then 0 else 1 end as new from ev),
s as (select *, sum(new) over (partition by user_id order by ts, event_id) as k from g)
select user_id::varchar || '|' || strftime(min(ts), '%Y%m%d%H%M%S') as path_id, count(*)::integer as n, sum(dx)::double as x_last, sum(dy)::double as y_last from s group by user_id, k"""

from . import fixed_sql  # noqa: E402, F401  (adds its queries here)
