"""DuckDB SQL for the queries over fixed weights and fixed embeddings."""

from __future__ import annotations

from .oracles import (
    _ALL_PAIRS,
    _BOX_HITS,
    _LSTM,
    _NET,
    _S,
    _G,
    _R,
    _SHAPE,
    _SIM,
    _SLOT,
    _VIEW,
    _dbscan,
    _draws,
    _exact_topk,
    _key,
    _lsh,
    _measured,
    _part,
    _ranked,
    _seed_distances,
    SQL,
)

SQL["cropped_paths"] = f"""with {_VIEW['weekly']}
select path_id, n::integer as n from weekly where list_min(list_transform(pts, lambda p: p.x)) >= -2000 and list_max(list_transform(pts, lambda p: p.x)) <= 2000
  and list_min(list_transform(pts, lambda p: p.y)) >= -2000 and list_max(list_transform(pts, lambda p: p.y)) <= 2000"""

SQL["subcorpus_ids"] = f"""with {_VIEW['weekly']}
select path_id, n::integer as n from (select path_id, n, {_key('corpus', 'path_id')} as k from weekly order by k, path_id limit 100)"""

_GAP = "sqrt((p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y))"
_ONE = lambda u, v: f"list_avg(list_transform({u}, lambda p: list_min(list_transform({v}, lambda q: {_GAP}))))"
_SEEDS = """seeds as (select path_id, n, pts from parts where part = 'seed'),
pairs as (select p.path_id as i, q.path_id as j, p.pts as a, q.pts as b, p.n * q.n as cells from seeds p join seeds q on p.path_id < q.path_id)"""
SQL["own_measure_distances"] = f"""with {_VIEW['walks']}, {_part('walks')}, {_SEEDS}
select i, j, round({_ONE('a', 'b')} + {_ONE('b', 'a')}, 5) as d from pairs"""

SQL["operation_counts"] = f"""with {_VIEW['walks']}, {_part('walks')}, {_SEEDS}, {_VIEW['weekly'].replace(_VIEW['weekly'].split('ev as (')[0] + 'ev as (', 'ev2 as (', 1).replace(' from ev window', ' from ev2 window')}
select (select count(*) from pairs) as pairs, (select sum(cells)::bigint from pairs) as evaluations, (select count(*) from weekly) as paths, (select sum(n)::bigint from weekly) as steps"""

SQL["rank_weight_rows"] = """
select o_custkey as a, l::integer as l, o_orderkey as j, round((1.0::double / l) / sum(1.0::double / l) over (partition by o_custkey), 8) as r from (
  select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as l from orders) where l <= 10"""

_CENTRE = """c as (select path_id, [list_avg(list_transform(pts, lambda p: p.x)) / 1000, list_avg(list_transform(pts, lambda p: p.y)) / 1000] as e from seeds)"""
_G_OF = "exp(-sqrt((x.e[1] - y.e[1]) * (x.e[1] - y.e[1]) + (x.e[2] - y.e[2]) * (x.e[2] - y.e[2])))"
SQL["total_loss"] = f"""with recursive {_SIM}, {_draws('similar')}, {_draws('dissimilar')}, {_CENTRE},
g as (
  select t.*, {_G_OF} - sim as gap from (select * from similar_r union all select * from dissimilar_r) t join c x on x.path_id = a join c y on y.path_id = j)
select round(sum(case when kind = 'similar' then r * gap * gap else r * greatest(gap, 0) * greatest(gap, 0) end), 5) as loss from g"""
SQL["weighted_mse_loss"] = f"""with recursive {_SIM}, {_CENTRE}
select count(*) as pairs, round(sum(s * ({_G_OF} - s) * ({_G_OF} - s)), 6) as loss from sim join c x on x.path_id = i join c y on y.path_id = j where i < j"""
SQL["model_error_deciles"] = f"""with recursive {_seed_distances('walks', 'hausdorff')}, {_CENTRE},
p as (select round({_G_OF}, 9) as g, round(exp(-(1 / (select avg(d) from dist)) * d), 9) as s from dist join c x on x.path_id = i join c y on y.path_id = j),
t as (select g, s, ntile(10) over (order by s, g)::integer as decile from p)
select decile, count(*) as n, round(avg(abs(g - s)), 6) as mean_error, round(max(abs(g - s)), 6) as max_error from t group by decile"""

# The simpler cells: the formula's columns in the order gates, candidate.
_W = lambda n, h1, h2: f"(px * {0.3 - 0.1 * n} + py * {0.1 * n - 0.2} + {h1} * {0.05 * (n + 1)} + {h2} * {0.2 - 0.05 * n} + {0.01 * n})"
_ON = lambda n: f"(0.5 * (1 + tanh(0.5 * {_W(n, 'h1', 'h2')})))"
_FOLD = lambda step: f"""with recursive {_VIEW['weekly']},
f as (
  select path_id, pts, 0 as k, 0.0::double as h1, 0.0::double as h2 from weekly
  union all
  select path_id, pts, k + 1, {step}
    from (select *, pts[k + 1].x / 1000 as px, pts[k + 1].y / 1000 as py from f where k < len(pts))))
select path_id, round(h1, 4) as e1, round(h2, 4) as e2 from f where k = len(pts)"""  # noqa: E731
SQL["gru_embedding_fixed_weights"] = _FOLD(
    f"""z1 * h1 + (1 - z1) * tanh({_W(4, '(r1 * h1)', '(r2 * h2)')}), z2 * h2 + (1 - z2) * tanh({_W(5, '(r1 * h1)', '(r2 * h2)')}) from (
    select *, {_ON(0)} as z1, {_ON(1)} as z2, {_ON(2)} as r1, {_ON(3)} as r2"""
)
SQL["rnn_embedding_fixed_weights"] = _FOLD(f"tanh({_W(0, 'h1', 'h2')}), tanh({_W(1, 'h1', 'h2')})").replace("from f where k < len(pts))))", "from f where k < len(pts)))")

# Reader and writer.
_WINDOW = """list_transform(range(9), lambda q: case when cx + q // 3 - 1 between 0 and 119 and cy + q % 3 - 1 between 0 and 119 then
  struct_pack(a := (((cx + q // 3 - 1) * 7 + (cy + q % 3 - 1) * 3) % 11 - 5) / 10.0::double, b := (((cx + q // 3 - 1) * 5 + (cy + q % 3 - 1) * 2) % 13 - 6) / 10.0::double)
  else struct_pack(a := 0.0::double, b := 0.0::double) end) as win"""
_BLEND = """list_sum(list_transform(range(1, 10), lambda q: win[q].a * e[q])) / list_sum(e) as x1, list_sum(list_transform(range(1, 10), lambda q: win[q].b * e[q])) / list_sum(e) as x2"""
SQL["memory_read_attention"] = f"""with {_VIEW['weekly']}
select path_id, round(x1, 6) as b1, round(x2, 6) as b2, round({_R(0)}, 6) as r1, round({_R(1)}, 6) as r2 from (
  select *, {_BLEND} from (select *, list_transform(win, lambda q: exp(q.a * m1 + q.b * m2)) as e from (select *, {_WINDOW} from (
    select path_id, pts[-1].x / 1000 as m1, pts[-1].y / 1000 as m2, least(greatest(floor((pts[-1].x + 6000) / 100)::bigint, 0), 119) as cx,
      least(greatest(floor((pts[-1].y + 6000) / 100)::bigint, 0), 119) as cy from weekly))))"""
_OPEN = lambda s: f"(0.5 * (1 + tanh(0.5 * {s})))"
SQL["memory_writes_fixed_weights"] = f"""with recursive {_VIEW['weekly']},
pool as (select path_id, pts, row_number() over (order by {_key('seeds', 'path_id')}, path_id) as seed from weekly qualify seed <= 100),
f as (
  select seed, pts, 0 as k, 0.0::double as h1, 0.0::double as h2, 0.0::double as c1, 0.0::double as c2, 0::bigint as cx, 0::bigint as cy, 0.0::double as s1, 0.0::double as s2 from pool
  union all
  select seed, pts, k + 1, o1 * tanh(n1), o2 * tanh(n2), n1, n2, cx, cy, s1, s2 from (
    select *, m1 + s1 * {_R(0)} as n1, m2 + s2 * {_R(1)} as n2 from (
      select *, {_BLEND} from (
        select *, list_transform(win, lambda q: exp(q.a * m1 + q.b * m2)) as e from (
          select *, {_WINDOW} from (
            select seed, pts, k, {_SLOT('x')} as cx, {_SLOT('y')} as cy, {_S(4)} as s1, {_S(5)} as s2, {_S(6)} as o1, {_S(7)} as o2,
              {_S(0)} * c1 + {_S(2)} * tanh({_G(8)}) as m1, {_S(1)} * c2 + {_S(3)} * tanh({_G(9)}) as m2
            from (select *, pts[k + 1].x / 1000 as px, pts[k + 1].y / 1000 as py from f where k < len(pts)))))))),
w as (select cx, cy, list(struct_pack(a := {_OPEN('s1')}, b := {_OPEN('s2')}, c := c1, d := c2) order by k, seed) as steps from f where k > 0 group by cx, cy),
v as (select cx, cy, list_reduce(steps, lambda acc, x: [x.a * x.c + (1 - x.a) * acc[1], x.b * x.d + (1 - x.b) * acc[2]],
  [((cx * 7 + cy * 3) % 11 - 5) / 10.0::double, ((cx * 5 + cy * 2) % 13 - 6) / 10.0::double]) as v from w)
select cx, cy, round(v[1], 5) as v1, round(v[2], 5) as v2 from v"""

# Whole queries over the fixed encoder.
_EMBEDDED = f"""{_LSTM}, {_part('weekly')},
e as (select f.path_id, p.part, p.pts, h1::float::double as e1, h2::float::double as e2 from f join parts p on p.path_id = f.path_id where k = len(f.pts))"""
_D_OF = "sqrt((a.e1 - b.e1) * (a.e1 - b.e1) + (a.e2 - b.e2) * (a.e2 - b.e2)) as d"
SQL["fixed_weight_topk_rerank"] = f"""{_EMBEDDED},
close as (select a.path_id as i, b.path_id as j, {_D_OF} from e a join e b on a.path_id <> b.path_id where a.part = 'tune'),
{_ranked('close', 'answer', 50)},
pairs as (select qid as i, t.path_id as j, x.pts as a, y.pts as b from answer t join parts x on x.path_id = qid join parts y on y.path_id = t.path_id),
{_measured('frechet')}, {_ranked('dist', 'final', 10)} select qid, rank, path_id, round(dist, 5) as dist from final"""
SQL["fixed_weight_new_path_search"] = f"""{_EMBEDDED},
close as (select a.path_id as i, b.path_id as j, {_D_OF} from e a join e b on b.part <> 'tune' where a.part = 'tune'),
{_ranked('close', 'answer', 10)} select qid, rank, path_id, round(dist, 5) as dist from answer"""

SQL["embedding_pairs_within"] = """
with p as (
  select least(a.vec_id::varchar, b.vec_id::varchar) as i, greatest(a.vec_id::varchar, b.vec_id::varchar) as j,
    sqrt(list_sum(list_transform(range(1, len(a.embedding) + 1), lambda t: (a.embedding[t]::double - b.embedding[t]::double) * (a.embedding[t]::double - b.embedding[t]::double)))) as d
  from embeddings a join embeddings b on a.vec_id < b.vec_id)
select i, j, round(d, 6) as d from p where d <= 1.2"""

_INSIDE = lambda hits, head: f"""{head} {_SHAPE.strip()},
inside as (select n.* from near n join ({hits}) h on h.qid = n.i and h.path_id = n.j),
{_ranked('inside', 'answer', 10)} select qid, rank, path_id, round(dist, 5) as dist from answer"""  # noqa: E731
SQL["indexed_topk_box"] = SQL["indexed_topk_tree"] = _INSIDE("select qid, path_id from hits", f"{_BOX_HITS},")
SQL["indexed_topk_grid"] = _INSIDE(
    "select distinct q.path_id as qid, c.path_id as path_id from cl q join cl c on q.path_id <> c.path_id and abs(q.cx - c.cx) <= 1 and abs(q.cy - c.cy) <= 1 where q.part = 'tune'",
    f"""with {_VIEW['weekly']}, {_part('weekly')},
cl as (select distinct path_id, part, floor(p.x / 100)::bigint as cx, floor(p.y / 100)::bigint as cy from (select path_id, part, unnest(pts) as p from parts)),""",
)
SQL["tree_candidate_pairs"] = SQL["box_candidates"]

SQL["curve_lsh_topk"] = f"""with recursive {_lsh().split('with ', 1)[1].split('select q.path_id as qid')[0].rstrip()},
hit as (select q.path_id as qid, c.path_id as path_id, min(q.level) as level from h q join h c on q.level = c.level and q.tbl = c.tbl and q.hash = c.hash and q.path_id <> c.path_id
  where q.part = 'tune' group by all),
sc as (select path_id, list_filter(w, lambda p, k: k = 1 or p <> w[k - 1]) as pts from (
  select path_id, list_transform(pts, lambda p: struct_pack(x := floor(p.x / 200) * 200 + 100.0::double, y := floor(p.y / 200) * 200 + 100.0::double)) as w from parts)),
pairs as (select qid as i, hit.path_id as j, x.pts as a, y.pts as b from hit join sc x on x.path_id = qid join sc y on y.path_id = hit.path_id),
{_measured('frechet')},
top as (select qid, hit.path_id, d, row_number() over (partition by qid order by level, d, hit.path_id) as rank from hit join dist on i = qid and j = hit.path_id)
select qid, rank, path_id, round(d, 5) as dist from top where rank <= 10"""

_NEAR_WALKS = _SHAPE.strip().replace("where a.part = 'tune'", "where a.path_id < b.path_id")
SQL["embedding_cluster_agreement"] = (
    SQL["cluster_scores"]
    .replace(_dbscan(900, "2"), _dbscan(1.5, "2").replace("from dist ", "from near "))
    .replace(_ALL_PAIRS, f"{_ALL_PAIRS}, parts as (select *, '' as part from walks), {_NEAR_WALKS}")
)

SQL["simulated_paths"] = f"""with recursive {_NET},
w as (
  select walker, 0 as step, n.node from (select unnest(range(100)) as walker) x join numbered n on n.at = {_key('walk', 'walker', '0')} % (select count(*) from numbered)
  union all
  select walker, step + 1, outs[{_key('walk', 'walker', '(step + 1)')} % len(outs) + 1] from w join around on src = node where step < 8),
placed as (select walker, step, (cx + 0.5::double) * 100 as x, (cy + 0.5::double) * 100 as y from w join node using (node)),
leg as (select *, lead(x) over (partition by walker order by step) - x as dx, lead(y) over (partition by walker order by step) - y as dy from placed),
cut as (select *, case when dx is null then 1 else greatest(1, ceil(sqrt(dx * dx + dy * dy) / 30)::bigint) end as parts from leg),
pt as (select walker, x + coalesce(dx, 0) * k / parts as x, y + coalesce(dy, 0) * k / parts as y from (select *, unnest(range(parts)) as k from cut))
select 'sim' || walker as path_id, count(*)::integer as n, round(sum(x), 4) as x_sum, round(sum(y), 4) as y_sum from pt group by walker"""

for _m in ("dtw", "hausdorff", "frechet", "erp"):
    SQL[f"brute_force_topk_{_m}"] = f"with recursive {_exact_topk(_m, 10)} select qid, rank, path_id, round(dist, 5) as dist from truth"
