import math
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathmetric.functions.kernels import measure, pair_distances
from pathmetric.functions.register import register
from pathmetric.neural.core import ModelSpec, TrainSpec
from pathmetric.operators.approx import approximate, curve_lsh, snapped_hausdorff
from pathmetric.operators.cluster import cluster_curve, dbscan, matched_eps
from pathmetric.operators.components import Scratch, connected_components
from pathmetric.operators.grid import fit_grid, to_cells
from pathmetric.operators.index import box_candidates, build_boxes, build_postings, candidate_recall, cell_candidates, involved
from pathmetric.operators.learn import VARIANTS, embed, fit, fit_averaged, fit_sync, history, read_model, sweep, write_model
from pathmetric.operators.network import cell_network, nearest_network, simulate_paths
from pathmetric.operators.pairs import exact_topk, pair_matrix
from pathmetric.operators.quality import cluster_scores, hit_ratio, model_error, topk_quality
from pathmetric.operators.search import embedding_pairs, topk, topk_rerank
from pathmetric.operators.seeds import draw_pairs, seed_similarity
from pathmetric.operators.split import draw_seeds, split, subcorpus
from pathmetric.plans.catalog import embedding_similarity
from pathmetric.plans.planner import choose_filter, distance_evaluations, encode_steps, plan_topk, recall_safe_reach
from pathmetric.plans.workloads import query_time
from pathmetric.sources.tables import read_embeddings, read_points, write_bucketed, write_embeddings, write_lists, write_paths
from pathmetric.sources.views import VIEWS, build_paths, build_paths_in_segments, crop, min_points, supplier_paths, supplier_places, weekly_walks


@pytest.fixture(scope="module")
def paths(spark, sf):
    return Scratch(spark).save(min_points(weekly_walks(spark, sf)))


@pytest.fixture(scope="module")
def grid(paths):
    return fit_grid(paths, 100.0)


@pytest.fixture(scope="module")
def pool(spark, paths):
    s = Scratch(spark)
    seeds = s.save(draw_seeds(paths, 16))
    return seeds, s.save(pair_matrix(seeds, "frechet", id_col="seed_idx"))


def test_views(spark, sf):
    n = {k: v(spark, sf).count() for k, v in VIEWS.items()}
    assert n == {"walks": 15, "weekly_walks": 75, "part_paths": 200, "supplier_paths": 10, "order_curves": 150, "tours": 150, "vector_paths": 500, "text_walks": 200, "dialogue_paths": 20}
    assert supplier_paths(spark, sf, by_year=True).count() == 70
    assert min_points(VIEWS["dialogue_paths"](spark, sf)).count() == 0


def test_building_paths(spark):
    rows = [("a", 2, 1.0, 1.0), ("a", 1, 0.0, 0.0), ("a", 3, None, 1.0), (None, 1, 1.0, 1.0), ("b", 1, 5.0, 5.0)]
    p = spark.createDataFrame(rows, "path_id string, t int, x double, y double")
    got = {r.path_id: [(q.x, q.y) for q in r.pts] for r in build_paths(p, ["t"]).collect()}
    assert got == {"a": [(0, 0), (1, 1)], "b": [(5, 5)]}
    assert {r.path_id for r in build_paths_in_segments(p.na.drop(), ["t"], 1).collect()} == {"a#0", "a#1", "b#0"}
    assert crop(p, (0, 0, 1, 1)).count() == 3 - 1 + 1
    assert crop(build_paths(p, ["t"]), (0, 0, 1, 1), "paths").count() == 1


def test_split_is_the_same_in_any_layout(paths):
    a = {r.path_id: r.part for r in split(paths).collect()}
    assert a == {r.path_id: r.part for r in split(paths.repartition(7)).collect()}
    assert set(a.values()) == {"seed", "tune", "test"}
    assert draw_seeds(paths, 5).collect() == draw_seeds(paths.repartition(3), 5).collect()
    assert subcorpus(paths, 9).count() == 9


def test_grid(paths, grid):
    cells = to_cells(paths, grid).select(F.explode("cells").alias("c")).select("c.*")
    e = cells.agg(F.min("cx"), F.max("cx"), F.min("cy"), F.max("cy")).first()
    assert e[0] == 0 and e[2] == 0 and e[1] == grid.cols - 1 and e[3] == grid.rows - 1


def test_seed_rows_and_draws(spark, pool):
    _, d = pool
    full = d.unionByName(d.select(F.col("j").alias("i"), F.col("i").alias("j"), "d")).unionByName(spark.range(16).select(F.col("id").cast("int").alias("i"), F.col("id").cast("int").alias("j"), F.lit(0.0).alias("d")))
    s = Scratch(spark).save(seed_similarity(full, 1e-3))
    assert all(abs(r.t - 1) < 1e-9 for r in s.groupBy("i").agg(F.sum("s").alias("t")).collect())
    a = sorted(draw_pairs(s, 4).collect())
    assert a == sorted(draw_pairs(s.repartition(5), 4).collect())
    per = Counter((r.a, r.kind) for r in a)
    assert set(per.values()) == {4} and all(r.a != r.j for r in a)
    both = defaultdict(list)
    for r in draw_pairs(s, 4, disjoint=True).collect():
        both[r.a].append(r.j)
    assert all(len(set(v)) == 8 for v in both.values())


def test_training_variants_search_and_quality(spark, paths, pool, grid, tmp_path):
    seeds, d = pool
    spec, how = ModelSpec(6, 1), TrainSpec(epochs=3, draws=4, batch=8)
    models = sweep(seeds, d, grid, [(k, *v(spec, how)) for k, v in VARIANTS.items()])
    assert set(models) == set(VARIANTS) and not models["no_memory"].spec.memory
    m = models["full"]
    assert history(spark, m).count() == 3
    write_model(spark, m, str(tmp_path / "m"))
    assert read_model(spark, str(tmp_path / "m")).fingerprint() == m.fingerprint()
    e = Scratch(spark).save(embed(paths, m))
    assert e.count() == paths.count()
    rows = {r.path_id: np.array(r.emb) for r in e.collect()}
    got = topk(e, e, 3).collect()
    for q in list(rows)[:5]:
        want = sorted((np.sqrt(((rows[q] - v) ** 2).sum()), p) for p, v in rows.items() if p != q)[:3]
        assert [r.path_id for r in sorted((r for r in got if r.qid == q), key=lambda r: r.rank)] == [p for _, p in want]
    truth = exact_topk(paths, paths, 10, "frechet")
    every = topk_rerank(e, e, paths, paths.count(), 10, "frechet")
    q = {r.metric: r.value for r in topk_quality(truth, every, every, (10,)).collect()}
    assert q["HR@10"] == 1 and abs(q["delta_H10"]) < 1e-9 and q["delta_R10"] <= q["delta_H10"] + 1e-9
    assert hit_ratio(truth, truth, 10).first().value == 1
    near = embedding_pairs(e, block=20).count()
    assert near == paths.count() * (paths.count() - 1) // 2
    write_embeddings(e, str(tmp_path / "e"), m.fingerprint(), 4)
    assert read_embeddings(spark, str(tmp_path / "e"), m.fingerprint()).count() == e.count()
    with pytest.raises(ValueError):
        read_embeddings(spark, str(tmp_path / "e"), "other")
    register(spark, m, e)
    paths.createOrReplaceTempView("p")
    row = spark.sql("select path_dtw(a.pts, b.pts) d, path_hausdorff(a.pts, a.pts) z, encode_path(a.pts) e from p a join p b on a.path_id < b.path_id limit 1").first()
    assert row.d > 0 and row.z == 0 and len(row.e) == 6
    one = e.first().path_id
    assert spark.sql(f"select * from nearest_paths('{one}', 3)").count() == 3
    assert spark.sql("select medoid_path(path_id, pts) m from p").first().m
    assert spark.sql("select w.* from p, lateral walk_points(p.pts) w").count() == paths.agg(F.sum("n")).first()[0]


def test_synchronous_trainer_equals_one_task(spark, pool, grid):
    seeds, d = pool
    spec, how = ModelSpec(4, 1), TrainSpec(epochs=1, draws=3, batch=8, memory_scope="batch")
    a, b = fit(seeds, d, grid, spec, how), fit_sync(seeds, d, grid, spec, how, shards=3)
    for k in a.par:
        assert np.allclose(a.par[k], b.par[k], atol=1e-9)
    assert np.allclose(a.memory.cells()[2], b.memory.cells()[2], atol=1e-9)
    c = fit_averaged(seeds, d, grid, spec, how, shards=2)
    assert np.isfinite(c.par["Wc"]).all() and len(c.memory.cells()[0])


def test_indexes(spark, paths, grid):
    q = subcorpus(paths, 8)
    box = box_candidates(build_boxes(q, 500.0), build_boxes(paths, 500.0, 4), 0.0, 500.0)
    b = {r.path_id: r for r in build_boxes(paths, 500.0).collect()}
    ids = [r.path_id for r in q.collect()]
    want = {(x, y) for x in ids for y in b if x != y and b[y].xmin <= b[x].xmax and b[y].xmax >= b[x].xmin and b[y].ymin <= b[x].ymax and b[y].ymax >= b[x].ymin}
    got = [tuple(r) for r in box.collect()]
    assert set(got) == want and len(got) == len(want)
    assert involved(box, 8).first().candidates == len(want)
    truth = exact_topk(q, paths, 3, "hausdorff")
    safe = box_candidates(build_boxes(q, 500.0), build_boxes(paths, 500.0), recall_safe_reach(truth), 500.0)
    assert candidate_recall(truth, safe, 3).first().value == 1
    none = cell_candidates(q, build_postings(paths, grid), grid)
    wide = cell_candidates(q, build_postings(paths, grid), grid, 2)
    assert none.join(wide, ["qid", "path_id"], "left_anti").count() == 0 and wide.count() >= none.count()
    assert choose_filter(q, paths, grid).plan in ("box", "cell", "scan")
    assert plan_topk(q, paths, 3, "dtw").orderBy("qid", "rank").collect() == exact_topk(q, paths, 3, "dtw").orderBy("qid", "rank").collect()


def test_approximate_baselines(paths):
    q = subcorpus(paths, 6)
    got = {(r.qid, r.path_id): r.dist for r in snapped_hausdorff(q, paths, 5, 50.0).collect()}
    exact = {(r.qid, r.path_id): r.dist for r in exact_topk(q, paths, 100, "hausdorff").collect()}
    assert all(abs(v - exact[k]) <= 50 * math.sqrt(2) + 1e-9 for k, v in got.items())
    assert curve_lsh(q, paths, 5, "frechet", [400.0, 3200.0]).count() > 0
    with pytest.raises(ValueError):
        approximate(q, paths, 5, "erp", 100.0)


def reference_dbscan(n, near, min_pts):
    core = [i for i in range(n) if len(near[i]) + 1 >= min_pts]
    label, k = [-1] * n, 0
    for i in core:
        if label[i] < 0:
            stack, label[i] = [i], k
            while stack:
                for v in near[stack.pop()]:
                    if v in set(core) and label[v] < 0:
                        label[v] = k
                        stack.append(v)
            k += 1
    for i in range(n):
        if i not in set(core):
            c = [label[v] for v in near[i] if v in set(core)]
            label[i] = min(c) if c else -1
    return label


def test_clusters(spark):
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.normal(0, 1, (20, 2)), rng.normal(8, 1, (20, 2)), rng.uniform(-20, 20, (10, 2))])
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(2))
    names = [f"n{i:02d}" for i in range(50)]
    ids = spark.createDataFrame([(n,) for n in names], "path_id string")
    pairs = spark.createDataFrame([(names[i], names[j], float(d[i, j])) for i in range(50) for j in range(i + 1, 50)], "i string, j string, d double")
    for eps in (0.9, 1.5):
        near = [[j for j in range(50) if j != i and d[i, j] <= eps] for i in range(50)]
        got = {r.path_id: r.cluster for r in dbscan(ids, pairs, eps, 4).collect()}
        assert [got[n] for n in names] == reference_dbscan(50, near, 4)
    c = dbscan(ids, pairs.repartition(5), 1.5, 4)
    for noise in ("own_label", "singletons", "drop"):
        s = cluster_scores(c, c, noise).first()
        assert all(abs(v - 1) < 1e-9 for v in s)
    one = ids.select("path_id", F.lit(0).cast("long").alias("cluster"))
    assert cluster_scores(one, one).first().ari == 1
    assert cluster_curve(ids, pairs, [0.0, 100.0], 4).orderBy("eps").collect()[1].clusters == 1
    assert dbscan(ids, pairs, 0.0, 4).filter("cluster >= 0").count() == 0
    assert abs(matched_eps(pairs, pairs, 1.5) - 1.5) < 0.2
    shuffled = ids.select("path_id", (F.abs(F.hash("path_id")) % 3).cast("long").alias("cluster"))
    assert abs(cluster_scores(c, shuffled).first().ari) < 0.2


@pytest.mark.parametrize("local", [0, 1_000_000])
def test_components(spark, local):
    rng = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (160, 2))] + [(1000 + i, 1001 + i) for i in range(60)] + [(None, 3), (5, 5)] + [(2000, 2001 + i) for i in range(50)]
    root = {}

    def find(v):
        while root.setdefault(v, v) != v:
            v = root[v]
        return v

    for a, b in edges:
        if a is not None and a != b:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    df = spark.createDataFrame(edges, "u long, v long")
    got = {r.id: r.component for r in connected_components(df, Scratch(spark), local_edges=local).collect()}
    assert got == {v: find(v) for v in root}
    assert connected_components(df.limit(0), Scratch(spark), local_edges=local).count() == 0


def test_network(spark, sf, paths, grid):
    nodes, edges = cell_network(paths, grid)
    pairs = {tuple(r) for r in edges.collect()}
    assert pairs and all((b, a) in pairs for a, b in pairs)
    sim = simulate_paths(nodes, edges, 20, 5, 40.0)
    again = simulate_paths(nodes.repartition(3), edges.repartition(5), 20, 5, 40.0)
    assert sim.count() == 20 and sim.orderBy("path_id").collect() == again.orderBy("path_id").collect()
    step = sim.select(F.expr("aggregate(sequence(1, n - 1), 0D, (s, i) -> greatest(s, abs(pts[i].x - pts[i-1].x), abs(pts[i].y - pts[i-1].y)))").alias("s")).agg(F.max("s")).first()[0]
    assert step <= 100
    n, e = nearest_network(supplier_places(spark, sf), "s_suppkey")
    assert n.count() == 10 and e.groupBy("src").count().agg(F.min("count")).first()[0] >= 4


def test_costs_and_errors(spark, paths):
    ids = [r.path_id for r in paths.select("path_id").limit(2).collect()]
    n = {r.path_id: r.n for r in paths.collect()}
    row = distance_evaluations(spark.createDataFrame([tuple(ids)], "i string, j string"), paths).first()
    assert row.pairs == 1 and row.evaluations == n[ids[0]] * n[ids[1]]
    assert encode_steps(paths).first().steps == sum(n.values())
    e = model_error(spark.createDataFrame([(0.1 * i, 0.1 * i + 0.05) for i in range(20)], "g double, s double"))
    assert e.count() == 10 and all(abs(r.mean_error - 0.05) < 1e-9 for r in e.collect())


def test_sources_and_sinks(spark, paths, tmp_path):
    write_paths(paths, str(tmp_path / "p"), 3)
    assert spark.read.parquet(str(tmp_path / "p")).count() == paths.count()
    write_bucketed(paths.select("path_id", "n"), "bucketed_a", 4)
    write_bucketed(paths.select("path_id", "n"), "bucketed_b", 4)
    plan = spark.table("bucketed_a").hint("merge").join(spark.table("bucketed_b"), "path_id")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    (tmp_path / "c.csv").write_text("path_id,ord_ts,ord_tie,x,y\na,1,1,0.5,1\nb,1,1,oops,2\n")
    rows = read_points(spark, str(tmp_path / "c.csv"), "csv").orderBy("path_id").collect()
    assert rows[0].x == 0.5 and rows[1].x is None and rows[1]._bad_record
    (tmp_path / "j.json").write_text('{"path_id":"a","x":1.5,"y":2}\nnot json\n')
    assert read_points(spark, str(tmp_path / "j.json"), "json").filter("x = 1.5").count() == 1
    paths.select(F.col("path_id"), F.lit("1").alias("ord_ts"), F.lit("1").alias("ord_tie"), F.lit(1.0).alias("x"), F.lit(1.0).alias("y")).write.orc(str(tmp_path / "o"))
    assert read_points(spark, str(tmp_path / "o"), "orc").count() == paths.count()
    write_lists(paths.select("path_id"), str(tmp_path / "l"))
    assert spark.read.json(str(tmp_path / "l")).count() == paths.count()


def test_plans_hold_at_scale(spark, sf, paths, pool, grid):
    seeds, d = pool
    m = fit(seeds, d, grid, ModelSpec(4, 1), TrainSpec(epochs=1, draws=2))
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    e = text(embed(paths, m))
    assert "Exchange" not in e and "BatchEvalPython" not in e and "MapInArrow" in e
    t = text(topk(embed(paths, m), embed(paths, m), 5))
    assert "CartesianProduct" not in t and "BroadcastNestedLoopJoin" not in t
    w = text(weekly_walks(spark, sf))
    assert "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz,user_id:bigint,value:double,props:string>" in w


def test_text_walks_use_whole_texts(spark, tmp_path):
    texts = ["tree  bee\n" * 1000, "a" + " e" * 450, "one"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.path_id: r for r in VIEWS["text_walks"](spark, str(tmp_path)).collect()}
    for k, text in enumerate(texts):
        words = text.split()
        x, y = np.cumsum([len(w) - 5 for w in words]), np.cumsum([2 * w.count("e") - 1 for w in words])
        r = got[str(k)]
        assert r.n == len(words) and [(p.x, p.y) for p in r.pts] == list(zip(x, y))


def test_similarity_meets_smaller_ids_too(spark, sf):
    e = {r.vec_id: np.array(r.embedding, float) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()}
    got = {(r.i, r.j): r.g for r in embedding_similarity(spark, sf).collect()}
    assert got.keys() == {(i, j) for i in e if i % 20 == 0 for j in e if j != i}
    assert all(abs(g - np.exp(-np.linalg.norm(e[i] - e[j]))) < 1e-6 for (i, j), g in got.items())


def test_topk_ties_go_to_the_smallest_ids(spark):
    rows = [(f"p{i:05d}", [1.0, 2.0, 3.0]) for i in range(5999, -1, -1)] + [("near", [1.0, 2.0, 2.5]), ("far", [9.0, 9.0, 9.0])]
    e = spark.createDataFrame(rows, "path_id string, emb array<float>").coalesce(1)
    q = spark.createDataFrame([("p00002", [1.0, 2.0, 3.0]), ("near", [1.0, 2.0, 2.5])], "path_id string, emb array<float>")
    got = defaultdict(list)
    for r in sorted(topk(q, e, 5).collect(), key=lambda r: (r.qid, r["rank"])):
        got[r.qid].append((r.path_id, r.dist))
    assert got["p00002"] == [(f"p{i:05d}", 0.0) for i in (0, 1, 3, 4, 5)]
    assert got["near"] == [(f"p{i:05d}", 0.5) for i in range(5)]
    few = topk(q, e.filter("path_id in ('near', 'far', 'p00002')"), 5)
    assert few.count() == 4


def test_query_times_are_of_the_size_they_name(spark, sf):
    rows = query_time(spark, sf, sizes=(50, 1000), measures=("hausdorff",), n_queries=2, variants=("no_memory",), approximate_upto=0)
    assert {what.split("/")[2] for _, what, _ in rows} == {"50", "1000_replicated"}  # the view has 200 paths: more are copies, counted and named so
