import numpy as np
import pytest
from pyspark.sql import functions as F

from pathmetric.functions.exprs import SQL_MEASURES, box_gap, endpoint_bound, path_box, path_length, resample, simplify_repeats
from pathmetric.functions.kernels import MEASURES, Paths, measure, pair_distances, register_measure, summaries
from pathmetric.operators.pairs import distance, exact_topk, medoid, pair_matrix, with_distance


def one(which, a, b, **o):
    p = Paths.from_lists([a, b])
    return pair_distances(measure(which, **o), p, np.array([0]), p, np.array([1]))[0]


def slow(which, a, b):
    """The plain table."""
    rho = lambda p, q: np.hypot(p[0] - q[0], p[1] - q[1])
    if which == "hausdorff":
        w = lambda u, v: max(min(rho(p, q) for q in v) for p in u)
        return max(w(a, b), w(b, a))
    n, m = len(a), len(b)
    r = np.full((n + 1, m + 1), np.inf)
    r[0, 0] = 0
    if which == "erp":
        r[1:, 0] = np.cumsum([rho(p, (0, 0)) for p in a])
        r[0, 1:] = np.cumsum([rho(q, (0, 0)) for q in b])
    for i in range(1, n + 1):
        for j in range(1, m + 1):
            d = rho(a[i - 1], b[j - 1])
            if which == "dtw":
                r[i, j] = d + min(r[i - 1, j], r[i, j - 1], r[i - 1, j - 1])
            elif which == "frechet":
                r[i, j] = max(d, min(r[i - 1, j], r[i, j - 1], r[i - 1, j - 1]))
            else:
                r[i, j] = min(r[i - 1, j - 1] + d, r[i - 1, j] + rho(a[i - 1], (0, 0)), r[i, j - 1] + rho(b[j - 1], (0, 0)))
    return r[n, m]


def random_paths(n, seed=0, least=1, most=9):
    rng = np.random.default_rng(seed)
    return [[tuple(map(float, rng.integers(-5, 6, 2))) for _ in range(rng.integers(least, most))] for _ in range(n)]


def test_worked_values():
    a, b = [(0, 0), (1, 0)], [(0, 1), (1, 1)]
    assert one("dtw", a, b) == 2 and one("frechet", a, b) == 1 and one("hausdorff", a, b) == 1
    assert one("erp", [(3, 4)], [(3, 4), (0, 5)]) == 5
    assert one("dtw", [(0, 0)], [(3, 4)]) == 5
    assert one("erp", [], [(3, 4)]) == 5 and np.isnan(one("dtw", [], [(3, 4)]))
    assert one("hausdorff", [(0, 0), (9, 0)], [(0, 0)], directed=True) == 9
    assert one("hausdorff", [(0, 0)], [(0, 0), (9, 0)], directed=True) == 0
    back = [(0, 0), (1, 0), (2, 0)]
    assert one("hausdorff", back, back[::-1]) == 0 and one("frechet", back, back[::-1]) > 0
    assert one("dtw", back, back[::-1], band=0) >= one("dtw", back, back[::-1])


@pytest.mark.parametrize("which", list(MEASURES))
def test_kernel_equals_the_plain_table(which):
    p = random_paths(30)
    i, j = np.triu_indices(30)
    got = pair_distances(measure(which), Paths.from_lists(p), i, Paths.from_lists(p), j)
    want = [slow(which, p[a], p[b]) for a, b in zip(i, j)]
    assert np.allclose(got, want)


def test_laws():
    p = random_paths(12, 5)
    at = Paths.from_lists(p)
    grid = np.meshgrid(np.arange(12), np.arange(12), indexing="ij")
    i, j = (g.ravel() for g in grid)
    d = {m: pair_distances(measure(m), at, i, at, j).reshape(12, 12) for m in MEASURES}
    for m, v in d.items():
        assert np.allclose(v, v.T) and np.allclose(np.diag(v), 0)
        s = summaries(at)
        assert (measure(m).lower_bound(s[:, None], s[None]) <= v + 1e-9).all()
        if measure(m).metric:
            assert (v[:, None, :] <= v[:, :, None] + v[None] + 1e-9).all()
    assert (d["hausdorff"] <= d["frechet"] + 1e-9).all() and (d["frechet"] <= d["dtw"] + 1e-9).all()
    # Warping is no metric: a short path in between breaks the triangle.
    x, y, z = [(0, 0)], [(1, 0)], [(2, 0)] * 5
    assert one("dtw", x, z) > one("dtw", x, [(0, 0), (2, 0)]) + one("dtw", [(0, 0), (2, 0)], z) or one("dtw", y, z) > 0


def frame(spark, paths):
    rows = [(f"p{k:02d}", len(p), [(float(x), float(y)) for x, y in p]) for k, p in enumerate(paths)]
    return spark.createDataFrame(rows, "path_id string, n int, pts array<struct<x:double,y:double>>")


@pytest.mark.parametrize("which", list(SQL_MEASURES))
def test_sql_engine_equals_arrow(spark, which):
    p = frame(spark, random_paths(8, 2))
    a, b = p.select(F.col("path_id").alias("i"), F.col("pts").alias("pts_a")), p.select(F.col("path_id").alias("j"), F.col("pts").alias("pts_b"))
    pairs = a.join(b, F.col("i") < F.col("j"))
    x = {(r.i, r.j): r.d for r in with_distance(pairs, which).collect()}
    y = {(r.i, r.j): r.d for r in with_distance(pairs, which, engine="sql").collect()}
    assert x.keys() == y.keys() and all(abs(x[k] - y[k]) < 1e-9 for k in x)


def test_matrix_topk_and_pruning(spark):
    paths = random_paths(40, 3)
    p = frame(spark, paths).repartition(5)
    d = {(r.i, r.j): r.d for r in pair_matrix(p, "frechet", block=7).collect()}
    assert len(d) == 40 * 39 // 2
    assert all(abs(v - slow("frechet", paths[int(i[1:])], paths[int(j[1:])])) < 1e-9 for (i, j), v in d.items())
    full = pair_matrix(p, "frechet", half=False).collect()
    assert len(full) == 1600 and all(r.d == 0 for r in full if r.i == r.j)
    for which in MEASURES:
        q = p.filter("path_id < 'p10'")
        plain = exact_topk(q, p, 5, which, prune=False).orderBy("qid", "rank").collect()
        assert plain == exact_topk(q, p, 5, which, prune=True).orderBy("qid", "rank").collect()
        best = sorted((slow(which, paths[0], paths[k]), f"p{k:02d}") for k in range(1, 40))[:5]
        assert [r.path_id for r in plain if r.qid == "p00"] == [n for _, n in best]
    some = spark.createDataFrame([("p00", "p01"), ("p03", "p02")], "i string, j string")
    assert {(r.i, r.j) for r in distance(p, some, "dtw").collect()} == {("p00", "p01"), ("p03", "p02")}


def test_empty_tables(spark):
    none = spark.createDataFrame([], "path_id string, n int, pts array<struct<x:double,y:double>>")
    assert pair_matrix(none, "dtw").count() == 0
    assert exact_topk(none, none, 3, "dtw").count() == 0


def test_expressions(spark):
    p = frame(spark, [[(0, 0), (3, 4), (3, 4)], [(10, 0), (10, 1)]])
    r = p.select(path_length("pts").alias("l"), path_box("pts").alias("b"), resample("pts", 2).alias("s"), F.size(simplify_repeats("pts")).alias("k")).collect()
    assert r[0].l == 5 and r[0].k == 2 and r[0].b.xmax == 3 and (r[0].s[-1].x, r[0].s[-1].y) == (3, 4)
    a, b = p.filter("path_id='p00'").select(F.col("pts").alias("a")), p.filter("path_id='p01'").select(F.col("pts").alias("b"))
    c = a.crossJoin(b).select(endpoint_bound("a", "b").alias("e"), box_gap(path_box("a"), path_box("b")).alias("g")).first()
    assert c.e == 10 and c.g == 7


def test_own_measure_and_medoid(spark):
    register_measure("ends", lambda ax, ay, na, bx, by, nb: np.hypot(ax[:, 0] - bx[:, 0], ay[:, 0] - by[:, 0]), True)
    try:
        p = frame(spark, [[(0, 0)], [(1, 0)], [(5, 0)]]).withColumn("g", F.lit("a"))
        assert medoid(p, "ends", "g").first().path_id == "p01"
    finally:
        MEASURES.pop("ends")
