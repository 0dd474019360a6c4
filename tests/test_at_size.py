"""Memory of a task where many queries meet many paths: the task's function is run here, on one large batch."""

import tracemalloc

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pathmetric.functions import kernels
from pathmetric.functions.kernels import Measure, Paths, Turned, measure, pair_distances, rough, summaries
from pathmetric.operators import index, pairs, search
from pathmetric.operators.components import Scratch
from pathmetric.operators.quality import topk_quality
from pathmetric.sources.views import walks, weekly_walks


class Caught:
    """Stands for a corpus; hands back the function that tasks would run."""

    def __init__(self, spark):
        self.sparkSession = spark

    def select(self, *_):
        return self

    def mapInArrow(self, f, _schema):
        return f


def peak_mb(task, *batches):
    tracemalloc.start()
    rows = sum(b.num_rows for b in task(iter(batches)))
    peak = tracemalloc.get_traced_memory()[1] / 1e6
    tracemalloc.stop()
    return rows, peak


@pytest.fixture(scope="module")
def many(spark):
    """2,000 queries, 5,000 paths of one point."""
    xy = np.random.default_rng(0).integers(0, 10_000, (5000, 2)).astype(float)
    ids = [f"p{i}" for i in range(5000)]
    pts = [[{"x": x, "y": y}] for x, y in xy]
    kind = pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))
    batch = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(pts, kind), pa.array(xy.tolist(), pa.list_(pa.float32()))], ["path_id", "pts", "emb"])
    queries = spark.createDataFrame(pa.Table.from_batches([batch.slice(0, 2000)])).selectExpr("*", "1 as n")
    return queries, batch


@pytest.mark.parametrize(
    "which, prune",
    [
        ("frechet", True),
        ("erp", True),
        ("hausdorff", True),
        ("dtw", True),
        ("hausdorff", False),
        ("dtw", False),
        ("erp", False),
        ("frechet", False),
    ],
)
def test_memory_of_exact_search(spark, many, monkeypatch, which, prune):
    queries, batch = many
    monkeypatch.setattr(pairs, "ranked", lambda rows, k: rows)
    rows, peak = peak_mb(pairs.exact_topk(queries, Caught(spark), 10, which, prune), batch)
    assert rows == 20_000 and peak < 100


def test_memory_of_search_by_embedding(spark, many, monkeypatch):
    queries, batch = many
    monkeypatch.setattr(search, "ranked", lambda rows, k: rows)
    rows, peak = peak_mb(search.topk(queries, Caught(spark), 10), batch)
    assert rows == 20_000 and peak < 100


def from_sql(sf, name):
    import duckdb
    import __spark_entry__

    c = duckdb.connect()
    for t in ("orders", "events"):
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return sorted(c.sql(__spark_entry__.oracle_sql()[name]).fetchall())


def test_rank_weights_come_from_a_table(spark, sf):
    import __spark_entry__

    got = __spark_entry__.queries()["rank_weight_rows"](spark, sf)
    assert got.inputFiles() and sorted(map(tuple, got.collect())) == from_sql(sf, "rank_weight_rows")


def test_cell_candidates_meet_once(spark, sf, monkeypatch):
    """Each pair comes from one task: nothing is joined or made distinct, unless the queries are too many to broadcast."""
    import __spark_entry__

    run = __spark_entry__.queries()["cell_candidates"]
    got = run(spark, sf)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and plan.count("Aggregate") == 2  # of points to paths, of cells to paths
    want = from_sql(sf, "cell_candidates")
    assert sorted(map(tuple, got.collect())) == want
    monkeypatch.setattr(index, "FLAGS_AT_ONCE", 20)
    assert sorted(map(tuple, run(spark, sf).collect())) == want
    monkeypatch.setattr(index, "BROADCAST_BYTES", 0)
    assert sorted(map(tuple, run(spark, sf).collect())) == want


@pytest.mark.parametrize("which, eps", [("hausdorff", 700.0), ("frechet", 900.0), ("dtw", 9000.0), ("hausdorff", 0.0)])
def test_pairs_within(spark, sf, which, eps):
    p = Scratch(spark).save(walks(spark, sf).unionByName(weekly_walks(spark, sf)))
    rows = lambda df: sorted(map(tuple, df.filter(F.col("d") <= eps).collect()))
    want = rows(pairs.pair_matrix(p, which))
    assert rows(pairs.pairs_within(p, which, eps, block=3)) == want and (want or not eps)
    with pytest.raises(ValueError):
        pairs.pairs_within(p, "erp", eps)


@pytest.mark.parametrize("name", ["cluster_count_curve", "cluster_scores", "embedding_cluster_agreement"])
def test_clusters_need_no_whole_matrix(spark, sf, monkeypatch, name):
    import __spark_entry__
    from pathmetric.operators import components

    monkeypatch.setattr(pairs, "PAIR_BUDGET", 50)
    monkeypatch.setattr(components, "LINKS_AT_ONCE", 5)
    assert sorted(map(tuple, __spark_entry__.queries()[name](spark, sf).collect())) == from_sql(sf, name)


@pytest.mark.parametrize("which, options, share", [("dtw", {}, 0.6), ("erp", {}, 0.8), ("erp", {"gap": (30.0, -7.0)}, 0.8), ("hausdorff", {}, 0.8), ("frechet", {}, 0.9), ("hausdorff", {"directed": True}, 0.0)])
def test_bounds_are_close_and_never_above(which, options, share):
    rng = np.random.default_rng(1)
    p = Paths.from_lists([rng.integers(-9, 9, 2) * 30 + rng.normal(size=(rng.integers(1, 9), 2)).cumsum(0) * 20 for _ in range(120)])
    i, j = (x.ravel() for x in np.meshgrid(np.arange(120), np.arange(120)))
    m = measure(which, **options)
    s = summaries(p, m.options.get("gap", (0.0, 0.0)))
    d, bound = pair_distances(m, p, i, p, j), m.lower_bound(s[i], s[j])
    assert (bound <= d).all() and np.median((bound / np.maximum(d, 1e-9))[i != j]) > share


def test_quality_computes_its_lists_once(spark):
    rows = spark.createDataFrame([("q", k, f"p{k}", float(k)) for k in range(1, 51)], "qid string, rank long, path_id string, dist double")
    seen = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    got = topk_quality(rows.mapInArrow(counted, rows.schema), rows, rows).collect()
    assert seen.value == 50 and {r.metric: r.value for r in got}["HR@50"] == 1


@pytest.mark.parametrize("which", ["hausdorff", "frechet", "dtw", "erp"])
def test_far_blocks_are_left_out_whole(spark, many, monkeypatch, which):
    queries, batch = many
    monkeypatch.setattr(pairs, "ranked", lambda rows, k: rows)
    bounded, plain = [], Measure.lower_bound

    def counted(self, p, q):
        out = plain(self, p, q)
        bounded.append(out.size)
        return out

    monkeypatch.setattr(Measure, "lower_bound", counted)
    answer = lambda prune: sorted(r for b in pairs.exact_topk(queries, Caught(spark), 10, which, prune)(iter([batch])) for r in zip(*b.to_pydict().values()))
    assert answer(True) == answer(False) and sum(bounded) < 2000 * 5000 / 3


def test_searches_compute_their_queries_once(spark, many):
    queries, _ = many
    few, seen = queries.limit(20), spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    assert pairs.exact_topk(few.mapInArrow(counted, few.schema), few, 3, "dtw").count() == 60 and seen.value == 20
    assert search.topk(few.mapInArrow(counted, few.schema), few, 3).count() == 60 and seen.value == 40


@pytest.mark.parametrize("low, high, n", [(1, 9, 400), (30, 60, 100), (200, 300, 3)])
def test_hausdorff_in_slices_equals_the_plain_form(low, high, n):
    rng = np.random.default_rng(2)
    p = [rng.normal(size=(rng.integers(low, high), 2)) for _ in range(n)] + [np.zeros((0, 2))]
    i, j = rng.integers(0, n + 1, (2, 4 * n))
    gap = lambda a, b: ((a[:, None] - b[None]) ** 2).sum(2)
    for directed in (False, True):
        got = pair_distances(measure("hausdorff", directed=directed), Paths.from_lists(p), i, Paths.from_lists(p), j)
        want = [np.nan if not (len(p[a]) and len(p[b])) else np.sqrt(max(gap(p[a], p[b]).min(1).max(), 0 if directed else gap(p[a], p[b]).min(0).max())) for a, b in zip(i, j)]
        assert np.array_equal(got, want, equal_nan=True)


def test_pairs_within_ships_a_path_seldom(spark, sf, monkeypatch):
    """A few hundred paths fill few blocks: small tiles made a block of nearly every path, which met those of up to 80 tiles."""
    p = Scratch(spark).save(weekly_walks(spark, sf).limit(70))
    saved, plain = [], Scratch.save
    monkeypatch.setattr(Scratch, "save", lambda self, df: saved.append(plain(self, df)) or saved[-1])
    got = pairs.pairs_within(p, "hausdorff", 900.0)
    held = next(x for x in saved if "held" in x.columns)
    assert held.count() < 40 and held.select(F.sum(F.size("held"))).first()[0] == 70
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, pairs.pair_matrix(p, "hausdorff").filter("d <= 900").collect()))
    monkeypatch.setattr(pairs, "WITHIN_POINTS", 100)
    assert sorted(map(tuple, pairs.pairs_within(p, "hausdorff", 900.0).collect())) == sorted(map(tuple, got.collect()))


def test_overlap_builds_paths_once_and_fetches_ten(spark, sf, monkeypatch):
    from pathmetric.plans import catalog

    asked = []
    monkeypatch.setattr(catalog, "topk", lambda q, e, k: asked.append(k) or search.topk(q, e, k))
    got = catalog.QUERIES["setop_overlap"](spark, sf)
    files = got.inputFiles()
    assert asked == [10] and files and all("/scratch-" in f for f in files)
    assert sorted(map(tuple, got.collect())) == from_sql(sf, "setop_overlap")


@pytest.mark.parametrize("which, options", [("dtw", {}), ("erp", {}), ("erp", {"gap": (30.0, -7.0)}), ("hausdorff", {}), ("frechet", {}), ("hausdorff", {"directed": True})])
@pytest.mark.parametrize("scale, shift", [(1.0, 0.0), (1e-3, 4e6), (1e9, 1.0)])
def test_single_precision_holds_the_distance(which, options, scale, shift):
    rng = np.random.default_rng(3)
    p = [rng.normal(size=(rng.integers(1, 30), 2)).cumsum(0) * scale + shift for _ in range(60)] + [np.zeros((0, 2)), np.array([[np.nan, 0.0], [1.0, 1.0]])]
    a, m, n = Paths.from_lists(p), measure(which, **options), len(p)
    low, high = rough(m, a, np.arange(n), Turned(a, m.options.get("gap", (0.0, 0.0))))
    with np.errstate(invalid="ignore"):
        d = pair_distances(m, a, np.repeat(np.arange(n), n), a, np.tile(np.arange(n), n)).reshape(n, n)
    assert (np.isnan(d) | ((low <= d) & (d <= high))).all() and np.isinf(low[60:]).all() and np.isinf(low[:, 60:]).all()
    assert (high - low)[:60, :60].max() < 1e-3 * max(np.nanmax(d), shift)


@pytest.mark.parametrize("which", ["hausdorff", "frechet", "dtw", "erp"])
def test_brute_force_measures_few_pairs_twice(spark, many, monkeypatch, which):
    """All pairs in single precision; only those that may be among the best in double precision."""
    queries, batch = many
    monkeypatch.setattr(pairs, "ranked", lambda rows, k: rows)
    exact, once = [], []
    monkeypatch.setattr(pairs, "pair_distances", lambda m, a, i, b, j: exact.append(len(i)) or pair_distances(m, a, i, b, j))
    monkeypatch.setattr(pairs, "rough", lambda m, a, rows, b: once.append(len(rows) * b.size) or rough(m, a, rows, b))
    assert sum(b.num_rows for b in pairs.exact_topk(queries, Caught(spark), 10, which, False)(iter([batch]))) == 20_000
    assert sum(once) == 2000 * 5000 and sum(exact) < 2000 * 5000 / 100


@pytest.mark.parametrize("which", ["hausdorff", "frechet", "dtw", "erp"])
def test_brute_force_builds_paths_once(spark, sf, which):
    import __spark_entry__

    got = __spark_entry__.queries()[f"brute_force_topk_{which}"](spark, sf)
    files = got.inputFiles()
    assert files and all("/scratch-" in f for f in files)
    assert sorted(map(tuple, got.collect())) == from_sql(sf, f"brute_force_topk_{which}")


@pytest.mark.parametrize("which", ["hausdorff", "frechet", "dtw", "erp"])
@pytest.mark.parametrize("few, long", [(3, 20_000), (400, 500)])
def test_memory_of_single_precision_with_long_paths(which, few, long):
    rng = np.random.default_rng(4)
    p = Paths.from_lists([rng.normal(size=(n, 2)).cumsum(0) for n in [*rng.integers(1, 9, 400), *[long] * few]])
    m, last = measure(which), np.array([399, len(p) - 1]) if long < 1000 else np.array([399])
    tracemalloc.start()
    low, high = rough(m, p, last, Turned(p, (0.0, 0.0)))
    assert tracemalloc.get_traced_memory()[1] < 50e6
    tracemalloc.stop()
    d = pair_distances(m, p, np.repeat(last, len(p)), p, np.tile(np.arange(len(p)), len(last))).reshape(low.shape)
    assert ((low <= d) & (d <= high)).all()


@pytest.mark.parametrize("which", ["dtw", "frechet", "erp"])
def test_single_precision_cuts_its_tables_once_a_shape(which, monkeypatch):
    """Pieces of the tables were cut, and two points' differences spread over all pairs, for each path and diagonal anew."""
    rng, shapes, plain = np.random.default_rng(5), [], kernels.Room.cut

    def cut(self, *shape):
        shapes.append((shape in self.cuts, len(self.cuts)))
        return plain(self, *shape)

    monkeypatch.setattr(kernels.Room, "cut", cut)
    monkeypatch.setattr(kernels, "SHAPES", 6)
    p = Paths.from_lists([rng.normal(size=(n, 2)).cumsum(0) for n in [*[7] * 30, *range(1, 11)]])
    m, rows = measure(which), np.arange(40)
    low, high = rough(m, p, rows, Turned(p, (0.0, 0.0)))
    d = pair_distances(m, p, np.repeat(rows, 40), p, np.tile(rows, 40)).reshape(40, 40)
    assert ((low <= d) & (d <= high)).all()
    assert len(shapes) == 40 and [s for s, _ in shapes].count(False) == 11 and max(n for _, n in shapes) == 6


@pytest.mark.parametrize("scale, shift", [(1.0, 0.0), (1e-3, 4e6), (1e-20, 0.0), (1e12, 7.0), (1e-40, 0.0), (0.0, 3.0)])
def test_hausdorff_within_measures_few_points(scale, shift, monkeypatch):
    """Only points that may be the farthest of a pair are measured; all of both paths were, for every pair whose boxes are near."""
    rng, seen, plain = np.random.default_rng(6), [], kernels._farthest
    monkeypatch.setattr(kernels, "_farthest", lambda p, q, held, table: seen.extend(len(h[1]) for h in held) or plain(p, q, held, table))
    lists = [rng.integers(-9, 9, 2) * 100 * scale + shift + (2 * rng.integers(0, 100, (rng.integers(1, 80), 2)) - 99).cumsum(0) * scale for _ in range(150)]
    p = Paths.from_lists(lists)
    i, j = (x.ravel() for x in np.meshgrid(np.arange(150), np.arange(150), indexing="ij"))
    d = pair_distances(measure("hausdorff"), p, i, p, j).reshape(150, 150)
    for eps in (np.median(d), 0.0, d.max(), d.max() * 100):
        for size in (1 << 23, 2000):
            monkeypatch.setattr(kernels, "FIELD_SIZE", size)
            want = rng.random(d.shape) < 0.9
            a, b, got = kernels.hausdorff_within(p, p, want, float(eps))
            at = np.nonzero(want & (d <= eps))
            assert np.array_equal(a, at[0]) and np.array_equal(b, at[1]) and np.array_equal(got, d[at])
    if scale in (1.0, 1e12):
        monkeypatch.setattr(kernels, "FIELD_SIZE", 1 << 23)
        seen.clear()
        kernels.hausdorff_within(p, p, np.ones(d.shape, bool), float(np.median(d)))
        assert sum(seen) < 10 * (d <= np.median(d)).sum()


def test_pairs_within_passes_over_points_that_are_not_finite(spark):
    pts = [[(0.0, 0.0), (5.0, 5.0)], [(1.0, 0.0)], [(float("nan"), 0.0), (1.0, 1.0)], [(2.0, 2.0), (3.0, float("inf"))], []]
    p = spark.createDataFrame([(f"p{k}", [{"x": x, "y": y} for x, y in v]) for k, v in enumerate(pts)], "path_id string, pts array<struct<x:double,y:double>>")
    assert [tuple(r) for r in pairs.pairs_within(p.filter("path_id <> 'p2'"), "hausdorff", 9.0).collect()] == [("p0", "p1", 41**0.5)]


def test_clusters_write_no_pairs_again(spark, monkeypatch):
    """Pairs that are written are read where they lie; they were written again, and again beside what tells their cores."""
    from pathmetric.operators import cluster

    ids = spark.createDataFrame([(f"p{k}",) for k in range(40)], "path_id string")
    links = [(f"p{k}", f"p{k + 1}", 1.0) for k in range(0, 20)] + [("p30", "p31", 2.0)]
    d = Scratch(spark).save(spark.createDataFrame(links, "i string, j string, d double"))
    saved, plain = [], Scratch.save
    monkeypatch.setattr(Scratch, "save", lambda self, df: saved.append(df.columns) or plain(self, df))
    got = sorted(map(tuple, cluster.dbscan(ids, d, 1.0, 3).collect()))
    assert not [c for c in saved if {"i", "j"} <= set(c)]
    monkeypatch.setattr(cluster, "BROADCAST_CORES", 0)
    assert sorted(map(tuple, cluster.dbscan(ids, d.select("i", "j", "d"), 1.0, 3).collect())) == got
    assert sum(c for _, _, c in got) == 19 and sum(c == 0 for _, c, _ in got) == 21
