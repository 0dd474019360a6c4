"""Every experiment runs at a small size and gives finite rows; new plans against plain versions."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathmetric.neural.core import GridMemory, ModelSpec, TrainSpec
from pathmetric.neural.train import train
from pathmetric.operators.components import Scratch, dense_numbers
from pathmetric.operators.grid import GridSpec
from pathmetric.operators.index import box_candidates, build_boxes, pack_tree, tree_candidates
from pathmetric.operators.pairs import exact_topk, pair_rows
from pathmetric.plans import planner
from pathmetric.plans import workloads as w
from pathmetric.sources.views import min_points, weekly_walks

SF = "/root/testdata/sf0.01"
_QUICK = TrainSpec(epochs=1, norm="exp", rate=5e-3)
_SPEC = ModelSpec(d=4, w=1)
SMALL = {
    "W1": dict(measures=("frechet", "hausdorff"), spec=_SPEC, how=_QUICK, seeds=20, size=100, queries=5),
    "W1_text": dict(measures=("frechet",), spec=_SPEC, how=_QUICK, seeds=10, size=60, queries=3),
    "W1_row": dict(measures=("erp",), spec=_SPEC, seeds=20, size=100, queries=5),
    "W2": dict(measures=("dtw",), spec=_SPEC, how=_QUICK, seeds=20, size=100, queries=5),
    "W3": dict(sizes=(100, 2500), measures=("frechet",), n_queries=5, brute_queries=3, variants=("full",), approximate_upto=100),
    "W4": dict(sizes=(200,), n_queries=10),
    "W5": dict(seeds=20, epochs=2, variants=("full", "pair_regression"), embed_paths=2500),
    "W6": dict(epochs=2, seeds=20),
    "W7": dict(values=(10, 20), how=_QUICK),
    "W8": dict(values=(4,), seeds=20, how=_QUICK),
    "W9": dict(values=(0, 1), seeds=20, how=_QUICK),
    "W10": dict(size=60, seeds=10),
    "W11": dict(size=100, shares=(0.05,)),
    "W12": dict(count=30, seeds=20, measures=("frechet",), how=_QUICK),
    "W13": dict(sample=100),
}


@pytest.mark.parametrize("name", list(w.ALL))
def test_experiments_run(spark, name):
    rows = w.ALL[name](spark, SF, **SMALL[name])
    assert rows and all(r[0] == name.split("_")[0] or r[0] in ("W1", "W2") for r in rows)
    assert all(np.isfinite(r[2]) for r in rows if r[2] is not None)
    assert len({r[:2] for r in rows}) == len(rows)


def test_replicated_corpora_hold_the_view_and_moved_copies(spark):
    p = min_points(weekly_walks(spark, SF)).select("path_id", "n", "pts")
    n = p.count()
    r = w.replicated(p, 3 * n, 10.0)
    assert r.count() == 3 * n and r.filter(~F.col("path_id").contains("~")).count() == n
    one = r.filter("path_id like '%~1'").select(F.regexp_replace("path_id", "~.*", "").alias("path_id"), F.col("pts").alias("moved")).join(p, "path_id")
    off = one.select((F.col("moved")[0]["x"] - F.col("pts")[0]["x"]).alias("d")).toPandas()["d"]
    assert (off.abs() <= 10).all() and off.std() > 1


def test_tree_blocks_and_pairs(spark):
    p = min_points(weekly_walks(spark, SF)).select("path_id", "n", "pts")
    q = p.filter("path_id like '1%'")
    rows = lambda df: sorted(map(tuple, df.collect()))
    boxes = build_boxes(p, 800.0)
    assert rows(tree_candidates(build_boxes(q, 800.0), pack_tree(boxes, 8), 50.0)) == rows(box_candidates(build_boxes(q, 800.0), boxes, 50.0))
    few = p.limit(70)
    ids = sorted(r.path_id for r in few.collect())
    assert rows(pair_rows(few, 16).select("i", "j")) == [(a, b) for a in ids for b in ids if a < b]


def test_plan_in_blocks_of_queries(spark, monkeypatch):
    p = min_points(weekly_walks(spark, SF)).select("path_id", "n", "pts")
    q = p.filter("path_id like '1%'")
    want = exact_topk(q, p, 3, "erp").orderBy("qid", "rank").collect()
    monkeypatch.setattr(planner, "BROADCAST_BYTES", 16_000)
    assert planner.choose_topk(q, p, "erp").plan == "blocks"
    assert planner.plan_topk(q, p, 3, "erp").orderBy("qid", "rank").collect() == want


def test_numbers_by_range(spark):
    df = spark.range(5000).select((F.col("id") * 7919 % 5003).alias("v"))
    got = dense_numbers(df, ["v"], "at", Scratch(spark)).orderBy("v").collect()
    assert [r["at"] for r in got] == list(range(5000))


def test_memory_of_a_vast_grid_is_as_large_as_its_written_cells():
    rng = np.random.default_rng(1)
    vast, small = GridMemory(100_000, 100_000, 3), GridMemory(200, 200, 3)
    for _ in range(5):
        cx, cy = rng.integers(50, 60, 40), rng.integers(50, 60, 40)
        rate, state = rng.random((40, 3)), rng.normal(size=(40, 3))
        vast.write(cx, cy, rate, state), small.write(cx, cy, rate, state)
    a, b = vast.window(np.arange(48, 62), np.arange(48, 62), 2), small.window(np.arange(48, 62), np.arange(48, 62), 2)
    assert all(np.array_equal(x, y) for x, y in zip(a, b)) and len(vast.v) <= 101
    assert all(np.array_equal(x, y) for x, y in zip(vast.cells(), small.cells()))


def test_early_stop_first_seeds_and_pair_weights():
    rng = np.random.default_rng(2)
    n, off = 24, np.arange(25) * 12
    x, y = rng.normal(size=24 * 12).cumsum(), rng.normal(size=24 * 12).cumsum()
    cx, cy = x.reshape(n, -1).mean(1), y.reshape(n, -1).mean(1)
    dist = np.hypot(cx[:, None] - cx, cy[:, None] - cy)
    grid, spec, how = GridSpec(-50, -50, 1.0, 100, 100), ModelSpec(d=4, memory=False), TrainSpec(epochs=30, draws=4, batch=8, norm="exp", rate=2e-2, patience=1)
    stopped = train(x, y, off, dist, grid, spec, how, tune=(x, y, off, dist))
    scores = [h["val_hr10"] for h in stopped.history]
    assert len(scores) < 30 and max(scores[:-2]) >= max(scores[-2:])
    part = train(x[: off[12]], y[: off[12]], off[:13], dist[:12, :12], grid, spec, how.with_(epochs=2))
    assert part.fingerprint() == train(x, y, off, dist, grid, spec, how.with_(epochs=2, first=12)).fingerprint()
    mse = how.with_(loss="mse", epochs=2)
    uniform = train(x, y, off, dist, grid, spec, mse)
    weights = np.full((n, n), 1 / 4)
    assert train(x, y, off, dist, grid, spec, mse, pair_weights=weights).fingerprint() == uniform.fingerprint()
    assert train(x, y, off, dist, grid, spec, mse, pair_weights=weights * rng.random((n, n))).fingerprint() != uniform.fingerprint()
