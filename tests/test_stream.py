import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathmetric.neural.core import ModelSpec
from pathmetric.neural.train import new_model
from pathmetric.operators.grid import GridSpec
from pathmetric.operators.learn import embed
from pathmetric.sources.tables import load, stream_points, stream_rate
from pathmetric.sources.views import walks
from pathmetric.streaming.live import live_embeddings, search_each_batch, segment_paths, segment_steps, session_paths


@pytest.fixture(scope="module")
def model():
    grid = GridSpec(-6000, -6000, 100.0, 120, 120)
    m = new_model(ModelSpec(4, 1), grid, np.array([0.0, 1000.0]), np.array([0.0, 1000.0]), 3)
    rng = np.random.default_rng(0)
    m.memory.write(np.arange(120), np.arange(120), np.full((120, 4), 0.6), rng.normal(size=(120, 4)))
    return m


def test_stream_equals_batch_and_counts_late_points(spark, sf, model, tmp_path):
    ev = load(spark, sf, "events")
    days = [r[0] for r in ev.select(F.to_date("ts").alias("d")).distinct().orderBy("d").collect()]
    src = str(tmp_path / "ev")
    cut = days[len(days) // 2]
    early, late = ev.filter(F.to_date("ts") < cut), ev.filter(F.to_date("ts") >= cut)
    # A point behind those already consumed, and one far ahead that lets the watermark pass all others.
    first = ev.orderBy("ts").limit(1)
    user = first.first().user_id
    ahead = ev.groupBy("user_id").agg(F.max("event_id").alias("event_id")).select(
        (F.col("event_id") + 10**9).alias("event_id"), F.lit("2030-01-01 00:00:00").cast("timestamp_ntz").alias("ts"), "user_id", F.lit("x").alias("event_type"), F.lit(0.0).alias("value"), F.lit('{"k": 1}').alias("props")
    )
    past = first.select((F.col("event_id") + 10**10).alias("event_id"), F.lit("2001-01-01 00:00:00").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props")
    for part in (early, late, past, ahead, ahead.withColumn("event_id", F.col("event_id") + 1)):
        part.select(ev.columns).coalesce(1).write.mode("append").parquet(src)
    got: dict = {}

    def keep(df, epoch):
        for r in df.collect():
            got[r.user_id] = r

    q = live_embeddings(stream_points(spark, src, ev.schema), model).writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    want = {int(r.path_id): (r.n, np.array(r.emb)) for r in walks(spark, sf).join(embed(walks(spark, sf), model), "path_id").collect()}
    done = lambda: got.keys() == want.keys() and got[user].late_points == 1 and all(got[u].n >= n for u, (n, _) in want.items())
    end = time.time() + 180
    while time.time() < end and q.isActive and not done():  # users with points ahead of the watermark wait on: the stream goes on
        time.sleep(1)
    assert q.exception() is None
    q.stop()
    assert got.keys() == want.keys()
    for u, (n, e) in want.items():
        assert got[u].n in (n, n + 1)  # the first of the points far ahead may have been consumed too
        assert got[u].late_points == (1 if u == user else 0)
        if got[u].n == n:
            assert np.allclose(got[u].emb, e, atol=1e-5)
    assert any(got[u].n == n for u, (n, _) in want.items())


def test_segments(spark, sf, tmp_path):
    ev = load(spark, sf, "events")
    src = str(tmp_path / "ev")
    ev.coalesce(1).write.parquet(src)
    for kind, slide in (("session", None), ("tumbling", None), ("sliding", "6 hours")):
        rows = []
        stream = segment_steps(stream_points(spark, src, ev.schema), kind=kind, size="12 hours", slide=slide)
        q = stream.writeStream.outputMode("append").foreachBatch(lambda df, _: rows.extend(segment_paths(df).collect())).option("checkpointLocation", str(tmp_path / kind)).trigger(availableNow=True).start()
        q.awaitTermination(120)
        assert q.exception() is None and rows
        if kind == "session":
            batch = {r.path_id: [tuple(p) for p in r.pts] for r in session_paths(ev, "12 hours").collect()}
            assert all(batch[r.path_id] == [tuple(p) for p in r.pts] for r in rows)


def test_search_each_batch_and_rate(spark, sf, model, tmp_path):
    w = walks(spark, sf)
    e = embed(w, model)
    w.write.parquet(str(tmp_path / "w"))
    seen = []
    search_each_batch(stream_points(spark, str(tmp_path / "w"), w.schema, 100), e, model, 2, lambda df, _: seen.extend(df.collect())).awaitTermination(120)
    assert len(seen) == 30
    assert stream_rate(spark).isStreaming
