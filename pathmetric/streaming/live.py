"""Embeddings that follow a stream of events, and streaming path segments."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..neural.core import forward, make_batch
from ..neural.train import Model

_STATE = (
    "x long, y long, n long, late long, last_ts long, last_id long, h array<double>, c array<double>, "
    "buf_ts array<long>, buf_id array<long>, buf_dx array<long>, buf_dy array<long>"
)
#: Milliseconds after which a user with waiting points is looked at again.
WAIT_MS = 1000
_OUT = "user_id long, n long, late_points long, emb array<double>"


def event_steps(events: DataFrame) -> DataFrame:
    """``user_id, ts, event_id, dx, dy`` of an event stream; zoneless times are read in the session's zone."""
    k = F.from_json("props", "k int")["k"].cast("long")
    return events.select(
        "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id", (2 * k - 99).alias("dx"), (2 * F.floor("value") - 99).cast("long").alias("dy")
    )


def live_embeddings(events: DataFrame, model: Model, watermark: str = "10 minutes") -> DataFrame:
    """``user_id, n, late_points, emb``: each user's embedding, advanced point by point.

    The memory is frozen, so a user's state is the recurrent state, the position and the points the watermark
    has not passed: those wait and are consumed in the order of (ts, event_id).  Points behind the
    last one consumed are counted as late and never reordered silently (a timeout by event time would
    drop them before they are counted, so waiting users are looked at again by processing time).  While
    anybody waits the stream goes on, under ``availableNow`` too: stop it when the sources are read.
    """
    shared = model

    def advance(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        (user,) = key
        d = shared.spec.d
        if state.exists:
            x, y, n, late, last_ts, last_id, h, c, *buf = state.get
            h, c = np.array(h), np.array(c)
            rows = list(zip(*(list(b) for b in buf)))
        else:
            x, y = (((6 * user) % 41) - 20) * 100, ((user % 37) - 18) * 100
            n, late, last_ts, last_id, h, c, rows = 0, 0, -(1 << 62), -1, np.zeros(d), np.zeros(d), []
        for f in frames:
            for ts, i, dx, dy in zip(f["ts"], f["event_id"], f["dx"], f["dy"]):
                t = int(pd.Timestamp(ts).value // 1000)
                if (t, int(i)) <= (last_ts, last_id):
                    late += 1
                else:
                    rows.append((t, int(i), int(dx), int(dy)))
        rows.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        ready = [r for r in rows if r[0] < mark]
        rows = rows[len(ready) :]
        if ready:
            px = x + np.cumsum([r[2] for r in ready])
            py = y + np.cumsum([r[3] for r in ready])
            off = np.array([0, len(ready)])
            batch = make_batch(px.astype(float), py.astype(float), off, np.array([0]), shared.scale, shared.grid)
            out, _, _, cell = forward(shared.spec, shared.par, batch, shared.memory, start=(h[None], c[None]))
            h, c, n = out[0], cell[0], n + len(ready)
            x, y, (last_ts, last_id) = int(px[-1]), int(py[-1]), ready[-1][:2]
        buf = [list(b) for b in zip(*rows)] if rows else [[], [], [], []]
        state.update((int(x), int(y), int(n), int(late), int(last_ts), int(last_id), h.tolist(), c.tolist(), *buf))
        if rows:
            state.setTimeoutDuration(WAIT_MS)
        yield pd.DataFrame({"user_id": [user], "n": [n], "late_points": [late], "emb": [h.tolist()]})

    steps = event_steps(events).withWatermark("ts", watermark)
    return steps.groupBy("user_id").applyInPandasWithState(advance, _OUT, _STATE, "update", "ProcessingTimeTimeout")


def segment_steps(events: DataFrame, watermark: str = "10 minutes", kind: str = "session", size: str = "30 minutes", slide: str | None = None) -> DataFrame:
    """``user_id, window, n, recs``: tumbling, sliding or session windows of a user's steps, as they close."""
    steps = event_steps(events).withWatermark("ts", watermark)
    win = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide or size)
    record = F.collect_list(F.struct("ts", "event_id", "dx", "dy"))
    return steps.groupBy("user_id", win.alias("window")).agg(F.count("*").alias("n"), F.array_sort(record).alias("recs"))


def segment_paths(segments: DataFrame) -> DataFrame:
    """Paths of closed windows: positions are running sums from the window's start."""
    pt = F.struct(F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))
    start = F.array().cast("array<struct<x:double,y:double>>")
    last = lambda acc: F.when(F.size(acc) > 0, F.element_at(acc, -1)).otherwise(pt)
    walk = F.aggregate(
        "recs", start, lambda acc, r: F.array_append(acc, F.struct((last(acc)["x"] + r["dx"]).alias("x"), (last(acc)["y"] + r["dy"]).alias("y")))
    )
    name = F.concat_ws("|", F.col("user_id").cast("string"), F.date_format("window.start", "yyyyMMddHHmmss"))
    return segments.select(name.alias("path_id"), F.col("n").cast("int").alias("n"), walk.alias("pts"))


def session_paths(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Batch twin: session paths of an events table, built by the general path builder."""
    steps = event_steps(events)
    win = steps.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "dx", "dy"))).alias("recs"))
    return segment_paths(win.select("user_id", F.col("w").alias("window"), F.size("recs").alias("n"), "recs"))


def search_each_batch(stream: DataFrame, emb: DataFrame, model: Model, k: int, sink) -> object:
    """Start a query that embeds each batch of paths and hands its nearest stored paths to ``sink(df, epoch)``."""
    from ..operators.search import embed_and_search

    def one(batch: DataFrame, epoch: int) -> None:
        sink(embed_and_search(batch, model, emb, k), epoch)

    return stream.writeStream.foreachBatch(one).trigger(availableNow=True).start()
