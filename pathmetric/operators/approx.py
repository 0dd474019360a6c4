"""Measure-specific approximate baselines: curve hashing and snapped points."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.exprs import simplify_repeats
from ..functions.kernels import Paths
from .components import Scratch
from .pairs import exact_topk, with_distance


def snapped_curve(pts, size: float, shift: tuple[float, float] = (0.0, 0.0)):
    """Centres of the cells of a shifted grid that a path passes, repeats in a row collapsed."""
    pts = F.col(pts) if isinstance(pts, str) else pts

    def snap(p):
        cx, cy = F.floor((p["x"] - shift[0]) / size), F.floor((p["y"] - shift[1]) / size)
        return F.struct((cx * size + size / 2 + shift[0]).alias("x"), (cy * size + size / 2 + shift[1]).alias("y"))

    return simplify_repeats(F.transform(pts, snap))


_BASE = np.uint64(0x9E3779B97F4A7C15)


def _scrambled(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit words (public finaliser constants)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _sequence_hashes(cells: np.ndarray, off: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each path's cells, repeats in a row once: a polynomial in the place among those kept."""
    new = np.ones(len(cells), bool)
    new[1:] = cells[1:] != cells[:-1]
    new[off[:-1][np.diff(off) > 0]] = True
    place = np.cumsum(new)
    total = np.concatenate([[0], place])
    place = place - 1 - np.repeat(total[off[:-1]], np.diff(off))
    power = np.full(int(place.max(initial=0)) + 1, _BASE)
    power[0] = 1
    term = np.where(new, _scrambled(cells.view(np.uint64) + _BASE) * np.multiply.accumulate(power)[place], np.uint64(0))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(term, dtype=np.uint64)])
    return _scrambled(sums[off[1:]] - sums[off[:-1]] + (total[off[1:]] - total[off[:-1]]).astype(np.uint64)).view(np.int64)


def curve_hashes(paths: DataFrame, sizes: Sequence[float], shifts: int = 4) -> DataFrame:
    """``path_id, level, table, hash``: one 64-bit hash of the snapped curve's cells for each resolution and shift.

    Shifts are fixed fractions of a cell, so every table is the same for queries and corpus.  All points of
    a batch are snapped at once.
    """
    tables = [(level, t, size, (t + 0.5) / shifts) for level, size in enumerate(sizes) for t in range(shifts)]

    def hashed(batches):
        for b in batches:
            p = Paths.from_arrow(b.column("pts"))
            for level, t, size, part in tables:
                cx, cy = np.floor((p.x - size * part) / size), np.floor((p.y - size * ((part * 0.618) % 1)) / size)
                h = _sequence_hashes(cx.astype(np.int64) * (1 << 32) + cy.astype(np.int64), p.off)
                same = lambda v: pa.array(np.full(b.num_rows, v, np.int32))
                yield pa.RecordBatch.from_arrays([b.column("path_id"), same(level), same(t), pa.array(h)], ["path_id", "level", "table", "hash"])

    return paths.select("path_id", "pts").mapInArrow(hashed, "path_id string, level int, table int, hash long")


def curve_collisions(queries: DataFrame, corpus: DataFrame, sizes: Sequence[float], shifts: int = 4) -> DataFrame:
    """``qid, path_id, level``: the finest level at which two paths share a hash (level 0 is the finest)."""
    q = curve_hashes(queries, sizes, shifts).withColumnRenamed("path_id", "qid")
    met = q.join(curve_hashes(corpus, sizes, shifts), ["level", "table", "hash"]).filter(F.col("qid") != F.col("path_id"))
    return met.groupBy("qid", "path_id").agg(F.min("level").alias("level"))


def curve_lsh(queries: DataFrame, corpus: DataFrame, k: int, which: str, sizes: Sequence[float], shifts: int = 4, candidates: DataFrame | None = None) -> DataFrame:
    """``qid, rank, path_id, dist``: by the finest colliding level, then by the distance of the snapped curves.

    For Fréchet and DTW.  ``dist`` is that of the curves snapped at the finest size.  A query with fewer than
    ``k`` collisions gets a shorter list.  Bucket sizes alone tell from which level on a query has its ``k``:
    coarser levels, where most paths share a hash, are not met by it.  With ``candidates(qid, path_id)``
    only those can collide, and are looked up one by one.
    """
    if which not in ("frechet", "dtw"):
        raise ValueError(f"curve hashing serves Fréchet and DTW, not {which}")
    scratch, place = Scratch(queries.sparkSession), ["level", "table", "hash"]
    stored = scratch.save(curve_hashes(corpus, sizes, shifts))
    asked = scratch.save(curve_hashes(queries, sizes, shifts).withColumnRenamed("path_id", "qid"))
    if candidates is None:
        held = stored.join(asked.select(*place).distinct(), place, "left_semi").groupBy(*place).agg(F.count("*").alias("held"))
        enough = asked.join(held.filter(F.col("held") > k), place).groupBy("qid").agg(F.min("level").alias("enough"))  # the query itself may be held
        asked = asked.join(enough, "qid", "left").filter(F.coalesce(F.col("level") <= F.col("enough"), F.lit(True))).drop("enough")
        met = asked.join(stored, place).filter(F.col("qid") != F.col("path_id"))
    else:
        met = candidates.select("qid", "path_id").join(asked, "qid").join(stored, ["path_id", *place])
    hits = scratch.save(met.groupBy("qid", "path_id").agg(F.min("level").alias("level")))
    snap = lambda df, i, p: df.select(F.col("path_id").alias(i), snapped_curve("pts", sizes[0]).alias(p))
    rows = hits.join(snap(queries, "qid", "pts_a"), "qid").join(snap(corpus, "path_id", "pts_b"), "path_id")
    rows = with_distance(rows, which, out="dist")
    w = Window.partitionBy("qid").orderBy("level", "dist", "path_id")
    top = rows.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return top.select("qid", F.col("rank").cast("long"), "path_id", "dist")


def snapped_paths(paths: DataFrame, size: float) -> DataFrame:
    """Paths as their distinct cell centres: each point moves by at most size/sqrt(2)."""
    return paths.select("path_id", F.array_distinct(snapped_curve("pts", size)).alias("pts")).select("path_id", F.size("pts").alias("n"), "pts")


def snapped_hausdorff(queries: DataFrame, corpus: DataFrame, k: int, size: float) -> DataFrame:
    """Nearest by the Hausdorff distance of distinct cell centres: off by at most size*sqrt(2)."""
    return exact_topk(snapped_paths(queries, size), snapped_paths(corpus, size), k, "hausdorff")


def approximate(queries: DataFrame, corpus: DataFrame, k: int, which: str, size: float, levels: int = 6, candidates: DataFrame | None = None) -> DataFrame:
    """The approximate baseline of a measure; ERP has none.  ``candidates`` narrow the curve hashes' collisions."""
    if which == "hausdorff":
        return snapped_hausdorff(queries, corpus, k, size)
    if which in ("frechet", "dtw"):
        return curve_lsh(queries, corpus, k, which, [size * 2**i for i in range(levels)], candidates=candidates)
    raise ValueError(f"no approximate algorithm for {which}")
