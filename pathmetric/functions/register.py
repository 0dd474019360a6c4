"""SQL surface: scalar functions, an aggregate and table functions, each with a DataFrame twin."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import arrow_udf, udtf

from ..neural.train import Model
from .kernels import MEASURES, Paths, pair_distances

_POINTS = "array<struct<x:double,y:double>>"


def measure_udf(name: str):
    """Vectorised ``path_<name>(a, b)``: whole Arrow batches, no Python call per row."""
    m = MEASURES[name]

    @arrow_udf("double")
    def measured(a: pa.Array, b: pa.Array) -> pa.Array:
        p, q = Paths.from_arrow(a), Paths.from_arrow(b)
        at = np.arange(len(p))
        d = pair_distances(m, p, at, q, at)
        return pa.array(d, mask=np.isnan(d))

    return measured


def encode_udf(model: Model):
    """Vectorised ``encode_path(pts)`` of one model."""

    @arrow_udf("array<float>")
    def encoded(pts: pa.Array) -> pa.Array:
        p = Paths.from_arrow(pts)
        e = model.embed(p.x, p.y, p.off).astype(np.float32)
        return pa.ListArray.from_arrays(pa.array(np.arange(len(e) + 1) * model.spec.d, pa.int32()), pa.array(e.ravel()))

    return encoded


def medoid_udf(which: str = "hausdorff"):
    """Aggregate ``medoid_path(path_id, pts)``: the member with the least total distance in its group."""
    m = MEASURES[which]

    @arrow_udf("string")
    def medoid(ids: pa.Array, pts: pa.Array) -> str:
        p = Paths.from_arrow(pts)
        i, j = (x.ravel() for x in np.meshgrid(np.arange(len(p)), np.arange(len(p)), indexing="ij"))
        total = pair_distances(m, p, i, p, j).reshape(len(p), -1).sum(1)
        names = ids.to_pylist()
        return names[min(range(len(p)), key=lambda r: (total[r], names[r]))]

    return medoid


@udtf(returnType="place int, x double, y double")
class WalkPoints:
    """``walk_points(path)``: the points of a path as rows."""

    def eval(self, pts):
        for k, p in enumerate(pts or []):
            yield k, p["x"], p["y"]


def nearest_udtf(emb: DataFrame, most_rows: int = 1_000_000):
    """``nearest_paths(path_id, k)`` over embeddings small enough to travel with the function (checked)."""
    n = emb.count()
    if n > most_rows:
        raise ValueError("too many embeddings for a table function: use the search operator")
    table = emb.select("path_id", "emb").toArrow()
    ids = table.column("path_id").to_pylist()
    e = np.array(table.column("emb").to_pylist(), float)
    place = {p: k for k, p in enumerate(ids)}

    @udtf(returnType="rank int, path_id string, dist double")
    class NearestPaths:
        def eval(self, qid: str, k: int):
            if qid not in place:
                return
            d = np.sqrt(((e - e[place[qid]]) ** 2).sum(1))
            rows = sorted((x, p) for x, p in zip(d.tolist(), ids) if p != qid)[:k]
            for r, (x, p) in enumerate(rows, 1):
                yield r, p, x

    return NearestPaths


def register(spark: SparkSession, model: Model | None = None, emb: DataFrame | None = None) -> None:
    """Make the functions known to SQL."""
    for name in ("dtw", "hausdorff", "frechet", "erp"):
        spark.udf.register(f"path_{name}", measure_udf(name))
    spark.udf.register("medoid_path", medoid_udf())
    spark.udtf.register("walk_points", WalkPoints)
    if model is not None:
        spark.udf.register("encode_path", encode_udf(model))
    if emb is not None:
        spark.udtf.register("nearest_paths", nearest_udtf(emb))
