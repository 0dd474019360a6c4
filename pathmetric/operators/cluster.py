"""Density clustering over pair distances."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import Scratch, connected_components, dense_numbers, spanning

#: Neighbours (itself included) that make a path a core.
MIN_POINTS = 10
#: Most cores whose ids go to all tasks; more are joined by a shuffle of the pairs.
BROADCAST_CORES = 1 << 18


def dbscan(ids: DataFrame, pairs: DataFrame, eps: float, min_pts: int = MIN_POINTS) -> DataFrame:
    """``path_id, cluster, core``: clusters are numbered from 0 by their smallest core, noise is -1.

    ``pairs(i, j, d)`` holds each pair once.  Cores within ``eps`` of each other form components; a border path
    joins the smallest adjacent cluster, so the answer does not depend on any order.
    """
    scratch = Scratch(pairs.sparkSession)
    near = pairs.filter(F.col("d") <= eps).select("i", "j")
    near = near if hasattr(pairs, "scratch_path") else scratch.save(near)  # what is written is not written again
    degree = near.select(F.explode(F.array("i", "j")).alias("i")).groupBy("i").agg((F.count("*") + 1).alias("n"))
    ids = scratch.save(ids.select("path_id"))
    named = ids.join(degree, F.col("path_id") == F.col("i"), "left")
    cores = scratch.save(named.filter(F.coalesce("n", F.lit(1)) >= min_pts).select(F.col("path_id").alias("core")))
    few = cores.count() <= BROADCAST_CORES
    is_core = lambda c: (F.broadcast if few else lambda df: df)(cores.select(F.col("core").alias(c), F.lit(True).alias("core_" + c)))
    told = near.join(is_core("i"), "i", "left").join(is_core("j"), "j", "left")
    told = told if few else scratch.save(told)
    links = told.filter("core_i and core_j").select(F.col("i").alias("u"), F.col("j").alias("v")).mapInArrow(spanning, "u {0}, v {0}".format(dict(near.dtypes)["i"]))
    comps = connected_components(links, scratch)
    member = cores.join(comps, F.col("core") == F.col("id"), "left").select("core", F.coalesce("component", "core").alias("root"))
    member = scratch.save(member)
    # A path that is no core has fewer than ``min_pts`` neighbours.
    edge = told.filter("core_i is null and core_j").select("i", "j").unionByName(told.filter("core_i and core_j is null").select(F.col("j").alias("i"), F.col("i").alias("j")))
    border = edge.join(member, F.col("j") == F.col("core")).groupBy("i").agg(F.min("root").alias("near_root"))
    out = ids.join(member, F.col("path_id") == F.col("core"), "left").join(border, F.col("path_id") == F.col("i"), "left")
    out = out.select("path_id", F.coalesce("root", "near_root").alias("root"), F.col("core").isNotNull().alias("core"))
    number = dense_numbers(member.select("root").distinct(), ["root"], "cluster", scratch)
    return scratch.save(out.join(number, "root", "left").select("path_id", F.coalesce("cluster", F.lit(-1)).cast("long").alias("cluster"), "core"))


def cluster_curve(ids: DataFrame, pairs: DataFrame, eps_list: Sequence[float], min_pts: int = MIN_POINTS) -> DataFrame:
    """``eps, clusters, noise``: number of clusters and of noise paths for each ``eps``."""
    out = None
    for eps in eps_list:
        c = dbscan(ids, pairs, eps, min_pts)
        row = c.agg(F.countDistinct(F.when(F.col("cluster") >= 0, F.col("cluster"))).alias("clusters"), F.count(F.when(F.col("cluster") < 0, 1)).alias("noise"))
        row = row.select(F.lit(float(eps)).alias("eps"), "clusters", "noise")
        out = row if out is None else out.unionByName(row)
    return out


def matched_eps(exact: DataFrame, other: DataFrame, eps: float) -> float:
    """The other scale's ``eps`` that holds the same share of pairs, to one pair in 100,000 (a mergeable sketch)."""
    share = exact.agg(F.avg((F.col("d") <= eps).cast("double"))).first()[0] or 0.0
    return float(other.agg(F.percentile_approx("d", share, 100_000)).first()[0])
