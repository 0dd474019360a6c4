"""Accuracy of answer lists, agreement of clusterings, errors of the model."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .components import Scratch, dense_numbers


def hit_ratio(truth: DataFrame, answer: DataFrame, k: int) -> DataFrame:
    """``metric, k, value``: mean overlap of the two top-k lists, over k."""
    return _overlap(truth, answer, k, k, f"HR@{k}", k)


def recall_at(truth: DataFrame, answer: DataFrame, true_k: int = 10, fetched: int = 50) -> DataFrame:
    """Share of the true top ``true_k`` inside the returned ``fetched``."""
    return _overlap(truth, answer, true_k, fetched, f"R{true_k}@{fetched}", fetched)


def _overlap(truth, answer, true_k, answer_k, name, k):
    t = truth.filter(F.col("rank") <= true_k).select("qid", "path_id")
    a = answer.filter(F.col("rank") <= answer_k).select("qid", "path_id", F.lit(1).alias("hit"))
    per = t.join(a, ["qid", "path_id"], "left").groupBy("qid").agg(F.count("hit").alias("hits"))
    return per.agg((F.avg(F.col("hits") / F.lit(true_k))).alias("value")).select(F.lit(name).alias("metric"), F.lit(k).alias("k"), "value")


def distance_distortion(truth: DataFrame, answer: DataFrame, k: int, name: str | None = None) -> DataFrame:
    """Mean exact distance of the answer's ``k`` best less that of the true ``k``; ``dist`` must be exact in both."""
    mean = lambda df, c: df.filter(F.col("rank") <= k).groupBy("qid").agg(F.avg("dist").alias(c))
    both = mean(truth, "t").join(mean(answer, "a"), "qid")
    return both.agg(F.avg(F.col("a") - F.col("t")).alias("value")).select(F.lit(name or f"delta_H{k}").alias("metric"), F.lit(k).alias("k"), "value")


def topk_quality(truth: DataFrame, answer: DataFrame, exact: DataFrame, ks: Sequence[int] = (10, 50)) -> DataFrame:
    """All accuracy measures: hit ratios, R10@50 and the distortions.

    ``exact`` is the answer with exact distances (``qid, path_id, dist``): its first ten by the answer's
    rank give delta_H10, its best ten by distance give delta_R10.
    """
    scratch = Scratch(truth.sparkSession)
    truth, answer, exact = (scratch.save(x) for x in (truth, answer, exact))  # each is read several times
    out = None
    for k in ks:
        out = hit_ratio(truth, answer, k) if out is None else out.unionByName(hit_ratio(truth, answer, k))
    out = out.unionByName(recall_at(truth, answer))
    with_exact = answer.select("qid", "rank", "path_id").join(exact.select("qid", "path_id", "dist"), ["qid", "path_id"])
    out = out.unionByName(distance_distortion(truth, with_exact, 5)).unionByName(distance_distortion(truth, with_exact, 10))
    best = Window.partitionBy("qid").orderBy("dist", "path_id")
    ranked = with_exact.withColumn("rank", F.row_number().over(best))
    return out.unionByName(distance_distortion(truth, ranked, 10, "delta_R10"))


def model_error(pairs: DataFrame, deciles: int = 10) -> DataFrame:
    """``decile, n, mean_error, max_error`` of |g - s| over ``pairs(g, s)``, by decile of ``s`` (the first ones take what is left over)."""
    numbered = dense_numbers(pairs, ["s", "g"], "at", Scratch(pairs.sparkSession))
    n = numbered.count()
    size, more = divmod(n, deciles)
    at, cut = F.col("at"), more * (size + 1)
    decile = F.when(at < cut, F.floor(at / (size + 1))).otherwise(more + F.floor((at - cut) / max(1, size)))
    e = F.abs(F.col("g") - F.col("s"))
    return (
        numbered.withColumn("decile", (decile + 1).cast("int"))
        .groupBy("decile")
        .agg(F.count("*").alias("n"), F.avg(e).alias("mean_error"), F.max(e).alias("max_error"))
    )


def cluster_scores(truth: DataFrame, pred: DataFrame, noise: str = "own_label") -> DataFrame:
    """``homogeneity, completeness, v_measure, ari`` of two labelings ``(path_id, cluster)``; noise is -1.

    ``own_label``: noise is one more cluster; ``singletons``: each noise path is one; ``drop``: paths
    that either side calls noise are left out.  Degenerate labelings score 1.
    """
    both = truth.select("path_id", F.col("cluster").alias("t")).join(pred.select("path_id", F.col("cluster").alias("p")), "path_id")
    if noise == "drop":
        both = both.filter("t <> -1 and p <> -1")
    key = lambda c: F.when(F.col(c) == -1, F.concat(F.lit("noise"), F.col("path_id") if noise == "singletons" else F.lit(""))).otherwise(F.col(c).cast("string"))
    cells = both.select(key("t").alias("t"), key("p").alias("p")).groupBy("t", "p").agg(F.count("*").alias("n"))
    table = cells.select(
        "n",
        F.sum("n").over(Window.partitionBy("t")).alias("nt"),
        F.sum("n").over(Window.partitionBy("p")).alias("np"),
    )
    pairs = lambda c: c * (c - 1) / 2.0
    n, nt, np_ = (F.col(c).cast("double") for c in ("n", "nt", "np"))
    s = table.agg(
        F.sum(n).alias("n"),
        F.sum(n * F.log(n / np_)).alias("t_given_p"),  # minus N times the conditional entropies
        F.sum(n * F.log(n / nt)).alias("p_given_t"),
        F.sum(n * F.log(nt)).alias("h_t"),
        F.sum(n * F.log(np_)).alias("h_p"),
        F.sum(pairs(n)).alias("both"),
        F.sum(n / nt * pairs(nt)).alias("in_t"),
        F.sum(n / np_ * pairs(np_)).alias("in_p"),
    )
    h_t, h_p = F.log("n") - F.col("h_t") / F.col("n"), F.log("n") - F.col("h_p") / F.col("n")
    tiny = F.lit(1e-12)
    hom = F.when(h_t < tiny, F.lit(1.0)).otherwise(1 + F.col("t_given_p") / F.col("n") / h_t)
    com = F.when(h_p < tiny, F.lit(1.0)).otherwise(1 + F.col("p_given_t") / F.col("n") / h_p)
    chance = F.col("in_t") * F.col("in_p") / F.greatest(pairs(F.col("n")), F.lit(1.0))
    most = (F.col("in_t") + F.col("in_p")) / 2
    ari = F.when(F.abs(most - chance) < tiny, F.lit(1.0)).otherwise((F.col("both") - chance) / (most - chance))
    out = s.select(hom.alias("homogeneity"), com.alias("completeness"), ari.alias("ari"))
    v = F.when(F.col("homogeneity") + F.col("completeness") < tiny, F.lit(0.0)).otherwise(
        2 * F.col("homogeneity") * F.col("completeness") / (F.col("homogeneity") + F.col("completeness"))
    )
    return out.select("homogeneity", "completeness", v.alias("v_measure"), "ari")
