"""Guidance from seeds: similarity distributions, weighted draws, rank weights."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .split import draw_uniform


def default_alpha(d: DataFrame) -> float:
    """One over the mean distance of different seeds (1 where that is 0 or unknown)."""
    mean = d.filter("i <> j").agg(F.avg("d")).first()[0]
    return 1.0 / mean if mean else 1.0


def seed_similarity(d: DataFrame, alpha: float, norm: str = "row") -> DataFrame:
    """``i, j, s`` from a full distance matrix (both ways and the diagonal).

    ``row``: exp(-alpha d) over its sum in the row, so rows sum to 1; ``exp``: without the sum;
    ``rowmax``: over the largest off the diagonal.  The diagonal is 0 in ``d``, so nothing overflows.
    """
    e = F.exp(-F.lit(float(alpha)) * F.col("d"))
    row = Window.partitionBy("i")
    if norm == "row":
        return d.select("i", "j", (e / F.sum(e).over(row)).alias("s"))
    if norm == "exp":
        return d.select("i", "j", e.alias("s"))
    if norm == "rowmax":
        top = F.max(F.when(F.col("i") != F.col("j"), e)).over(row)
        return d.select("i", "j", (e / top).alias("s"))
    raise ValueError(norm)


def draw_pairs(s: DataFrame, n: int, epoch: int = 0, salt: str = "draw", sampler: str = "weighted", disjoint: bool = False) -> DataFrame:
    """``epoch, a, kind, l, j, sim, r``: for each anchor ``n`` similar and ``n`` dissimilar seeds.

    Weights are the anchor's similarities, or one less them; draws are without replacement by
    exponential keys, from hashes alone, so no partitioning changes them.  The anchor is never drawn.
    Similar draws are ranked by falling, dissimilar ones by rising similarity (``l``); ``r`` is 1/l
    normalised.  ``sampler='uniform'`` drops the weights; ``disjoint`` takes the similar draws out first.
    """
    others = s.filter("i <> j")

    def one(kind: str, rows: DataFrame) -> DataFrame:
        weight = F.col("s") if kind == "similar" else 1 - F.col("s")
        weight = F.lit(1.0) if sampler == "uniform" else F.greatest(weight, F.lit(1e-300))
        u = draw_uniform(salt, F.lit(epoch), F.col("i"), F.col("j"), F.lit(kind))
        keyed = rows.withColumn("key", -F.log(u) / weight)
        place = Window.partitionBy("i").orderBy("key", "j")
        drawn = keyed.withColumn("place", F.row_number().over(place)).filter(F.col("place") <= n)
        by = F.desc("s") if kind == "similar" else F.asc("s")
        l = F.row_number().over(Window.partitionBy("i").orderBy(by, "j"))  # noqa: E741
        ranked = drawn.withColumn("l", l)
        r = (1 / F.col("l")) / F.sum(1 / F.col("l")).over(Window.partitionBy("i"))
        return ranked.select(F.lit(epoch).alias("epoch"), F.col("i").alias("a"), F.lit(kind).alias("kind"), "l", "j", F.col("s").alias("sim"), r.alias("r"))

    near = one("similar", others)
    rest = others
    if disjoint:
        gone = near.select(F.col("a").alias("i"), "j")
        rest = others.join(gone, ["i", "j"], "left_anti")
    return near.unionByName(one("dissimilar", rest))


def rank_weights(rows: DataFrame, n: int, group: str, *by) -> DataFrame:
    """``rows`` of the first ``n`` ranks of each group, in the order of ``by``, plus ``l, r``: the rank and its weight, reciprocal and normalised in the group."""
    ranks = Window.partitionBy(group).orderBy(*by)
    top = rows.withColumn("l", F.row_number().over(ranks)).filter(F.col("l") <= n)
    return top.withColumn("r", (1 / F.col("l")) / F.sum(1 / F.col("l")).over(Window.partitionBy(group)))


def weighted_mse(pairs: DataFrame, emb: DataFrame) -> DataFrame:
    """``pairs, loss``: sum of weight times (similarity of embeddings less ``s``) squared over ``pairs(i, j, s, weight)``, weights free."""
    from ..functions.exprs import vec_sim

    side = lambda c: emb.select(F.col("idx").alias(c), F.col("emb").alias("e" + c))
    gap = vec_sim("ei", "ej") - F.col("s")
    rows = pairs.join(side("i"), "i").join(side("j"), "j").withColumn("gap", gap)
    return rows.agg(F.count("*").alias("pairs"), F.sum(F.col("weight") * F.col("gap") * F.col("gap")).alias("loss"))


def sampling_entropy(s: DataFrame) -> DataFrame:
    """``i, h_similar, h_dissimilar``: entropies (nats) of both sampling distributions of an anchor."""
    row = Window.partitionBy("i")
    others = s.filter("i <> j")
    p = F.col("s") / F.sum("s").over(row)
    q = (1 - F.col("s")) / F.sum(1 - F.col("s")).over(row)
    w = others.select("i", p.alias("p"), q.alias("q"))
    h = lambda c: F.sum(F.when(F.col(c) > 0, -F.col(c) * F.log(c)).otherwise(0.0))
    return w.groupBy("i").agg(h("p").alias("h_similar"), h("q").alias("h_dissimilar"))


def loss_terms(draws: DataFrame, emb: DataFrame) -> DataFrame:
    """``a, loss_similar, loss_dissimilar`` for given embeddings ``(idx, emb)``: the SQL twin of the trainer's loss."""
    from ..functions.exprs import vec_sim

    a = emb.select(F.col("idx").alias("a"), F.col("emb").alias("ea"))
    j = emb.select(F.col("idx").alias("j"), F.col("emb").alias("ej"))
    gap = vec_sim("ea", "ej") - F.col("sim")
    rows = draws.join(a, "a").join(j, "j").withColumn("gap", gap)
    near = F.sum(F.when(F.col("kind") == "similar", F.col("r") * F.col("gap") * F.col("gap")).otherwise(0.0))
    over = F.greatest(F.col("gap"), F.lit(0.0))
    far = F.sum(F.when(F.col("kind") == "dissimilar", F.col("r") * over * over).otherwise(0.0))
    return rows.groupBy("a").agg(near.alias("loss_similar"), far.alias("loss_dissimilar"))
