"""Mixing sources to target weights by Poisson replication (DataFrame operations only)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch

#: Above this many bytes the distributions' steps are shuffled to the documents instead of broadcast.
BROADCAST_BYTES = 32 << 20


def _log_factorial(k):
    """ln k!: exact below 11, Stirling's series from there (error under 1e-12)."""
    x = F.greatest(k, F.lit(1)).cast("double")
    series = x * F.log(x) - x + 0.5 * F.log(F.lit(6.283185307179586) * x) + 1 / (12 * x) - 1 / (360 * x * x * x) + 1 / (1260 * x * x * x * x * x)
    return F.when(k <= 10, F.log(F.factorial(F.least(k, F.lit(10)).cast("int")).cast("double"))).otherwise(series)


def poisson_steps(rate):
    """``struct(low, cdf)``: the distribution's steps from ``low`` on; what lies outside weighs under 1e-15."""
    spread = 10 * F.sqrt(rate)
    low = F.greatest(F.floor(rate - spread - 10), F.lit(0)).cast("long")
    high = F.ceil(rate + spread + 25).cast("long")
    mass = F.transform(F.sequence(low, high), lambda k: F.exp(k * F.log(rate) - rate - _log_factorial(k)))
    none = F.struct(F.lit(0.0).alias("sum"), F.array().cast("array<double>").alias("cdf"))
    cdf = F.aggregate(
        mass,
        none,
        lambda acc, p: F.struct((acc["sum"] + p).alias("sum"), F.array_append(acc["cdf"], acc["sum"] + p).alias("cdf")),
    )["cdf"]
    return F.struct(low.alias("low"), cdf.alias("cdf"))


def uniform(seed: str, *cols):
    """A number in [0, 1) that depends on the row's key and the seed alone: 52 bits of an MD5."""
    key = F.concat_ws("|", F.lit(seed), *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols])
    return F.conv(F.substring(F.md5(key), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def source_rates(
    docs: DataFrame, weights: DataFrame | None = None, source_col: str = "source", total_rows: float | None = None
) -> DataFrame:
    """``source, n_docs, rate``: mean repetitions that bring each source to its share.

    ``weights(source, weight)`` are relative; without it all sources weigh the same.  Null is a
    source of its own.  A source that ``weights`` omits, or gives a null or non-positive weight,
    gets rate 0; a weight of a source without rows takes no share.  ``total_rows`` is the expected
    size of the mix, by default that of ``docs``.
    """
    scratch = Scratch(docs.sparkSession)
    sizes = scratch.save(docs.groupBy(F.col(source_col).alias("source")).agg(F.count("*").alias("n_docs")))
    if weights is None:
        weighed = sizes.withColumn("weight", F.lit(1.0))
    else:
        w = weights.groupBy(F.col("source").alias("__s")).agg(F.sum("weight").cast("double").alias("weight"))
        weighed = sizes.join(w, sizes["source"].eqNullSafe(w["__s"]), "left").drop("__s")
        weighed = weighed.withColumn("weight", F.when(F.col("weight") > 0, F.col("weight")).otherwise(0.0))
    sums = weighed.agg(F.sum("weight").alias("weight"), F.sum("n_docs").alias("docs")).first()
    total = float(total_rows if total_rows is not None else sums["docs"] or 0)
    share = F.lit(total) * F.col("weight") / (F.lit(float(sums["weight"] or 0)) * F.col("n_docs"))
    return weighed.select("source", "n_docs", F.when(F.col("weight") > 0, share).otherwise(0.0).alias("rate"))


def mix_sources(
    docs: DataFrame,
    weights: DataFrame | None = None,
    id_col: str = "doc_id",
    source_col: str = "source",
    seed: str = "mix",
    total_rows: float | None = None,
    replica_col: str | None = "copy_no",
) -> DataFrame:
    """``docs`` with each row repeated Poisson(rate of its source) times, in random global order.

    The count inverts the distribution at a number drawn from ``(seed, id)``, so any retry or
    partitioning repeats the same mix; rows with one id and source share their count.  Copies are
    dealt over partitions by a hash of (seed, id, copy) and sorted by it within each: a global
    shuffle without a sampling pass.  ``copy_no`` numbers them from 1.  Null id counts as an empty key; empty
    or null texts are rows like others; an empty table stays empty; further columns pass through,
    whatever they are called (``__``-prefixed working names are the operator's).
    """
    scratch = Scratch(docs.sparkSession)
    rates = scratch.save(source_rates(docs, weights, source_col, total_rows))
    steps = rates.select(F.col("source").alias("__source"), F.when(F.col("rate") > 0, poisson_steps(F.col("rate"))).alias("__steps"))
    # A source carries some 20 roots of its rate and 36 doubles, and its name.
    held = rates.agg(F.sum(8 * (20 * F.sqrt("rate") + 40) + F.coalesce(F.octet_length("source"), F.lit(0)) + 64)).first()[0] or 0
    if held <= BROADCAST_BYTES:
        steps = F.broadcast(steps)
    drawn = docs.join(steps, docs[source_col].eqNullSafe(steps["__source"])).withColumn("__u", uniform(seed, id_col))
    count = F.when(
        F.col("__steps").isNotNull(),
        F.col("__steps.low") + F.size(F.filter("__steps.cdf", lambda c: c <= F.col("__u"))),
    ).otherwise(0)
    drawn = drawn.withColumn("__n", count.cast("int")).filter("__n > 0").drop("__steps", "__u", "__source")
    copies = drawn.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__n")))).drop("__n")
    copies = copies.withColumn("__key", uniform(seed + "/order", id_col, "__copy"))
    mixed = copies.repartition(F.col("__key")).sortWithinPartitions("__key").drop("__key")
    return mixed.withColumnRenamed("__copy", replica_col) if replica_col else mixed.drop("__copy")
