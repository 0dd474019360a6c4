"""Chat formatting with cumulative-snapshot collapse."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch

#: Turn mark-up of the rendered text (fixed values).
TURN_OPEN, ROLE_END, TURN_CLOSE = "<|", "|>\n", "\n<|end|>\n"


def turn_prefixes(turns: DataFrame) -> DataFrame:
    """``conv_id, pos, n_turns, h1, h2``: rolling hashes of the first ``pos`` turns, two of 64 bits.

    A turn's hash covers its place, role and text; the rolling hash of a prefix is the exclusive-or of
    its turns' hashes, which places make sensitive to order.
    """
    content = [F.col("role").isNull(), F.col("role"), F.col("text").isNull(), F.col("text")]
    # Texts are hashed first: only digests of one length travel and are sorted.
    slim = turns.select(
        "conv_id",
        "turn",
        F.xxhash64(F.lit(17), *content).alias("t1"),
        F.xxhash64(F.lit(71), *content, F.crc32(F.encode(F.coalesce(F.col("text"), F.lit("")), "utf-8"))).alias("t2"),
    )
    order = Window.partitionBy("conv_id").orderBy("turn", "t1", "t2")
    run = order.rowsBetween(Window.unboundedPreceding, 0)
    placed = slim.withColumn("pos", F.row_number().over(order))
    placed = placed.withColumn("n_turns", F.count("*").over(Window.partitionBy("conv_id")))
    return placed.select(
        "conv_id",
        "pos",
        "n_turns",
        F.bit_xor(F.xxhash64("pos", "t1")).over(run).alias("h1"),
        F.bit_xor(F.xxhash64("pos", "t2")).over(run).alias("h2"),
    )


def maximal_conversations(turns: DataFrame) -> DataFrame:
    """``conv_id, n_turns, kept, kept_by``: which logged conversations are no prefix of a longer one.

    Of equal conversations the smallest ``conv_id`` stays; ``kept_by`` names it for the others and is
    null for conversations that a longer one continues.
    """
    scratch = Scratch(turns.sparkSession)
    prefixes = scratch.save(turn_prefixes(turns))
    whole = prefixes.filter("pos = n_turns").select("conv_id", "n_turns", "h1", "h2")
    distinct = scratch.save(whole.groupBy("n_turns", "h1", "h2").agg(F.min("conv_id").alias("kept_by")))
    inner = prefixes.filter("pos < n_turns").select(F.col("pos").alias("n_turns"), "h1", "h2").distinct()
    top = scratch.save(distinct.join(inner, ["n_turns", "h1", "h2"], "left_anti"))
    found = whole.join(top, ["n_turns", "h1", "h2"], "left")
    return found.select(
        "conv_id", F.col("n_turns").cast("long"), F.coalesce(F.col("conv_id") == F.col("kept_by"), F.lit(False)).alias("kept"), "kept_by"
    )


def format_chats(turns: DataFrame) -> DataFrame:
    """``conv_id, n_turns, rendered``: each maximal conversation as one marked-up text.

    Turns are ordered by ``turn`` (then by content).  Null role reads ``unknown``, null text is
    empty; rows with a null ``conv_id`` belong to no conversation and are left out; repeated turn
    rows stay, as logged; other columns are ignored; an empty table gives no rows.
    """
    turns = turns.select("conv_id", "turn", "role", "text").filter("conv_id is not null")
    keep = maximal_conversations(turns).filter("kept").select("conv_id", "n_turns")
    shown = turns.select(
        "conv_id",
        "turn",
        F.concat(
            F.lit(TURN_OPEN), F.coalesce("role", F.lit("unknown")), F.lit(ROLE_END), F.coalesce("text", F.lit("")), F.lit(TURN_CLOSE)
        ).alias("part"),
    )
    kept = shown.join(keep.hint("shuffle_hash"), "conv_id")
    return kept.groupBy("conv_id", "n_turns").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "part"))), lambda x: x["part"]), "").alias("rendered")
    )
