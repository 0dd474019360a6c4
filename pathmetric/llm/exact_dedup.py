"""Exact dedup by deterministic block naming (DataFrame operations only)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_CLASS, Scratch

#: Bytes of a base block.
BLOCK_BYTES = 2048


def _normalised(text: str):
    return F.regexp_replace(F.coalesce(F.col(text), F.lit("")), SPACE_CLASS + "+", " ")


def _fingerprint(block, bits: int):
    h = F.xxhash64(block)
    return h if bits >= 64 else h.bitwiseAND((1 << bits) - 1)


def exact_groups(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, fingerprint_bits: int = 64
) -> DataFrame:
    """One row per document: ``doc_id, keep_id, group_size, kept, text_sha256``.

    The normalised text is cut into blocks of ``block_bytes``.  Every distinct block gets an
    integer name (sorted blocks, numbered), then adjacent pairs of names are named again until a
    document has one name; name plus block count identify the text without collisions.
    Only documents in which every name also occurs elsewhere climb further: one name seen once
    proves a text unique.  Blocks travel with a fingerprint, names are given to the blocks
    themselves, and where two blocks share a fingerprint the blocks decide
    (``fingerprint_bits`` is there to test that).

    Null text counts as empty; empty texts equal each other; repeated rows are equal texts like any
    others (equal ids too: the smallest id stays, ``kept`` then holds for each of its rows);
    other columns are ignored; an empty table gives no rows.  A null id never becomes ``keep_id``
    unless its group has no other.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark)
    raw = docs.select(F.col(id_col).alias("doc_id"), _normalised(text_col).alias("norm")).withColumn(
        "bin", F.encode("norm", "utf-8")
    )
    cuts = F.sequence(F.lit(0), F.greatest(F.ceil(F.length("bin") / block_bytes) - 1, F.lit(0)).cast("int"))
    block = lambda i: F.substring("bin", i * block_bytes + 1, F.lit(block_bytes))
    # One pass over the texts: digest and fingerprints; row numbers keep equal ids apart.
    base = scratch.save(
        raw.select(
            "doc_id",
            F.sha2("bin", 256).alias("text_sha256"),
            F.transform(cuts, lambda i: _fingerprint(block(i), fingerprint_bits)).alias("fps"),
        ).withColumn("row", F.monotonically_increasing_id())
    )
    blocks = raw.select(F.explode(F.transform(cuts, block)).alias("block")).withColumn(
        "fp", _fingerprint(F.col("block"), fingerprint_bits)
    )
    named = scratch.save(
        blocks.groupBy("fp", "block")
        .agg(F.count("*").alias("uses"))
        .sortWithinPartitions("block")
        .select("fp", F.monotonically_increasing_id().alias("name"), "uses")
    )
    by_fp = scratch.save(
        named.groupBy("fp").agg(F.count("*").alias("blocks"), F.min("name").alias("name"), F.sum("uses").alias("uses"))
    )
    cells = base.select("row", F.posexplode("fps").alias("pos", "fp"))
    if by_fp.filter("blocks > 1").isEmpty():
        level = cells.join(by_fp, "fp").select("row", "pos", "name", "uses")
    else:
        level = _resolve_collisions(raw, base, cells, by_fp, cuts, block, fingerprint_bits, scratch)
    state = scratch.save(
        level.groupBy("row").agg(
            F.transform(F.array_sort(F.collect_list(F.struct("pos", "name"))), lambda x: x["name"]).alias("names"),
            F.min("uses").alias("rarest"),
        )
    )
    unique = [state.filter("rarest = 1").select("row")]
    done = []
    state = state.filter("rarest > 1").withColumn("width", F.size("names"))
    while True:
        done.append(state.filter(F.size("names") == 1).select("row", "width", F.col("names")[0].alias("name")))
        state = state.filter(F.size("names") > 1)
        if state.isEmpty():
            break
        half = F.sequence(F.lit(0), F.ceil(F.size("names") / 2).cast("int") - 1)
        pairs = state.select(
            "row",
            "width",
            F.posexplode(
                F.transform(
                    half,
                    lambda i: F.struct(
                        F.get("names", i * 2).alias("left"),
                        F.coalesce(F.get("names", i * 2 + 1), F.lit(-1).cast("long")).alias("right"),
                    ),
                )
            ).alias("pos", "pair"),
        ).select("row", "width", "pos", "pair.left", "pair.right")
        pairs = scratch.save(pairs)
        names = scratch.save(
            pairs.groupBy("left", "right")
            .agg(F.count("*").alias("uses"))
            .sortWithinPartitions("left", "right")
            .withColumn("name", F.monotonically_increasing_id())
        )
        nxt = scratch.save(
            pairs.join(names, ["left", "right"])
            .groupBy("row", "width")
            .agg(
                F.transform(F.array_sort(F.collect_list(F.struct("pos", "name"))), lambda x: x["name"]).alias("names"),
                F.min("uses").alias("rarest"),
            )
        )
        scratch.drop(pairs, names)
        unique.append(nxt.filter("rarest = 1").select("row"))
        state = nxt.filter("rarest > 1").select("row", "names", "width")
    shared = done[0]
    for more in done[1:]:
        shared = shared.unionByName(more)
    alone = unique[0]
    for more in unique[1:]:
        alone = alone.unionByName(more)
    ids = base.select("row", "doc_id", "text_sha256")
    shared = scratch.save(shared.join(ids, "row"))
    groups = scratch.save(
        shared.groupBy("width", "name").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    )
    copies = shared.join(groups, ["width", "name"]).select("doc_id", "keep_id", "group_size", "text_sha256")
    singles = alone.join(ids, "row").select(
        "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), "text_sha256"
    )
    return copies.unionByName(singles).select(
        "doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256"
    )


def _resolve_collisions(raw, base, cells, by_fp, cuts, block, bits, scratch):
    """Names where a fingerprint stands for several blocks: those blocks are named by their bytes."""
    clash = scratch.save(by_fp.filter("blocks > 1").select("fp"))
    plain = cells.join(by_fp.filter("blocks = 1"), "fp").select("row", "pos", "name", "uses")
    # A text is known by its id and digest: the scan is repeated, so row numbers would not do.
    at = raw.select(
        F.col("doc_id").alias("id"), F.sha2("bin", 256).alias("sha"), F.posexplode(F.transform(cuts, block)).alias("pos", "block")
    )
    at = at.withColumn("fp", _fingerprint(F.col("block"), bits)).join(clash, "fp", "left_semi").distinct()
    where = scratch.save(
        at.join(base, at["id"].eqNullSafe(base["doc_id"]) & (at["sha"] == base["text_sha256"])).select("row", "pos", "block")
    )
    names = scratch.save(
        where.groupBy("block")
        .agg(F.count("*").alias("uses"))
        .sortWithinPartitions("block")
        .select("block", "uses", (-2 - F.monotonically_increasing_id()).alias("name"))
    )
    return plain.unionByName(where.join(names, "block").select("row", "pos", "name", "uses"))


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without exact copies; columns unchanged, one row for each distinct text."""
    scratch = Scratch(docs.sparkSession)
    groups = scratch.save(exact_groups(docs, id_col, text_col).filter("kept"))
    keep = groups.select(F.col("doc_id").alias("__keep"), F.col("text_sha256").alias("__of")).distinct()
    marked = docs.withColumn("__sha", F.sha2(F.encode(_normalised(text_col), "utf-8"), 256))
    same = marked[id_col].eqNullSafe(keep["__keep"]) & (marked["__sha"] == keep["__of"])
    out = marked.join(keep.hint("shuffle_hash"), same, "left_semi")
    if not groups.groupBy("doc_id", "text_sha256").count().filter("count > 1").isEmpty():
        out = out.dropDuplicates([id_col, "__sha"])  # ids that repeat with their texts
    return out.drop("__sha")
