"""Line dedup: two Bloom filters pick suspects, only suspects travel and are counted exactly."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import Scratch
from .textops import IS_SPACE, LOWER, SpanHash, mix, slices

#: Documents that make a line common.
LEAST_DOCUMENTS = 10
#: Bits of a filter for each line, and least and most bits (a power of two, 128 MB): a task holds two filters of packed bits.
#: Beyond 90 million lines a filter fills up and suspects more lines; what is counted stays exact.
BITS_PER_LINE, LEAST_LOG_BITS, MOST_LOG_BITS = 12, 20, 30
#: Bits in a block of a filter that one task merges.
BLOCK_LOG_BITS = 16
#: More common keys than this are joined instead of broadcast (24 bytes each).
BROADCAST_KEYS = 1_000_000

class Lines:
    """Lines of a slice of texts and their keys (stripped, A-Z lowered); a text without newline has one line."""

    def __init__(self, raw: np.ndarray, off: np.ndarray):
        n = len(off) - 1
        new = np.flatnonzero(raw == 10)
        owner_of_new = np.searchsorted(off, new, "right") - 1
        counts = 1 + np.bincount(owner_of_new, minlength=n)
        self.doc = np.repeat(np.arange(n), counts)
        self.first = np.concatenate([[0], np.cumsum(counts)])
        start = np.empty(len(self.doc), np.int64)
        start[self.first[:-1]] = off[:-1]
        inner = np.ones(len(self.doc), bool)
        inner[self.first[:-1]] = False
        start[inner] = new + 1
        end = np.empty(len(self.doc), np.int64)
        end[self.first[1:] - 1] = off[1:]
        last = np.zeros(len(self.doc), bool)
        last[self.first[1:] - 1] = True
        end[~last] = new
        self.start, self.end, self.last, self.off = start, end, last, off
        solid = np.flatnonzero(~IS_SPACE[raw])
        solid = np.append(solid, len(raw))
        at = np.searchsorted(solid, start)
        key_start = np.minimum(solid[at], end)
        before = np.searchsorted(solid, end) - 1
        key_end = np.where(before >= at, solid[np.maximum(before, 0)] + 1, key_start)
        self.key_start, self.key_end = key_start, np.maximum(key_end, key_start)
        self.low = LOWER[raw]
        self.hash = SpanHash(self.low)(self.key_start, self.key_end)
        self.keyed = self.key_end > self.key_start

    def second_hash(self) -> np.ndarray:
        turned = SpanHash(255 - self.low)
        return turned(self.key_start, self.key_end)

    def one_per_document(self, which: np.ndarray) -> np.ndarray:
        """Of the lines ``which``, the first of each key in each document."""
        if not len(which):
            return which
        order = which[np.lexsort((which, self.hash[which], self.doc[which]))]
        fresh = np.ones(len(order), bool)
        fresh[1:] = (self.doc[order][1:] != self.doc[order][:-1]) | (self.hash[order][1:] != self.hash[order][:-1])
        return order[fresh]

    def key(self, k: int) -> str:
        return self.low[self.key_start[k] : self.key_end[k]].tobytes().decode("utf-8", "replace")


def _probes(hashes: np.ndarray, log_bits: int) -> tuple[np.ndarray, np.ndarray]:
    shift = np.uint64(64 - log_bits)
    return (hashes >> shift).astype(np.int64), (mix(hashes + np.uint64(0x9E3779B97F4A7C15)) >> shift).astype(np.int64)


def _filter_bits(texts: DataFrame) -> int:
    plain = F.coalesce(F.col("text"), F.lit(""))
    lines = texts.select(F.sum(F.length(plain) - F.length(F.replace(plain, F.lit("\n"), F.lit(""))) + 1)).first()[0] or 1
    return min(max(LEAST_LOG_BITS, int(np.ceil(np.log2(lines * BITS_PER_LINE)))), MOST_LOG_BITS)


def repeat_filter(texts: DataFrame, log_bits: int) -> np.ndarray:
    """The twice-seen filter: bits of every key that two documents hold (and of some others).

    Each task fills a once-seen and a twice-seen filter and hands on the positions that are set; a
    block's positions are merged by streaming over them: what two tasks have seen once is seen twice.
    """

    def fill(batches):
        once, twice = (np.zeros(1 << (log_bits - 3), np.uint8) for _ in range(2))
        for b in batches:
            for _, _, raw, off in slices(b.column("text")):
                lines = Lines(raw, off)
                pick = lines.one_per_document(np.flatnonzero(lines.keyed))
                hashes, seen = np.unique(lines.hash[pick], return_counts=True)
                p, q = _probes(hashes, log_bits)
                again = (seen > 1) | (_has(once, p) & _has(once, q))
                for bits, at in ((twice, p[again]), (twice, q[again]), (once, p), (once, q)):
                    np.bitwise_or.at(bits, at >> 3, np.uint8(128) >> (at & 7).astype(np.uint8))
        for mark, bits in ((0, once), (1, twice)):
            whole = bits.reshape(-1, 1 << (min(BLOCK_LOG_BITS, log_bits) - 3))
            for block in np.flatnonzero(whole.any(1)).tolist():
                at = np.flatnonzero(np.unpackbits(whole[block]))
                yield pa.RecordBatch.from_pydict(
                    {"block": [block], "twice": [mark], "at": [at.astype(np.uint16).tobytes()]}, _FILLED
                )

    def merge(batches):
        blocks: dict[int, np.ndarray] = {}
        for b in batches:
            for block, mark, at in zip(*(c.to_pylist() for c in b.columns)):
                once, twice = blocks.setdefault(block, np.zeros((2, 1 << BLOCK_LOG_BITS), bool))
                at = np.frombuffer(at, np.uint16)
                if mark:
                    twice[at] = True
                else:
                    twice[at] |= once[at]
                    once[at] = True
        for block, (_, twice) in blocks.items():
            yield pa.RecordBatch.from_pydict({"block": [block], "bits": [np.packbits(twice).tobytes()]}, _MERGED)

    filled = texts.select("text").mapInArrow(fill, "block int, twice int, at binary")
    merged = filled.repartition(F.col("block")).mapInArrow(merge, "block int, bits binary")
    out = np.zeros((1 << max(0, log_bits - BLOCK_LOG_BITS), 1 << (min(BLOCK_LOG_BITS, log_bits) - 3)), np.uint8)
    for row in merged.toLocalIterator():  # bounded: 2^MOST_LOG_BITS bits in all
        out[row["block"]] = np.frombuffer(bytes(row["bits"]), np.uint8)[: out.shape[1]]
    return out.ravel()


_FILLED = pa.schema([("block", pa.int32()), ("twice", pa.int32()), ("at", pa.binary())])
_MERGED = pa.schema([("block", pa.int32()), ("bits", pa.binary())])


def _has(bits: np.ndarray, at: np.ndarray) -> np.ndarray:
    return (bits[at >> 3] << (at & 7).astype(np.uint8)) & np.uint8(128) > 0


def _suspects(lines: Lines, bits: np.ndarray, log_bits: int) -> np.ndarray:
    keyed = np.flatnonzero(lines.keyed)
    hit = np.ones(len(keyed), bool)
    for p in _probes(lines.hash[keyed], log_bits):
        hit &= _has(bits, p)
    return keyed[hit]


def common_lines(texts: DataFrame, least: int = LEAST_DOCUMENTS) -> DataFrame:
    """``key, documents, first_id, h1, h2``: keys that ``least`` documents hold, counted on the keys themselves.

    A document is an id: its repeated rows count once, and rows without an id not at all.  Distinct ids are
    counted per key and id before keys meet, so a line that most documents share loads no single task.
    """
    log_bits = _filter_bits(texts)
    shared = texts.sparkSession.sparkContext.broadcast(repeat_filter(texts, log_bits))

    def emit(batches):
        bits = shared.value
        for b in batches:
            for at, end, raw, off in slices(b.column("text")):
                lines = Lines(raw, off)
                pick = lines.one_per_document(_suspects(lines, bits, log_bits))
                second = lines.second_hash()[pick].view(np.int64) if len(pick) else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([lines.key(k) for k in pick], pa.string()),
                        b.column("doc_id").slice(at, end - at).take(pa.array(lines.doc[pick])),
                        pa.array(lines.hash[pick].view(np.int64)),
                        pa.array(second),
                    ],
                    ["key", "doc_id", "h1", "h2"],
                )

    found = texts.select("doc_id", "text").mapInArrow(emit, "key string, doc_id long, h1 long, h2 long")
    counted = found.groupBy("key").agg(
        F.count_distinct("doc_id").alias("documents"), F.min("doc_id").alias("first_id"), F.min("h1").alias("h1"), F.min("h2").alias("h2")
    )
    return counted.filter(F.col("documents") >= least)


def drop_common_lines(
    docs: DataFrame,
    least: int = LEAST_DOCUMENTS,
    keep_first: bool = False,
    id_col: str = "doc_id",
    text_col: str = "text",
    broadcast_keys: int = BROADCAST_KEYS,
) -> DataFrame:
    """``docs`` with common lines taken out of ``text``, plus ``n_lines`` (before) and ``n_dropped``.

    A line's key is the line stripped of ASCII white space with A-Z lowered; keys in at least
    ``least`` documents (ids) are common.  With ``keep_first`` the first line of a common key stays in the row
    of smallest id.  Null or empty text is one empty line; lines without a key always stay, joined by
    newlines; repeated rows count as one document and are cleaned alike, rows without an id are cleaned
    but not counted; an empty table stays empty;
    columns named like the results are replaced.

    Up to ``broadcast_keys`` common keys (counted first) are broadcast as pairs of 64-bit
    hashes; more are joined to the suspected lines, and the result to the documents.
    """
    scratch = Scratch(docs.sparkSession)
    docs = docs.drop("n_lines", "n_dropped")
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    common = scratch.save(common_lines(texts, least))
    if common.count() <= broadcast_keys:
        return _drop_broadcast(docs, common, keep_first, id_col, text_col)
    return _drop_joined(docs, common, keep_first, id_col, text_col, scratch)


def _drop_broadcast(docs, common, keep_first, id_col, text_col):
    table = common.select("h1", "h2", "first_id").toArrow()
    h1 = table.column("h1").to_numpy().view(np.uint64)
    order = np.argsort(h1, kind="stable")
    h2, first = (table.column(c).to_numpy()[order] for c in ("h2", "first_id"))
    shared = docs.sparkSession.sparkContext.broadcast((h1[order], h2.astype(np.int64).view(np.uint64), first))
    schema = _with_counts(docs)

    def clean(batches):
        h1, h2, first = shared.value
        for b in batches:
            ids = b.column(id_col)
            for at, end, raw, off in slices(b.column(text_col)):
                lines = Lines(raw, off)
                drop = np.zeros(len(lines.doc), bool)
                if len(h1):
                    near = np.minimum(np.searchsorted(h1, lines.hash), len(h1) - 1)
                    may = np.flatnonzero(lines.keyed & (h1[near] == lines.hash))
                    if len(may):
                        # Keys that share the first hash stand side by side; the second tells them apart.
                        second, where, drop[may] = lines.second_hash()[may], near[may].copy(), False
                        for _ in range(len(h1)):
                            more = (where < len(h1) - 1) & (h2[where] != second) & (h1[np.minimum(where + 1, len(h1) - 1)] == h1[where])
                            if not more.any():
                                break
                            where[more] += 1
                        drop[may] = h2[where] == second
                        near[may] = where
                    if keep_first:
                        hit = np.flatnonzero(drop)
                        here = ids.slice(at, end - at).to_numpy(zero_copy_only=False)
                        own = hit[first[near[hit]] == here[lines.doc[hit]]]
                        drop[lines.one_per_document(own)] = False
                yield _cleaned(b.slice(at, end - at), text_col, raw, lines, drop)

    return docs.mapInArrow(clean, schema)


def _with_counts(docs: DataFrame) -> StructType:
    return StructType([*docs.schema.fields, StructField("n_lines", LongType()), StructField("n_dropped", LongType())])


def _cleaned(part: pa.RecordBatch, text_col: str, raw, lines: Lines, drop: np.ndarray) -> pa.RecordBatch:
    n = part.num_rows
    keep = ~drop
    mark = np.zeros(len(raw) + 1, np.int8)
    stop = lines.end + ~lines.last  # with its newline
    np.add.at(mark, lines.start[drop], 1)
    np.add.at(mark, stop[drop], -1)
    gone = np.cumsum(mark[:-1]) > 0
    # The last line that stays ends its text: its newline goes.
    kept = np.flatnonzero(keep)
    if len(kept):
        final = np.ones(len(kept), bool)
        final[:-1] = lines.doc[kept[1:]] != lines.doc[kept[:-1]]
        tail = kept[final]
        tail = tail[~lines.last[tail]]
        gone[lines.end[tail]] = True
    total = np.concatenate([[0], np.cumsum(~gone)])
    texts = pa.LargeStringArray.from_buffers(
        n, pa.py_buffer(total[lines.off].astype(np.int64).tobytes()), pa.py_buffer(raw[~gone].tobytes())
    )
    counts = np.diff(lines.first)
    dropped = np.bincount(lines.doc[drop], minlength=n)
    columns = [texts.cast(pa.string()) if f == text_col else part.column(f) for f in part.schema.names]
    return pa.RecordBatch.from_arrays(
        [*columns, pa.array(counts, pa.int64()), pa.array(dropped, pa.int64())], [*part.schema.names, "n_lines", "n_dropped"]
    )


def _drop_joined(docs, common, keep_first, id_col, text_col, scratch):
    """The way for many common keys: lines meet them in a join, documents meet their dropped lines."""
    plain = F.coalesce(F.col(text_col), F.lit(""))
    numbered = docs.withColumn("__id", F.col(id_col)).withColumn("__text", F.xxhash64(plain))
    cell = F.transform(
        F.split(plain, "\n", -1), lambda x: F.translate(F.btrim(x, F.lit(" \t\n\x0b\f\r")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    )
    lines = numbered.select("__id", "__text", F.posexplode(cell).alias("pos", "key")).filter("key <> ''").distinct()
    hits = lines.join(common.select("key", "first_id"), "key")
    if keep_first:
        least = hits.filter("__id = first_id").groupBy("__id", "__text", "key").agg(F.min("pos").alias("pos"))
        hits = hits.join(least, ["__id", "__text", "key", "pos"], "left_anti")
    drops = scratch.save(hits.groupBy("__id", "__text").agg(F.collect_set("pos").alias("__drops")))
    met = numbered.join(
        drops.withColumnsRenamed({"__id": "__i", "__text": "__t"}),
        F.col("__id").eqNullSafe(F.col("__i")) & (F.col("__text") == F.col("__t")),
        "left",
    )
    parts = F.split(plain, "\n", -1)
    none = F.array().cast("array<int>")
    kept = F.filter(parts, lambda x, i: ~F.array_contains(F.coalesce("__drops", none), i))
    return met.select(
        *[F.array_join(kept, "\n").alias(c) if c == text_col else F.col(c) for c in docs.columns],
        F.size(parts).cast("long").alias("n_lines"),
        F.size(F.coalesce("__drops", none)).cast("long").alias("n_dropped"),
    )
