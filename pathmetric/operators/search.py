"""Nearest paths by embedding, with optional candidates and exact re-ranking."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.exprs import vec_l2
from ..functions.kernels import Measure
from ..neural.train import Model
from .components import Scratch
from .learn import embed
from .pairs import BROADCAST_BYTES, PAIRS_AT_ONCE, PATHS_AT_ONCE, Nearest, distance, own_rows, ranked


def _matrix(column) -> np.ndarray:
    arr = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(arr):
        return np.zeros((0, 1))
    return arr.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(arr), -1)


def topk(queries: DataFrame, emb: DataFrame, k: int, candidates: DataFrame | None = None, skip_self: bool = True, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """``qid, rank, path_id, dist``: nearest by Euclidean distance of embeddings.

    Queries (``path_id, emb``, size-checked) are broadcast; each task multiplies blocks of them with blocks of its rows
    (``PAIRS_AT_ONCE`` pairs at most) and hands on its best ``k`` a query.  With ``candidates(qid, path_id)`` only those are compared: an embedding travels
    once, with the queries that ask for it.
    """
    queries = Scratch(queries.sparkSession).save(queries.select("path_id", "emb"))  # counted, then fetched: computed once
    if candidates is not None:
        return ranked(_among(queries, emb, k, candidates, skip_self, most_bytes), k)
    n = queries.count()
    width = len((queries.select("emb").first() or [[]])[0])
    if n * (8 * width + 64) > most_bytes:
        raise ValueError("too many queries to broadcast: ask in blocks")
    table = queries.select("path_id", "emb").toArrow().sort_by("path_id")
    ids, q = np.array(table.column("path_id").to_pylist(), object), _matrix(table.column("emb"))
    shared = emb.sparkSession.sparkContext.broadcast((ids, q))

    def nearest(batches):
        ids, q = shared.value
        best, q_size = Nearest(len(ids), k), (q**2).sum(1)
        for b in batches:
            for at in range(0, b.num_rows if len(ids) else 0, PATHS_AT_ONCE):
                part = b.slice(at, PATHS_AT_ONCE)
                e, names = _matrix(part.column("emb")), np.array(part.column("path_id").to_pylist(), object)
                first, e_size = best.meet(names), (e**2).sum(1)
                own_i, own_j = own_rows(ids, names) if skip_self else (np.zeros(0, np.int64),) * 2
                step = max(1, PAIRS_AT_ONCE // len(names))
                for a in range(0, len(ids), step):
                    some = q[a : a + step]
                    size = q_size[a : a + step, None] + e_size
                    near = size - 2 * some @ e.T
                    # The product form loses digits, by ``slack`` at most: all rows that may be among the best,
                    # ties of the last one included, are measured again by differences.
                    slack = 8 * (q.shape[1] + 4) * np.finfo(float).eps * size
                    own = slice(*np.searchsorted(own_i, (a, a + step)))
                    near[own_i[own] - a, own_j[own]] = np.inf
                    near[~np.isfinite(near)] = np.inf
                    last = best.limit(slice(a, a + step)) ** 2 * (1 + 1e-12)
                    if len(e) > k:
                        last = np.minimum(last, np.partition(near + slack, k - 1, 1)[:, k - 1])
                    i, j = np.nonzero(np.isfinite(near) & (near - slack <= last[:, None]))
                    best.add(i + a, np.sqrt(((some[i] - e[j]) ** 2).sum(1)), first + j)
        yield from best.batches(ids)

    rows = emb.select("path_id", "emb").mapInArrow(nearest, "qid string, path_id string, dist double")
    return ranked(rows, k)


def _among(queries: DataFrame, emb: DataFrame, k: int, candidates: DataFrame, skip_self: bool, most_bytes: int) -> DataFrame:
    """``qid, path_id, dist`` of candidates: each task's ``k`` nearest of a query, ties of the last one included; all where the queries are too many to broadcast."""
    n, width = queries.count(), len((queries.select("emb").first() or [[]])[0])
    if n * (8 * width + 64) > most_bytes:
        q = queries.select(F.col("path_id").alias("qid"), F.col("emb").alias("eq"))
        rows = candidates.select("qid", "path_id").join(emb.select("path_id", "emb"), "path_id").join(q, "qid")
        rows = rows.filter(F.col("qid") != F.col("path_id")) if skip_self else rows
        return rows.select("qid", "path_id", vec_l2("eq", "emb").alias("dist"))
    table = queries.select("path_id", "emb").toArrow()
    shared = emb.sparkSession.sparkContext.broadcast((table.column("path_id").combine_chunks(), _matrix(table.column("emb"))))
    asked = candidates.groupBy("path_id").agg(F.collect_list("qid").alias("qids"))  # at most the broadcast queries a row
    rows = asked.join(emb.select("path_id", "emb"), "path_id").select("path_id", "emb", "qids")

    def near(batches):
        ids, q = shared.value
        held = np.zeros(0, np.int64), np.zeros(0), np.zeros(0, object)
        for b in batches:
            if not b.num_rows:
                continue
            lists, names, e = b.column("qids"), np.array(b.column("path_id").to_pylist(), object), _matrix(b.column("emb"))
            own = pc.index_in(b.column("path_id"), value_set=ids).fill_null(-1).to_numpy()
            row = np.repeat(np.arange(b.num_rows), lists.value_lengths().to_numpy())
            at = pc.index_in(lists.flatten(), value_set=ids).fill_null(-1).to_numpy()
            good = (at >= 0) & ~(skip_self & (at == own[row]))
            row, at = row[good], at[good]
            for c in range(0, len(row), 1 << 16):
                r, a = row[c : c + (1 << 16)], at[c : c + (1 << 16)]
                d = np.sqrt(((q[a] - e[r]) ** 2).sum(1))
                held = _best(k, *(np.concatenate(x) for x in zip(held, (a, d, names[r]))))
        a, d, p = held
        yield pa.RecordBatch.from_arrays([ids.take(pa.array(a)), pa.array(p.tolist(), pa.string()), pa.array(d)], ["qid", "path_id", "dist"])

    return rows.mapInArrow(near, "qid string, path_id string, dist double")


def _best(k: int, a: np.ndarray, d: np.ndarray, p: np.ndarray):
    """The ``k`` nearest of each query and what ties with the last of them."""
    order = np.lexsort((d, a))
    a, d, p = a[order], d[order], p[order]
    first = np.searchsorted(a, a)
    last = np.minimum(first + k, np.searchsorted(a, a, "right")) - 1
    keep = d <= d[last] if len(a) else np.zeros(0, bool)
    return a[keep], d[keep], p[keep]


def similarity_rows(queries: DataFrame, emb: DataFrame, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """``qid, path_id, sim``: similarity of each query's embedding to all others.  Queries (size-checked) are broadcast and meet blocks of rows."""
    n, width = queries.count(), len((queries.select("emb").first() or [[]])[0])
    if n * (8 * width + 64) > most_bytes:
        raise ValueError("too many queries to broadcast: ask in blocks")
    table = queries.select("path_id", "emb").toArrow()
    shared = emb.sparkSession.sparkContext.broadcast((np.array(table.column("path_id").to_pylist(), object), _matrix(table.column("emb"))))

    def compared(batches):
        ids, q = shared.value
        for b in batches:
            step = max(1, (1 << 22) // max(1, q.size))
            for at in range(0, b.num_rows, step):
                part = b.slice(at, step)
                e, names = _matrix(part.column("emb")), np.array(part.column("path_id").to_pylist(), object)
                d = np.sqrt(((q[:, None] - e[None]) ** 2).sum(2))
                i, j = np.nonzero(ids[:, None] != names)
                yield pa.RecordBatch.from_arrays([pa.array(ids[i].tolist(), pa.string()), pa.array(names[j].tolist(), pa.string()), pa.array(np.exp(-d[i, j]))], ["qid", "path_id", "sim"])

    return emb.select("path_id", "emb").mapInArrow(compared, "qid string, path_id string, sim double")


def rerank(answer: DataFrame, paths: DataFrame, k: int, which: str | Measure, **options) -> DataFrame:
    """The ``k`` nearest by the exact measure among the rows of an answer: only those paths are fetched."""
    d = distance(paths, answer.select(F.col("qid").alias("i"), F.col("path_id").alias("j")), which, **options)
    return ranked(d.select(F.col("i").alias("qid"), F.col("j").alias("path_id"), F.col("d").alias("dist")), k)


def topk_rerank(queries: DataFrame, emb: DataFrame, paths: DataFrame, fetch: int, k: int, which: str | Measure, candidates: DataFrame | None = None, **options) -> DataFrame:
    """``fetch`` nearest by embedding, then the ``k`` nearest of those by the exact measure."""
    return rerank(topk(queries, emb, fetch, candidates), paths, k, which, **options)


def embed_and_search(new_paths: DataFrame, model: Model, emb: DataFrame, k: int) -> DataFrame:
    """Nearest stored paths of paths that are new: embed once, then search."""
    return topk(embed(new_paths, model), emb, k)


def embedding_pairs(emb: DataFrame, eps: float | None = None, block: int = 512) -> DataFrame:
    """``i, j, d`` by embedding distance (``i < j``), those within ``eps`` if given: blocks meet blocks."""
    n = emb.count()
    blocks = max(1, -(-n // block))
    dealt = emb.withColumn("block", F.pmod(F.xxhash64("path_id"), F.lit(blocks)).cast("int"))
    held = dealt.groupBy("block").agg(F.collect_list(F.struct("path_id", "emb")).alias("held"))
    left = held.withColumn("other", F.explode(F.sequence(F.col("block"), F.lit(blocks - 1))))
    met = left.join(held.select(F.col("block").alias("other"), F.col("held").alias("held_b")), "other")
    parts = max(1, min(blocks * (blocks + 1) // 2, 4 * emb.sparkSession.sparkContext.defaultParallelism))
    met = met.repartition(parts, "block", "other")

    def pairs(batches):
        for b in batches:
            for k in range(b.num_rows):
                p, q = (b.column(c).slice(k, 1).flatten() for c in ("held", "held_b"))
                e, f = _matrix(p.field("emb")), _matrix(q.field("emb"))
                one, two = (np.array(x.field("path_id").to_pylist(), object) for x in (p, q))
                near = np.sqrt(np.maximum(0, (e**2).sum(1)[:, None] + (f**2).sum(1) - 2 * e @ f.T))
                keep = np.ones(near.shape, bool) if eps is None else near <= eps + 1e-6
                if b.column("block")[k].as_py() == b.column("other")[k].as_py():
                    keep &= np.triu(np.ones(near.shape, bool), 1)
                i, j = np.nonzero(keep)
                d = np.sqrt(((e[i] - f[j]) ** 2).sum(1))
                ok = np.ones(len(i), bool) if eps is None else d <= eps
                a, c = one[i[ok]], two[j[ok]]
                low = np.where(a < c, a, c).tolist() if len(a) else []
                high = np.where(a < c, c, a).tolist() if len(a) else []
                yield pa.RecordBatch.from_arrays([pa.array(low, pa.string()), pa.array(high, pa.string()), pa.array(d[ok])], ["i", "j", "d"])

    return met.select("block", "other", "held", "held_b").mapInArrow(pairs, "i string, j string, d double")
