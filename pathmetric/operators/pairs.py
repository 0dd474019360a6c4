"""Exact distances: pairs, matrices, nearest paths."""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType
from pyspark.sql.window import Window

from ..functions.exprs import SQL_MEASURES
from ..functions.kernels import Measure, Paths, Turned, has_rough, hausdorff, hausdorff_within, measure, pair_distances, rough, summaries
from .components import Scratch

#: Paths of a block of the distance matrix; bytes of query paths that are broadcast.
BLOCK_PATHS, BROADCAST_BYTES = 64, 256 << 20
#: Paths and points of a block of ``pairs_within``, and pairs of blocks that a task takes.
WITHIN_PATHS, WITHIN_POINTS, BLOCKS_AT_ONCE = 1024, 1 << 16, 8
#: Most pairs that an exact all-pairs run may ask for.
PAIR_BUDGET = 200_000_000
#: Paths, and pairs of queries and paths, that a task of a search holds at once.
PATHS_AT_ONCE, PAIRS_AT_ONCE = 4096, 1 << 18
#: Like paths that a search leaves out together.
LIKE_PATHS = 64


def with_distance(pairs: DataFrame, which: str | Measure, a: str = "pts_a", b: str = "pts_b", engine: str = "arrow", out: str = "d", **options) -> DataFrame:
    """Adds the distance of two path columns; ``engine='sql'`` computes it in Catalyst alone."""
    if engine == "sql":
        return pairs.withColumn(out, SQL_MEASURES[which](a, b, **options))
    m = measure(which, **options)
    schema = StructType([*pairs.schema.fields, StructField(out, DoubleType())])

    def measured(batches):
        for batch in batches:
            p, q = Paths.from_arrow(batch.column(a)), Paths.from_arrow(batch.column(b))
            at = np.arange(batch.num_rows)
            d = pair_distances(m, p, at, q, at)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(d, mask=np.isnan(d))], [*batch.schema.names, out])

    return pairs.mapInArrow(measured, schema)


def distance(paths: DataFrame, pairs: DataFrame, which: str | Measure, engine: str = "arrow", **options) -> DataFrame:
    """``i, j, d`` for given pairs of ids: two equi-joins and the kernel."""
    side = lambda c: paths.select(F.col("path_id").alias(c), F.col("pts").alias("pts_" + c))
    both = pairs.select("i", "j").join(side("i"), "i").join(side("j"), "j")
    return with_distance(both, which, "pts_i", "pts_j", engine, **options).select("i", "j", "d")


def pair_matrix(paths: DataFrame, which: str | Measure, half: bool = True, id_col: str = "path_id", block: int = BLOCK_PATHS, **options) -> DataFrame:
    """``i, j, d`` over all pairs (``i < j``; both ways and the diagonal too with ``half=False``).

    Blocks of paths meet blocks of paths: a path travels once to each partner block, not once to a pair.
    For pools and samples: refuses more than ``PAIR_BUDGET`` pairs.
    """
    n = paths.count()
    if n * (n - 1) // 2 > PAIR_BUDGET:
        raise ValueError(f"{n} paths have more pairs than the exact matrix may take; use embeddings or candidates")
    m = measure(which, **options)
    blocks = max(1, -(-n // block))
    dealt = paths.withColumn("block", F.pmod(F.xxhash64(id_col), F.lit(blocks)).cast("int"))
    held = dealt.groupBy("block").agg(F.collect_list(F.struct(F.col(id_col).alias("id"), "pts")).alias("held"))
    partners = F.explode(F.sequence(F.col("block"), F.lit(blocks - 1)))
    left = held.withColumn("other", partners)
    right = held.select(F.col("block").alias("other"), F.col("held").alias("held_b"))
    # Blocks are long rows, so that a few make a large partition: the pairs of blocks are dealt out.
    met = left.join(right, "other").repartition(max(1, min(blocks * (blocks + 1) // 2, 2 * paths.sparkSession.sparkContext.defaultParallelism)), "block", "other")
    kind = dict(paths.dtypes)[id_col]

    def matrix(batches):
        for b in batches:
            for k in range(b.num_rows):
                p, q = (b.column(c).slice(k, 1).flatten() for c in ("held", "held_b"))
                own = b.column("block")[k].as_py() == b.column("other")[k].as_py()
                a, c = Paths.from_arrow(p.field("pts")), Paths.from_arrow(q.field("pts"))
                i, j = (x.ravel() for x in np.meshgrid(np.arange(len(a)), np.arange(len(c)), indexing="ij"))
                if own:
                    i, j = i[i < j], j[i < j]
                d = pair_distances(m, a, i, c, j)
                one, two = np.array(p.field("id").to_pylist(), object)[i], np.array(q.field("id").to_pylist(), object)[j]
                low, high = (np.where(one < two, *x) for x in ((one, two), (two, one))) if len(i) else (one, two)
                typ = p.field("id").type
                yield pa.RecordBatch.from_arrays([pa.array(low.tolist(), typ), pa.array(high.tolist(), typ), pa.array(d)], ["i", "j", "d"])

    d = met.select("block", "other", "held", "held_b").mapInArrow(matrix, f"i {kind}, j {kind}, d double")
    if half:
        return d
    self_pairs = paths.select(F.col(id_col).alias("i"), F.col(id_col).alias("j"), F.lit(0.0).alias("d"))
    return d.unionByName(d.select(F.col("j").alias("i"), F.col("i").alias("j"), "d")).unionByName(self_pairs)


def pairs_within(paths: DataFrame, which: str | Measure, eps: float, block: int = WITHIN_PATHS) -> DataFrame:
    """``i, j, d`` of all pairs ``i < j`` with ``d <= eps``, for measures never below Hausdorff's (itself, Fréchet, DTW).

    Such pairs have boxes whose four sides differ by ``eps`` at most each.  Paths are dealt by the tiles of two of those sides,
    blocks of a tile meet blocks of the tiles around it, and a pair is measured if its boxes, then a few outer points, allow it.
    A block holds up to ``block`` paths and ``WITHIN_POINTS`` points on average: the larger it is, the less often a path travels.
    """
    m = measure(which)
    if m.name not in ("hausdorff", "frechet", "dtw"):
        raise ValueError(f"boxes do not bound {m.name}")
    size, slack = max(float(eps), 1e-9), float(eps) * (1 + 1e-9) + 1e-9
    sides = ["t0", "t1"]
    tile = lambda c: F.floor(F.array_min(F.transform("pts", lambda p: p[c])) / size)
    scratch = Scratch(paths.sparkSession)
    tiled = scratch.save(paths.filter(F.size("pts") > 0).select("path_id", "pts", *[tile(c).alias(t) for c, t in zip("xy", sides)]))
    # A tile of many paths is cut in several blocks; their number is one row a tile.
    cuts = F.ceil(F.greatest(F.count("*") / block, F.sum(F.size("pts")) / WITHIN_POINTS)).cast("int")
    own = tiled.join(tiled.groupBy(*sides).agg(cuts.alias("cuts")), sides).withColumn("own", F.pmod(F.xxhash64("path_id"), F.col("cuts")))
    held = scratch.save(own.groupBy(*sides, "own").agg(F.collect_list(F.struct(F.col("path_id").alias("id"), "pts")).alias("held")))
    # Of two tiles the one with the smaller sides calls on the other.
    steps = [s for s in itertools.product((-1, 0, 1), repeat=2) if s >= (0, 0)]
    around = F.explode(F.array(*[F.struct(*[F.lit(v).alias(t) for v, t in zip(s, sides)]) for s in steps]))
    keys = held.select(*sides, "own").withColumn("s", around)
    keys = keys.select(*[F.col(t).alias("a" + t) for t in sides], F.col("own").alias("aown"), *[(F.col(t) + F.col("s." + t)).alias(t) for t in sides])
    met = keys.join(held.select(*sides, "own"), sides)
    same = F.lit(True)
    for t in sides:
        same &= F.col(t) == F.col("a" + t)
    met = scratch.save(met.filter(~same | (F.col("aown") <= F.col("own"))).withColumn("same", same & (F.col("aown") == F.col("own"))))
    left = held.select(*[F.col(t).alias("a" + t) for t in sides], F.col("own").alias("aown"), F.col("held").alias("held_a"))
    both = met.join(left, [*("a" + t for t in sides), "aown"]).join(held.withColumnRenamed("held", "held_b"), [*sides, "own"])
    # Blocks are long rows: a few of them make a partition.
    parts = max(1, -(-met.count() // BLOCKS_AT_ONCE))
    both = both.select("same", "held_a", "held_b").repartition(parts)

    def close(batches):
        for b in batches:
            for k in range(b.num_rows):
                p, q = (b.column(c).slice(k, 1).flatten() for c in ("held_a", "held_b"))
                a, c = Paths.from_arrow(p.field("pts")), Paths.from_arrow(q.field("pts"))
                u, v = summaries(a), summaries(c)
                ok = np.ones((len(a), len(c)), bool)
                for side in (4, 5, 6, 7):
                    ok &= np.abs(u[:, None, side] - v[None, :, side]) <= slack
                if b.column("same")[k].as_py():
                    ok &= np.triu(np.ones(ok.shape, bool), 1)
                rows, cols = (np.flatnonzero(ok.any(x)) for x in (1, 0))
                if not len(rows):
                    continue
                # Like paths beside each other: what a path is held against is then a short stretch.
                rows, cols = rows[np.argsort(u[rows, 4])], cols[np.argsort(v[cols, 4])]
                a, c, ok = a.some(rows), c.some(cols), ok[rows][:, cols]
                if m.kernel is hausdorff and not m.options:
                    i, j, d = hausdorff_within(a, c, ok, float(eps))
                else:
                    i, j = np.nonzero(ok)
                    for few, all_, x, y in ((_outer(a), c, 0, 1), (_outer(c), a, 1, 0)):
                        near = pair_distances(_ONE_WAY, few, (i, j)[x], all_, (i, j)[y]) <= slack
                        i, j = i[near], j[near]
                    d = pair_distances(m, a, i, c, j)
                    keep = d <= eps
                    i, j, d = i[keep], j[keep], d[keep]
                i, j = rows[i], cols[j] + len(p)
                names = pa.concat_arrays([p.field("id"), q.field("id")])
                place = np.unique(np.array(names.to_pylist(), object), return_inverse=True)[1]
                for at in range(0, len(d), PAIRS_AT_ONCE):
                    x, y = i[at : at + PAIRS_AT_ONCE], j[at : at + PAIRS_AT_ONCE]
                    ends = (names.take(pa.array(np.where((place[x] < place[y]) == first, x, y))) for first in (True, False))
                    yield pa.RecordBatch.from_arrays([*ends, pa.array(d[at : at + PAIRS_AT_ONCE])], ["i", "j", "d"])

    return both.mapInArrow(close, "i string, j string, d double")


#: Hausdorff's distance one way: from some points of a path it is never above the distance both ways.
_ONE_WAY = measure("hausdorff", directed=True)


def _outer(p: Paths) -> Paths:
    """First and last point of each path, and those farthest to each side: six points a path (none may be empty)."""
    row = np.repeat(np.arange(len(p)), p.n)
    ends = [p.off[:-1], p.off[1:] - 1]
    for v in (p.x, p.y):
        order = np.lexsort((v, row))
        ends += [order[p.off[:-1]], order[p.off[1:] - 1]]
    at = np.stack(ends, 1).ravel()
    return Paths(p.x[at], p.y[at], np.arange(len(p) + 1) * len(ends))


def pair_rows(paths: DataFrame, block: int = 4 * BLOCK_PATHS) -> DataFrame:
    """``i, j, pts_a, pts_b`` for all pairs ``i < j`` of a pool, as an equi-join on pairs of blocks; refuses more than ``PAIR_BUDGET`` pairs."""
    n = paths.count()
    if n * (n - 1) // 2 > PAIR_BUDGET:
        raise ValueError(f"{n} paths have more pairs than may be written out")
    blocks = max(1, -(-n // block))
    own = F.pmod(F.xxhash64("path_id"), F.lit(blocks)).cast("int")
    dealt = paths.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.select("path_id", "pts", F.least("own", "other").alias("one"), F.greatest("own", "other").alias("two"))
    side = lambda i, p: dealt.select(F.col("path_id").alias(i), F.col("pts").alias(p), "one", "two")
    # Two paths of one block meet where the block meets itself, others where their blocks meet: once in all.
    home = lambda i: F.pmod(F.xxhash64(i), F.lit(blocks)).cast("int")
    met = side("i", "pts_a").join(side("j", "pts_b"), ["one", "two"]).filter(F.col("i") < F.col("j"))
    here = (F.least(home("i"), home("j")) == F.col("one")) & (F.greatest(home("i"), home("j")) == F.col("two"))
    return met.filter(here).select("i", "j", "pts_a", "pts_b")


def ranked(rows: DataFrame, k: int, id_col: str = "path_id") -> DataFrame:
    """``qid, rank, path_id, dist``: the ``k`` nearest of each query, ties by id."""
    w = Window.partitionBy("qid").orderBy("dist", id_col)
    top = rows.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return top.select("qid", F.col("rank").cast("long"), "path_id", "dist")


def collect_paths(queries: DataFrame, most_bytes: int = BROADCAST_BYTES):
    """Query ids and paths on the driver, after a check of their size.  They are computed once and written."""
    queries = Scratch(queries.sparkSession).save(queries.select("path_id", "n", "pts"))
    size = queries.agg(F.count("*").alias("q"), F.coalesce(F.sum("n"), F.lit(0)).alias("p")).first()
    if 16 * size["p"] + 64 * size["q"] > most_bytes:
        raise ValueError("too many query points to broadcast: ask in blocks, or join candidates instead")
    table = queries.select("path_id", "pts").toArrow()
    ids = np.array(table.column("path_id").to_pylist(), object)
    order = np.argsort(ids)
    return ids[order], Paths.from_arrow(table.column("pts").take(pa.array(order)))


class Nearest:
    """A task's ``k`` nearest of each query: a few numbers a query, however many paths pass by."""

    def __init__(self, queries: int, k: int):
        self.k, self.d, self.at = k, np.full((queries, k), np.inf), np.full((queries, k), -1, np.int64)
        self.names, self.seen = np.zeros(0, object), 0

    def meet(self, names: np.ndarray) -> int:
        """Takes the ids of the next paths; their places count from the returned one.  Ids that no query holds are let go now and then."""
        if self.seen + len(names) > len(self.names):
            held, back = np.unique(self.at[self.at >= 0], return_inverse=True)
            kept = self.names[held]
            self.names = np.zeros(2 * (len(kept) + len(names)), object)
            self.names[: len(kept)] = kept
            self.at[self.at >= 0], self.seen = back, len(kept)
        first, self.seen = self.seen, self.seen + len(names)
        self.names[first : self.seen] = names
        return first

    def limit(self, rows) -> np.ndarray:
        """The k-th distance so far; infinite where fewer were found."""
        return np.where(self.at[rows, -1] >= 0, self.d[rows, -1], np.inf)

    def add(self, i: np.ndarray, d: np.ndarray, at: np.ndarray) -> None:
        """Distances of queries ``i`` to the paths at places ``at``; null distances are passed over, ties go by id."""
        good = d <= self.limit(i)
        i, d, at = i[good], d[good], at[good]
        if not len(i):
            return
        rows = np.unique(i)
        old, col = np.nonzero(self.at[rows] >= 0)
        old = rows[old]
        i, d, at = np.concatenate([old, i]), np.concatenate([self.d[old, col], d]), np.concatenate([self.at[old, col], at])
        order = np.lexsort((d, i))
        i, d, at = i[order], d[order], at[order]
        same = (i[1:] == i[:-1]) & (d[1:] == d[:-1])
        if same.any():
            tied = np.zeros(len(i), bool)
            tied[1:] |= same
            tied[:-1] |= same
            t = np.flatnonzero(tied)
            at[t] = at[t][np.lexsort((self.names[at[t]], d[t], i[t]))]
        place = np.arange(len(i)) - np.searchsorted(i, i)
        keep = place < self.k
        self.d[i[keep], place[keep]], self.at[i[keep], place[keep]] = d[keep], at[keep]

    def batches(self, ids: np.ndarray, rows: int = 1 << 16):
        """What was found as ``qid, path_id, dist``, a bounded number of rows at once."""
        step = max(1, rows // self.k)
        for a in range(0, len(ids), step):
            row, col = np.nonzero(self.at[a : a + step] >= 0)
            row += a
            found = self.names[self.at[row, col]].tolist()
            yield pa.RecordBatch.from_arrays([pa.array(ids[row].tolist(), pa.string()), pa.array(found, pa.string()), pa.array(self.d[row, col])], ["qid", "path_id", "dist"])


def own_rows(ids: np.ndarray, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``i, j``: queries and paths of the same id, ordered by query (``ids`` are sorted)."""
    places: dict = {}
    for j, n in enumerate(names.tolist()):
        places.setdefault(n, []).append(j)
    pairs = [(i, j) for i, n in enumerate(ids.tolist()) for j in places.get(n, ())]
    i, j = np.array(pairs, np.int64).reshape(-1, 2).T
    return i, j


def exact_topk(queries: DataFrame, corpus: DataFrame, k: int, which: str | Measure, prune: bool = True, skip_self: bool = True, **options) -> DataFrame:
    """``qid, rank, path_id, dist``: the true ``k`` nearest paths.

    The queries (size-checked) are broadcast, the corpus is scanned once, each task hands on its best
    ``k`` a query.  Blocks of queries meet blocks of paths, so that a task holds at most ``PAIRS_AT_ONCE`` pairs.  They
    are measured in the order of their lower bounds, until a bound passes the k-th best; blocks of like paths that are farther
    than that from a block of like queries are left out whole.  ``prune=False`` measures all pairs (brute force) and gives the same answer:
    in single precision where the measure's kernel has such a form, then in double precision the pairs that may be among the ``k`` best by that.
    """
    m = measure(which, **options)
    ids, paths = collect_paths(queries)
    gap = m.options.get("gap", (0.0, 0.0))
    q_sum = np.asfortranarray(summaries(paths, gap))
    shared = corpus.sparkSession.sparkContext.broadcast((ids, paths, q_sum, like_blocks(q_sum, max(1, PAIRS_AT_ONCE // PATHS_AT_ONCE)) if prune else None))

    def nearest(batches):
        qid, q, q_sum, groups = shared.value
        best = Nearest(len(qid), k)
        if prune:
            q_range, group = ranges(q_sum, groups), np.zeros(len(qid), np.int64)
            for g, rows in enumerate(groups):
                group[rows] = g
        for whole in batches:
            for start in range(0, whole.num_rows if len(qid) else 0, PATHS_AT_ONCE):
                b = whole.slice(start, PATHS_AT_ONCE)
                c = Paths.from_arrow(b.column("pts"))
                names = np.array(b.column("path_id").to_pylist(), object)
                first, c_sum = best.meet(names), np.asfortranarray(summaries(c, gap))
                own_i, own_j = own_rows(qid, names) if skip_self else (np.zeros(0, np.int64),) * 2
                if prune:
                    blocks = like_blocks(c_sum, LIKE_PATHS)
                    far = m.block_bound(q_range, ranges(c_sum, blocks))
                    by_group = np.argsort(group[own_i], kind="stable")
                    own_i, own_j = own_i[by_group], own_j[by_group]
                    cuts = np.searchsorted(group[own_i], np.arange(len(groups) + 1))
                    for g, rows in enumerate(groups):
                        own = own_i[cuts[g] : cuts[g + 1]], own_j[cuts[g] : cuts[g + 1]]
                        # The nearest blocks first, so that most others are left out.
                        order = np.argsort(far[g], kind="stable")
                        for some in (order[: -(-4 * k // LIKE_PATHS)], order[-(-4 * k // LIKE_PATHS) :]):
                            some = some[~(far[g, some] > best.limit(rows).max())]
                            if len(some):
                                cols = np.concatenate([blocks[x] for x in some])
                                bound = m.lower_bound(q_sum[rows][:, None], c_sum[cols][None])
                                if len(own[0]):
                                    bound[_places(rows, cols, *own)] = np.nan
                                _by_bounds(best, m, q, c, rows, cols, bound, first)
                    continue
                step, turned = max(1, PAIRS_AT_ONCE // len(names)), Turned(c, gap) if has_rough(m) else None
                for a in range(0, len(qid), step):
                    rows = np.arange(a, min(a + step, len(qid)))
                    own = slice(*np.searchsorted(own_i, (a, a + step)))
                    _all_pairs(best, m, q, c, rows, turned, (own_i[own] - a, own_j[own]), first)
        yield from best.batches(qid)

    return ranked(corpus.select("path_id", "pts").mapInArrow(nearest, "qid string, path_id string, dist double"), k)


def like_blocks(s: np.ndarray, most: int) -> list[np.ndarray]:
    """Rows of summaries in blocks of at most ``most`` alike ones: halved along the box's side or sum that differs most."""
    todo, out = [np.arange(len(s))] if len(s) else [], []
    while todo:
        at = todo.pop()
        if len(at) <= most:
            out.append(np.sort(at))
            continue
        v = s[at][:, [4, 5, 6, 7, 10, 11]]
        half = len(at) // 2
        order = np.argpartition(v[:, np.ptp(v, 0).argmax()], half)
        todo += [at[order[:half]], at[order[half:]]]
    return out


def ranges(s: np.ndarray, blocks: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Least and largest summaries of each block."""
    return tuple(np.array([f(s[b], 0) for b in blocks]).reshape(len(blocks), s.shape[1]) for f in (np.min, np.max))


def _places(rows: np.ndarray, cols: np.ndarray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the pairs ``i, j`` stand in a table of ``rows`` and ``cols``; those outside are left out."""
    order = np.argsort(cols)
    at = np.minimum(np.searchsorted(cols, j, sorter=order), len(cols) - 1)
    held = cols[order[at]] == j
    return np.searchsorted(rows, i[held]), order[at[held]]


def _by_bounds(best: Nearest, m: Measure, q: Paths, c: Paths, rows: np.ndarray, cols: np.ndarray, bound: np.ndarray, first: int) -> None:
    """Measures a block's pairs, the smallest bounds first and more each time, until no bound is within the k-th best; nulls are measured or not asked for."""
    few = 2 * best.k
    while True:
        open_ = bound <= best.limit(rows)[:, None]
        count = open_.sum(1)
        most = int(count.max(initial=0))
        if not most:
            return
        if most > few:
            live = np.flatnonzero(count)
            j = np.argpartition(np.where(open_[live], bound[live], np.inf), few - 1, 1)[:, :few]
            i, j = np.repeat(live, few), j.ravel()
            ok = open_[i, j]
            i, j = i[ok], j[ok]
        else:
            i, j = np.nonzero(open_)
        best.add(rows[i], pair_distances(m, q, rows[i], c, cols[j]), first + cols[j])
        bound[i, j] = np.nan
        few *= 2


def _all_pairs(best: Nearest, m: Measure, q: Paths, c: Paths, rows: np.ndarray, turned: Turned | None, own: tuple[np.ndarray, np.ndarray], first: int) -> None:
    """Measures all pairs of a block of queries and one of paths but for their own; the answer holds double precision alone."""
    if turned is None:
        i, j = np.repeat(rows, len(c)), np.tile(np.arange(len(c)), len(rows))
        low = high = pair_distances(m, q, i, c, j).reshape(len(rows), -1)
    else:
        low, high = rough(m, q, rows, turned)
    low[own] = high[own] = np.nan
    last = best.limit(rows)
    if len(c) > best.k:
        last = np.fmin(last, np.partition(high, best.k - 1, 1)[:, best.k - 1])
    i, j = np.nonzero(low <= last[:, None])
    best.add(rows[i], low[i, j] if turned is None else pair_distances(m, q, rows[i], c, j), first + j)


def medoid(paths: DataFrame, which: str | Measure, group_col: str, **options) -> DataFrame:
    """``group, path_id, total``: each group's path with the least total distance to the others (small groups)."""
    m = measure(which, **options)

    def one(key, table):
        c = Paths.from_arrow(table.column("pts"))
        names = np.array(table.column("path_id").to_pylist(), object)
        i, j = (x.ravel() for x in np.meshgrid(np.arange(len(c)), np.arange(len(c)), indexing="ij"))
        total = pair_distances(m, c, i, c, j).reshape(len(c), -1).sum(1)
        at = min(range(len(c)), key=lambda r: (total[r], names[r]))
        return pa.table({"group": [key[0].as_py()], "path_id": [names[at]], "total": [total[at]]})

    return paths.groupBy(group_col).applyInArrow(one, f"group {dict(paths.dtypes)[group_col]}, path_id string, total double")
