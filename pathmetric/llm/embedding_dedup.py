"""Embedding near-dedup over an inverted multi-index: visited cells meet, their vectors are compared exactly."""

from __future__ import annotations

from dataclasses import dataclass
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, FloatType, LongType, StructField, StructType
from pyspark.sql.window import Window

from .common import Scratch, connected_components

#: Least cosine of a link.
LEAST_COSINE = 0.93
#: Vectors the codebooks are fitted on, vectors whose partners set the number of visited cells, and the
#: share of those partners that the visits must reach.
FIT_ROWS, TUNE_ROWS, TARGET_RECALL = 4096, 512, 0.999
#: Vectors of the largest label aimed at in a cell, and most centroids of a codebook.
CELL_ROWS, MOST_CENTROIDS = 32, 1024
#: Vectors of a block of the verifying product; a length that no more vectors have needs no index.
BLOCK_ROWS = 256
#: Cell sums formed at once while cells are visited.
STEP_SUMS = 1 << 21


@dataclass
class MultiIndex:
    """Two codebooks, one for each half of the vectors; a cell is a pair of centroids."""

    dim: int
    left: np.ndarray
    right: np.ndarray

    def traverse(self, x: np.ndarray, visits: int) -> np.ndarray:
        """The ``visits`` nearest cells of each vector, nearest first (multi-sequence order).

        A cell at places (i, j) of the two sorted lists comes after (i+1)(j+1)-1 others, so the
        first ``visits`` cells lie under that hyperbola: only those sums are formed and sorted.
        """
        sides = self._costs(x)
        near = [np.argsort(d, 1, kind="stable")[:, :visits] for d in sides]
        cost = [np.take_along_axis(d, o, 1) for d, o in zip(sides, near)]
        wide = np.minimum(visits // np.arange(1, near[0].shape[1] + 1), near[1].shape[1])
        i = np.repeat(np.arange(near[0].shape[1]), wide)
        j = np.concatenate([np.arange(w) for w in wide])
        out = []
        step = max(1, STEP_SUMS // len(i))
        for k in range(0, len(x), step):
            part = slice(k, k + step)
            order = np.argsort(cost[0][part][:, i] + cost[1][part][:, j], 1, kind="stable")[:, :visits]
            cells = near[0][part][:, i].astype(np.int64) * len(self.right) + near[1][part][:, j]
            out.append(np.take_along_axis(cells, order, 1))
        return np.concatenate(out) if out else np.zeros((0, min(visits, self.cells)), np.int64)

    @property
    def cells(self) -> int:
        return len(self.left) * len(self.right)

    def _costs(self, x: np.ndarray) -> list[np.ndarray]:
        half = self.dim // 2
        return [(part**2).sum(1)[:, None] + (book**2).sum(1) - 2 * part @ book.T for part, book in ((x[:, :half], self.left), (x[:, half:], self.right))]

    def rank(self, x: np.ndarray, cells: np.ndarray) -> np.ndarray:
        """How many cells come before each vector's given cell in its order; nothing is cut off."""
        left, right = self._costs(x)
        own = np.arange(len(x))
        total = left[own, cells // len(self.right)] + right[own, cells % len(self.right)]
        total -= 1e-12 * (1 + np.abs(total))  # its own sum must not come before itself by rounding
        left.sort(1), right.sort(1)
        return np.array([np.searchsorted(right[k], total[k] - left[k]).sum() for k in range(len(x))], np.int64)


def _codebook(x: np.ndarray, k: int, rounds: int = 12, seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    book = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(rounds):
        near = ((book**2).sum(1) - 2 * x @ book.T).argmin(1)
        count = np.bincount(near, minlength=len(book))
        total = np.zeros_like(book)
        np.add.at(total, near, x)
        book[count > 0] = total[count > 0] / count[count > 0, None]
    if len(book) > 2:  # along the main direction: cells of like numbers lie near one another
        centred = book - book.mean(0)
        book = book[np.argsort(centred @ np.linalg.svd(centred, full_matrices=False)[2][0], kind="stable")]
    return book


def unit_rows(column) -> np.ndarray:
    """Rows of a list column as unit vectors in double precision (lengths equal, none zero)."""
    arr = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(arr):
        return np.zeros((0, 1))
    x = arr.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(arr), -1)
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x**2).sum(1))[:, None]


def distinct_vectors(vectors: DataFrame, id_col: str, vector_col: str, label_col: str) -> DataFrame:
    """``label, vec, rep, copies, dim``: usable vectors (label, finite, not zero), equal ones once; floats stay floats."""
    v = F.col(vector_col)
    usable = (
        F.col(label_col).isNotNull()
        & F.col(id_col).isNotNull()
        & (F.size(v) > 0)
        & F.forall(v, lambda x: F.coalesce((x == x) & (F.abs(x) < float("inf")), F.lit(False)))
        & F.exists(v, lambda x: x != 0)
    )
    return (
        vectors.filter(F.coalesce(usable, F.lit(False)))
        .groupBy(F.col(label_col).alias("label"), v.cast(_vector_type(vectors, vector_col)).alias("vec"))
        .agg(F.min(id_col).alias("rep"), F.count("*").alias("copies"))
        .withColumn("dim", F.size("vec"))
    )


def _vector_type(vectors: DataFrame, vector_col: str) -> str:
    kind = vectors.schema[vector_col].dataType
    return "array<float>" if isinstance(kind, ArrayType) and isinstance(kind.elementType, FloatType) else "array<double>"


def _sample(reps: DataFrame, dim: int, rows: int, salt: int) -> pa.Table:
    own = reps.filter(F.col("dim") == dim).select("rep", "label", "vec")
    return own.orderBy(F.xxhash64(F.lit(salt), "rep"), "rep").limit(rows).toArrow()


def fit_index(reps: DataFrame, n: int, dim: int) -> MultiIndex:
    """Codebooks for some ``n`` vectors a label, fitted on ``FIT_ROWS`` vectors that a hash draws."""
    x = unit_rows(_sample(reps, dim, FIT_ROWS, 1).column("vec"))
    k = int(np.clip(np.ceil(np.sqrt(n / CELL_ROWS)), 1, min(MOST_CENTROIDS, max(1, len(x) // 4))))
    half = dim // 2
    return MultiIndex(dim, _codebook(x[:, :half], k), _codebook(x[:, half:], k))


class Visits(NamedTuple):
    """Cells to visit, the true links of the sample and the share of partners that the visits reach."""

    visits: int
    links: int
    recall: float


def planted_partners(x: np.ndarray, least: float, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Unit vectors and, for each, partners at exactly the ``least`` cosine: in a random direction, and towards another one."""
    rng = np.random.default_rng(seed)
    own, partner = [], []
    for towards in (rng.normal(size=x.shape), x[rng.permutation(len(x))]):
        off = towards - (towards * x).sum(1)[:, None] * x
        size = np.sqrt((off**2).sum(1))
        some = size > 1e-9
        own.append(x[some])
        partner.append(least * x[some] + np.sqrt(1 - least * least) * off[some] / size[some, None])
    return np.concatenate(own), np.concatenate(partner)


def tune_visits(reps: DataFrame, index: MultiIndex, least: float, target: float = TARGET_RECALL) -> Visits:
    """Visits (a power of two) that reach ``target`` of the partners of hash-drawn vectors, whichever way it is measured.

    Partners planted at the bound itself, the hardest links, can be measured on any table.  The true links
    of ``TUNE_ROWS`` vectors, held against all rows in blocks, count beside them where there are any, each
    vector's links weighing the same together.  The visits are not bounded: where nothing less reaches the
    target they are all cells, and every pair of a label is compared.
    """
    sample = _sample(reps, index.dim, TUNE_ROWS, 2)
    q, ids = unit_rows(sample.column("vec")), sample.column("rep").to_numpy()
    labels = np.array(sample.column("label").to_pylist())
    steps = int(np.ceil(np.log2(max(2, index.cells)))) + 1
    powers = 1 << np.arange(steps)

    x, y = planted_partners(q, least) if index.dim > 1 else (q, q)
    near = np.minimum(index.rank(x, index.traverse(y, 1)[:, 0]), index.rank(y, index.traverse(x, 1)[:, 0])) if len(x) else np.zeros(0)
    planted = np.array([(near < p).mean() if len(near) else 1.0 for p in powers])

    shared = reps.sparkSession.sparkContext.broadcast((q, ids, labels, index))

    def ranks(batches):
        q, ids, labels, index = shared.value
        count = np.zeros((len(ids), steps), np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            x, label = unit_rows(b.column("vec")), np.array(b.column("label").to_pylist())
            a, c = np.nonzero((q @ x.T >= least) & (labels[:, None] == label) & (ids[:, None] != b.column("rep").to_numpy()))
            if len(a):
                pair, back = np.unique(np.stack([a, index.traverse(x[c], 1)[:, 0]]), axis=1, return_inverse=True)
                place = np.searchsorted(powers, index.rank(q[pair[0]], pair[1]) + 1)  # the first power that covers the rank
                np.add.at(count, (a, np.minimum(place, steps - 1)[back.ravel()]), 1)
        a, place = np.nonzero(count)
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(place), pa.array(count[a, place])], ["query", "place", "links"])

    own = reps.filter(F.col("dim") == index.dim).select("rep", "label", "vec")
    rows = own.mapInArrow(ranks, "query long, place long, links long").groupBy("query", "place").agg(F.sum("links").alias("links"))
    count = np.zeros((len(ids), steps))
    for r in rows.collect():  # one row for each sampled vector and power of two
        count[r["query"], r["place"]] = r["links"]
    linked = count[count.sum(1) > 0]
    share = (np.cumsum(linked, 1) / linked.sum(1, keepdims=True)).mean(0) if len(linked) else np.ones(steps)
    reached = np.minimum(planted, share)
    reached[-1] = 1.0  # all cells
    at = int(np.flatnonzero(reached >= target)[0])
    return Visits(int(min(powers[at], index.cells)), int(count.sum()), float(reached[at]))


def fit_indexes(reps: DataFrame, least: float, target: float) -> dict[int, tuple[MultiIndex, Visits]]:
    """An index and its visits for each length that more than ``BLOCK_ROWS`` vectors of a label have."""
    sizes = reps.groupBy("label", "dim").agg(F.count("*").alias("n")).groupBy("dim").agg(F.max("n").alias("n"))
    out = {}
    for r in sizes.filter(F.col("n") > BLOCK_ROWS).orderBy("dim").collect():  # one row a length
        index = fit_index(reps, r["n"], r["dim"])
        out[r["dim"]] = index, tune_visits(reps, index, least, target)
    return out


def _of_one_length(batch: pa.RecordBatch):
    """Parts of a batch whose vectors have one length, with that length."""
    dim = batch.column("dim").to_numpy()
    for d in np.unique(dim):
        yield int(d), batch if (dim == d).all() else batch.filter(pa.array(dim == d))


def _place(reps: DataFrame, indexes: dict) -> DataFrame:
    """``reps`` plus ``home``, the nearest cell; vectors of a rare length share one."""
    shared = reps.sparkSession.sparkContext.broadcast({d: i for d, (i, _) in indexes.items()})

    def placed(batches):
        for b in batches:
            for dim, part in _of_one_length(b):
                index = shared.value.get(dim)
                home = np.zeros(part.num_rows, np.int64) if index is None else index.traverse(unit_rows(part.column("vec")), 1)[:, 0]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(home)], [*part.schema.names, "home"])

    return reps.mapInArrow(placed, StructType([*reps.schema.fields, StructField("home", LongType())]))


def _visited(placed: DataFrame, indexes: dict) -> DataFrame:
    """``label, dim, home, cell``: the cells that some vector of a home cell visits, its own included; vectors stay where they are."""
    shared = placed.sparkSession.sparkContext.broadcast(indexes)
    kind = StructType([placed.schema["label"], placed.schema["dim"], *(StructField(c, LongType()) for c in ("home", "cell"))])

    def visits(batches):
        for b in batches:
            for dim, part in _of_one_length(b):
                label = part.column("label").dictionary_encode()
                home = part.column("home").to_numpy()
                key = np.stack([label.indices.to_numpy().astype(np.int64), home], 1)
                if dim not in shared.value:
                    pairs = np.unique(np.concatenate([key, home[:, None]], 1), axis=0)
                else:
                    index, plan = shared.value[dim]
                    x, pairs = unit_rows(part.column("vec")), []
                    step = max(1, STEP_SUMS // (2 * plan.visits))  # many visits: fewer vectors at once
                    for k in range(0, len(x), step):
                        cells = np.concatenate([home[k : k + step, None], index.traverse(x[k : k + step], plan.visits)], 1)
                        wide = np.repeat(key[k : k + step], cells.shape[1], 0)
                        pairs.append(np.unique(np.concatenate([wide, cells.reshape(-1, 1)], 1), axis=0))
                    pairs = np.unique(np.concatenate(pairs), axis=0)
                cols = [label.dictionary.take(pa.array(pairs[:, 0])), pa.array(np.full(len(pairs), dim, np.int32)), pa.array(pairs[:, 1]), pa.array(pairs[:, 2])]
                yield pa.RecordBatch.from_arrays(cols, ["label", "dim", "home", "cell"])

    return placed.select("label", "dim", "home", "vec").mapInArrow(visits, kind).distinct()


def _cell_blocks(placed: DataFrame) -> DataFrame:
    """``label, dim, cell, run, parts``: where a cell's vectors are held.

    Neighbouring small cells of a label share a block (``run``, ``parts`` is 0); a cell of ``BLOCK_ROWS``
    vectors or more is dealt in ``parts`` blocks of its own.  The window runs over a label's cells, of which
    there are at most ``MOST_CENTROIDS`` squared, not over its vectors.
    """
    cells = placed.groupBy("label", "dim", F.col("home").alias("cell")).agg(F.count("*").alias("n"))
    small = F.when(F.col("n") < BLOCK_ROWS, F.col("n")).otherwise(0)
    before = F.sum(small).over(Window.partitionBy("label", "dim").orderBy("cell")) - small
    return cells.select(
        "label",
        "dim",
        "cell",
        F.when(F.col("n") < BLOCK_ROWS, F.floor(before / BLOCK_ROWS)).otherwise(F.col("cell")).alias("run"),
        F.when(F.col("n") < BLOCK_ROWS, 0).otherwise(F.ceil(F.col("n") / BLOCK_ROWS)).cast("long").alias("parts"),
    )


def _block_pairs(visited: DataFrame, spots: DataFrame) -> DataFrame:
    """``label, dim, block, other``: each unordered pair of blocks between which some vector visits, once."""
    every = F.when(F.col("parts") > 0, F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).otherwise(F.array(F.lit(-1).cast("long")))
    blocks = lambda cell, name: spots.select("label", "dim", F.col("cell").alias(cell), F.struct("run", every.alias("part")).alias(name))
    each = lambda df, name: df.withColumn(name, F.explode(F.transform(F.col(name)["part"], lambda p: F.struct(F.col(name)["run"].alias("run"), p.alias("part")))))
    keys = ["label", "dim"]
    near = visited.join(blocks("home", "a"), [*keys, "home"]).join(blocks("cell", "b"), [*keys, "cell"])
    near = near.select(*keys, "a", "b").distinct()
    near = each(each(near, "a"), "b")
    return near.select(*keys, F.least("a", "b").alias("block"), F.greatest("a", "b").alias("other")).distinct()


def _blocks(placed: DataFrame, spots: DataFrame) -> DataFrame:
    """``label, dim, block, held``: the vectors of each block."""
    part = F.when(F.col("parts") > 0, F.pmod(F.xxhash64("rep"), F.col("parts"))).otherwise(F.lit(-1).cast("long"))
    at = placed.join(spots.withColumnRenamed("cell", "home"), ["label", "dim", "home"])
    return (
        at.withColumn("block", F.struct("run", part.alias("part")))
        .repartition("label", "dim", "block")  # else the join's layout would be taken and a hot cell meet in one task
        .groupBy("label", "dim", "block")
        .agg(F.collect_list(F.struct("rep", "copies", "vec")).alias("held"))
    )


def _verify(batches, least: float):
    """Each block against another one or itself: link counts of both ends and a spanning forest."""
    for b in batches:
        for k in range(b.num_rows):
            p, r = (b.column(c).slice(k, 1).flatten() for c in ("held", "held_b"))
            pid, rid = p.field("rep").to_numpy(), r.field("rep").to_numpy()
            pc, rc = p.field("copies").to_numpy(), r.field("copies").to_numpy()
            link = unit_rows(p.field("vec")) @ unit_rows(r.field("vec")).T >= least
            itself = b.column("itself")[k].as_py()
            if itself:
                link = np.triu(link, 1)
            if not link.any():
                continue
            a, c = np.nonzero(link)
            if itself:
                link |= link.T
            ids = np.concatenate([pid[a], rid[c]])
            links = np.concatenate([rc[c], pc[a]])
            root_p, root_r = pid.copy(), rid.copy()
            while True:  # smallest id reachable inside the block pair
                low = np.where(link, root_r, np.iinfo(np.int64).max).min(1)
                new_p = np.minimum(root_p, low)
                new_r = np.minimum(root_r, np.where(link, new_p[:, None], np.iinfo(np.int64).max).min(0))
                if (new_p == root_p).all() and (new_r == root_r).all():
                    break
                root_p, root_r = new_p, new_r
            nodes, back = np.unique(ids, return_inverse=True)
            sums = np.zeros(len(nodes), np.int64)
            np.add.at(sums, back, links)
            # An id on both sides may stand in two trees: both edges are kept.
            both = np.array([[i, x] for side, top in ((pid, root_p), (rid, root_r)) for i, x in zip(side.tolist(), top.tolist()) if i != x])
            both = both.reshape(-1, 2)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.concatenate([nodes, both[:, 0]])),
                    pa.array(np.concatenate([sums, np.zeros(len(both), np.int64)])),
                    pa.array(np.concatenate([nodes, both[:, 1]])),
                ],
                ["id", "links", "root"],
            )


def embedding_links(
    vectors: DataFrame,
    least: float = LEAST_COSINE,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    label_col: str = "label",
    target: float = TARGET_RECALL,
) -> DataFrame:
    """One row per vector: ``vec_id, n_links, component_id, kept``.

    Equal vectors of a label stand for one.  Two codebooks, one for each half of a vector, make a grid of
    cells; every vector lies in its nearest cell and visits its nearest cells in multi-sequence order, as many
    as ``tune_visits`` measured for the ``target`` recall.  Blocks of vectors between which somebody visits
    meet once and are compared in full, in double precision: links are exact, and more are found than
    the target says, as a block brings all its vectors.  A vector travels once for each pair of blocks.

    Null label, null or empty vector, null or non-finite components and zero vectors link with
    nothing; vectors of different lengths never link; ids must identify rows (a repeated row counts
    as a copy); null ids come out unlinked; an empty table gives no rows; other columns are ignored.
    """
    spark = vectors.sparkSession
    scratch = Scratch(spark)
    vectors = vectors.select(
        F.col(id_col).alias("vec_id"), F.col(vector_col).alias("embedding"), F.col(label_col).alias("label")
    )
    reps = scratch.save(distinct_vectors(vectors, "vec_id", "embedding", "label"))
    none = F.lit(0).cast("long")
    indexes = fit_indexes(reps, least, target)
    placed = scratch.save(_place(reps, indexes))
    spots = scratch.save(_cell_blocks(placed))
    pairs = scratch.save(_block_pairs(_visited(placed, indexes), spots))
    held = scratch.save(_blocks(placed, spots))
    right = held.select("label", "dim", F.col("block").alias("other"), F.col("held").alias("held_b"))
    met = pairs.join(held, ["label", "dim", "block"]).join(right.hint("shuffle_hash"), ["label", "dim", "other"])
    met = met.select((F.col("block") == F.col("other")).alias("itself"), "held", "held_b")
    found = scratch.save(met.mapInArrow(lambda batches: _verify(batches, least), "id long, links long, root long"))

    links = found.groupBy("id").agg(F.sum("links").alias("linked"))
    comps = connected_components(found.select(F.col("id").alias("u"), F.col("root").alias("v")).distinct(), scratch)
    classes = placed.select("label", "vec", "rep", "copies").join(links, F.col("rep") == links["id"], "left").drop("id")
    classes = classes.join(comps, F.col("rep") == comps["id"], "left").select(
        F.col("label").alias("l"),
        "vec",
        (F.col("copies") - 1 + F.coalesce("linked", none)).alias("n"),
        F.coalesce("component", "rep").alias("component"),
    )
    classes = scratch.save(classes)
    keyed = vectors.withColumn("v", F.col("embedding").cast(_vector_type(vectors, "embedding")))
    out = keyed.join(classes, (F.col("label") == F.col("l")) & (F.col("v") == F.col("vec")), "left")
    component = F.coalesce("component", "vec_id")
    return out.select(
        "vec_id", F.coalesce("n", none).alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept")
    )
