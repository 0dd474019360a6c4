"""Spatial filters in front of a search: packed boxes and an inverted grid."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.exprs import path_box
from .grid import GridSpec, packed_cell, to_cells
from .pairs import BROADCAST_BYTES

#: Boxes aimed at in a leaf of the packed tree, and most slices of the plane (slices squared bound the leaves).
LEAF_BOXES, MOST_SLICES = 64, 512
#: Pairs of a query and a path that a task marks at once.
FLAGS_AT_ONCE = 1 << 21


def build_boxes(paths: DataFrame, tile: float, partitions: int | None = None) -> DataFrame:
    """``path_id, xmin, xmax, ymin, ymax, tx, ty``: boxes, packed by the tile of their centre.

    Neighbouring tiles share a partition (range partitioning), sorted inside: Parquet's row-group
    statistics then stand for the inner nodes of a packed tree, and a scan skips what cannot meet.
    """
    box = path_box("pts")
    b = paths.select("path_id", box.alias("b")).select("path_id", "b.*")
    centre = lambda lo, hi: F.floor((F.col(lo) + F.col(hi)) / 2 / tile).cast("long")
    b = b.withColumn("tx", centre("xmin", "xmax")).withColumn("ty", centre("ymin", "ymax"))
    dealt = b.repartitionByRange(partitions, "tx", "ty") if partitions else b
    return dealt.sortWithinPartitions("tx", "ty") if partitions else dealt


def _tiles(size: float, grow):
    lo = lambda c: F.floor((F.col(c) - grow) / size)
    hi = lambda c: F.floor((F.col(c) + grow) / size)
    return F.sequence(lo("xmin"), hi("xmax")), F.sequence(lo("ymin"), hi("ymax"))


def box_candidates(queries: DataFrame, boxes: DataFrame, reach: float = 0.0, tile: float | None = None) -> DataFrame:
    """``qid, path_id``: boxes that meet a query's box grown by ``reach`` (the query itself not).

    A range join as an equi-join: both sides are spread over the tiles they cover, met on the tile and
    tested; a pair is kept at the one tile that holds the lower corner of the overlap, so nothing is
    deduplicated.  With ``reach`` at the k-th distance, no true Hausdorff or Fréchet neighbour is lost.
    """
    if tile is None:
        span = boxes.agg(F.avg(F.greatest(F.col("xmax") - F.col("xmin"), F.col("ymax") - F.col("ymin"))).alias("s")).first()["s"]
        tile = float(span or 1.0) or 1.0

    def spread(df, grow, names):
        xs, ys = _tiles(tile, F.lit(float(grow)))
        cover = df.withColumn("ux", F.explode(xs)).withColumn("uy", F.explode(ys))
        return cover.select(*[F.col(c).alias(n) for c, n in names.items()], "ux", "uy")

    q = spread(queries, reach, {"path_id": "qid", "xmin": "qx0", "xmax": "qx1", "ymin": "qy0", "ymax": "qy1"})
    c = spread(boxes, 0.0, {"path_id": "path_id", "xmin": "cx0", "xmax": "cx1", "ymin": "cy0", "ymax": "cy1"})
    r = F.lit(float(reach))
    meet = (F.col("cx0") <= F.col("qx1") + r) & (F.col("cx1") >= F.col("qx0") - r) & (F.col("cy0") <= F.col("qy1") + r) & (F.col("cy1") >= F.col("qy0") - r)
    corner = (F.floor(F.greatest(F.col("cx0"), F.col("qx0") - r) / tile) == F.col("ux")) & (
        F.floor(F.greatest(F.col("cy0"), F.col("qy0") - r) / tile) == F.col("uy")
    )
    return q.join(c, ["ux", "uy"]).filter(meet & corner & (F.col("qid") != F.col("path_id"))).select("qid", "path_id")


def pack_tree(boxes: DataFrame, leaf: int = LEAF_BOXES) -> tuple[DataFrame, DataFrame]:
    """``nodes`` and ``leaves`` of a packed tree of boxes: the plane is cut in slices of like many centres, each slice in leaves.

    ``nodes``: ``node, xmin, xmax, ymin, ymax`` of the leaves' boxes together; ``leaves``: the boxes with their
    ``node``, ordered by it.  Cuts come from mergeable quantile sketches; they decide speed, not answers.
    """
    box = boxes.select("path_id", "xmin", "xmax", "ymin", "ymax")
    box = box.withColumn("mx", (F.col("xmin") + F.col("xmax")) / 2).withColumn("my", (F.col("ymin") + F.col("ymax")) / 2)
    slices = int(min(MOST_SLICES, max(1, round((boxes.count() / leaf) ** 0.5))))
    shares = F.array(*[F.lit((k + 1) / slices) for k in range(slices)])
    cuts = lambda c: F.percentile_approx(c, shares, 1000)
    place = lambda c, at: F.size(F.filter(c, lambda cut: cut < F.col(at)))
    box = box.crossJoin(F.broadcast(box.agg(cuts("mx").alias("xcuts")))).withColumn("slice", place("xcuts", "mx")).drop("xcuts")  # one row
    rows = box.groupBy("slice").agg(cuts("my").alias("ycuts"))  # one row a slice
    box = box.join(F.broadcast(rows), "slice").withColumn("node", F.col("slice") * (slices + 1) + place("ycuts", "my"))
    leaves = box.select("node", "path_id", "xmin", "xmax", "ymin", "ymax").repartitionByRange("node").sortWithinPartitions("node")
    least, most = (lambda c: F.min(c).alias(c)), (lambda c: F.max(c).alias(c))
    nodes = leaves.groupBy("node").agg(least("xmin"), most("xmax"), least("ymin"), most("ymax"))
    return nodes, leaves


def tree_candidates(queries: DataFrame, tree: tuple[DataFrame, DataFrame], reach: float = 0.0) -> DataFrame:
    """``qid, path_id`` as ``box_candidates``, down a packed tree: queries meet nodes, then the boxes of the nodes they meet."""
    nodes, leaves = tree
    inner = nodes.withColumn("path_id", F.concat(F.lit("node "), F.col("node").cast("string")))
    met = box_candidates(queries, inner, reach).select("qid", F.substring("path_id", 6, 20).cast("long").alias("node"))
    q = queries.select(F.col("path_id").alias("qid"), *[F.col(c).alias("q" + c) for c in ("xmin", "xmax", "ymin", "ymax")])
    rows = met.join(q, "qid").join(leaves.withColumn("node", F.col("node").cast("long")), "node")
    r = F.lit(float(reach))
    meet = (F.col("xmin") <= F.col("qxmax") + r) & (F.col("xmax") >= F.col("qxmin") - r) & (F.col("ymin") <= F.col("qymax") + r) & (F.col("ymax") >= F.col("qymin") - r)
    return rows.filter(meet & (F.col("qid") != F.col("path_id"))).select("qid", "path_id")


def build_postings(paths: DataFrame, grid: GridSpec) -> DataFrame:
    """``cell, path_id``: each cell of a path once."""
    cells = F.array_distinct(F.transform("cells", packed_cell))
    return to_cells(paths, grid).select(F.explode(cells).alias("cell"), "path_id")


def cell_candidates(queries: DataFrame, postings: DataFrame, grid: GridSpec, ring: int = 0) -> DataFrame:
    """``qid, path_id``: paths that share a cell with a query, dilated by ``ring`` cells.

    The queries' cells (size-checked) are broadcast; each path looks its own up, and a pair comes from
    one task, once.  More queries than may be broadcast meet the postings in a join, and what they share is made distinct.
    """
    q = to_cells(queries, grid).select(F.col("path_id").alias("qid"), F.array_distinct(F.transform("cells", packed_cell)).alias("cells"))
    size = q.agg(F.count("*").alias("q"), F.coalesce(F.sum(F.size("cells")), F.lit(0)).alias("c")).first()
    if 16 * size["c"] + 64 * size["q"] > BROADCAST_BYTES:
        return _joined_cells(q, postings, ring)
    table = q.toArrow()
    lists = table.column("cells").combine_chunks()
    ids, number = np.unique(np.array(table.column("qid").to_pylist(), object), return_inverse=True)
    cells, row = lists.flatten().to_numpy(zero_copy_only=False), np.repeat(number, lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    order = np.argsort(cells, kind="stable")
    known, first = np.unique(cells[order], return_index=True)
    held = pa.array(ids.tolist(), pa.string()), known, np.append(first, len(cells)), row[order].astype(np.int32)
    shared = postings.sparkSession.sparkContext.broadcast(held)
    steps = (np.arange(-ring, ring + 1)[:, None] * (1 << 32) + np.arange(-ring, ring + 1)).ravel()

    def met(batches):
        names, known, first, rows = shared.value
        if not len(known):
            return
        few = max(1, FLAGS_AT_ONCE // len(names))
        for whole in batches:
            for at in range(0, whole.num_rows, few):
                b = whole.slice(at, few)
                lists = b.column("cells")
                path = np.repeat(np.arange(b.num_rows), lists.value_lengths().to_numpy(zero_copy_only=False) * len(steps))
                cell = (lists.flatten().to_numpy(zero_copy_only=False)[:, None] + steps).ravel()
                place = np.minimum(np.searchsorted(known, cell), len(known) - 1)
                hit = known[place] == cell
                path, place = path[hit], place[hit]
                near = np.zeros((b.num_rows, len(names)), bool)
                n = first[place + 1] - first[place]
                ends = np.cumsum(n)
                done = 0
                while done < len(n):  # hits of a bounded number of cells at once, one cell at least
                    upto = max(done + 1, int(np.searchsorted(ends, (ends[done - 1] if done else 0) + FLAGS_AT_ONCE, "right")))
                    part = slice(done, upto)
                    start = np.repeat(first[place[part]] - (ends[part] - n[part]), n[part])
                    near[np.repeat(path[part], n[part]), rows[start + np.arange(ends[done] - n[done], ends[upto - 1])]] = True
                    done = upto
                own = pc.index_in(b.column("path_id"), value_set=names)
                mine = np.flatnonzero(own.is_valid().to_numpy(zero_copy_only=False))
                near[mine, own.drop_null().to_numpy()] = False
                i, j = np.nonzero(near)
                for c in range(0, len(i), 1 << 16):
                    part = slice(c, c + (1 << 16))
                    yield pa.RecordBatch.from_arrays([names.take(pa.array(j[part])), b.column("path_id").take(pa.array(i[part]))], ["qid", "path_id"])

    return postings.groupBy("path_id").agg(F.collect_set("cell").alias("cells")).mapInArrow(met, "qid string, path_id string")


def _joined_cells(q: DataFrame, postings: DataFrame, ring: int) -> DataFrame:
    step = F.array(*[F.lit(i * (1 << 32) + j) for i in range(-ring, ring + 1) for j in range(-ring, ring + 1)])
    near = F.array_distinct(F.flatten(F.transform("cells", lambda c: F.transform(step, lambda s: c + s))))
    met = q.select("qid", F.explode(near).alias("cell")).join(postings, "cell")
    return met.filter(F.col("qid") != F.col("path_id")).select("qid", "path_id").distinct()


def involved(candidates: DataFrame, n_queries: int) -> DataFrame:
    """``queries, candidates, involved``: mean distinct candidates of a query."""
    c = candidates.select("qid", "path_id").distinct().agg(F.count("*").alias("candidates"))
    return c.select(F.lit(n_queries).cast("long").alias("queries"), "candidates", (F.col("candidates") / F.lit(float(max(1, n_queries)))).alias("involved"))


def candidate_recall(truth: DataFrame, candidates: DataFrame, k: int = 10) -> DataFrame:
    """``value``: share of the true top ``k`` that the filter keeps."""
    c = candidates.select("qid", "path_id").distinct().withColumn("hit", F.lit(1))
    t = truth.filter(F.col("rank") <= k).join(c, ["qid", "path_id"], "left")
    return t.agg((F.count("hit") / F.count("*")).alias("value"))
