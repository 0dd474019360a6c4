"""Choice among equivalent plans by counts: exact rewrites only, approximate answers are asked for."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.grid import GridSpec
from ..operators.index import box_candidates, build_boxes, build_postings, cell_candidates
from ..operators.pairs import BROADCAST_BYTES, exact_topk

#: A filter that keeps more than this share of the corpus is not worth its joins.
WORTHWHILE_SHARE = 0.8


@dataclass(frozen=True)
class Choice:
    plan: str
    reason: str


def choose_topk(queries: DataFrame, corpus: DataFrame, which: str) -> Choice:
    """Broadcast with or without pruning, or blocks of queries."""
    size = queries.agg(F.count("*").alias("q"), F.coalesce(F.sum("n"), F.lit(0)).alias("p")).first()
    if 16 * size["p"] + 64 * size["q"] > BROADCAST_BYTES:
        return Choice("blocks", f"{size['p']} query points exceed the broadcast bound")
    return Choice("pruned", f"{which} has lower bounds from path summaries")


def plan_topk(queries: DataFrame, corpus: DataFrame, k: int, which: str) -> DataFrame:
    """The true ``k`` nearest by whichever exact plan fits: the corpus is scanned once for each block of queries."""
    if choose_topk(queries, corpus, which).plan == "pruned":
        return exact_topk(queries, corpus, k, which)
    size = queries.agg(F.count("*").alias("q"), F.sum("n").alias("p")).first()
    blocks = 2 * -(-(16 * size["p"] + 64 * size["q"]) // BROADCAST_BYTES)  # by a hash: twice as many as would just fit
    out = None
    for b in range(blocks):
        part = exact_topk(queries.filter(F.pmod(F.xxhash64("path_id"), F.lit(blocks)) == b), corpus, k, which)
        out = part if out is None else out.unionByName(part)
    return out


def estimate_share(queries: DataFrame, corpus: DataFrame, kind: str, size: float, grid: GridSpec | None = None, sample: int = 200) -> float:
    """Share of the corpus that a filter keeps, from the first ``sample`` queries by hash."""
    few = queries.orderBy(F.xxhash64("path_id")).limit(sample)
    n, m = corpus.count(), few.count()
    if kind == "box":
        c = box_candidates(build_boxes(few, size), build_boxes(corpus, size), 0.0, size)
    else:
        c = cell_candidates(few, build_postings(corpus, grid), grid)
    return c.count() / max(1, n * m)


def choose_filter(queries: DataFrame, corpus: DataFrame, grid: GridSpec) -> Choice:
    """Box index, inverted grid or no filter, whichever keeps the smaller share (if that is worth a join)."""
    shares = {k: estimate_share(queries, corpus, k, grid.size * 8, grid) for k in ("box", "cell")}
    best = min(shares, key=shares.get)
    if shares[best] > WORTHWHILE_SHARE:
        return Choice("scan", f"filters keep {shares[best]:.0%}")
    return Choice(best, f"keeps {shares[best]:.1%} of the corpus")


def recall_safe_reach(kth: DataFrame) -> float:
    """Reach at which a box filter loses no true Hausdorff or Fréchet neighbour: the largest k-th distance."""
    return float(kth.agg(F.max("dist")).first()[0] or 0.0)


def distance_evaluations(pairs: DataFrame, paths: DataFrame) -> DataFrame:
    """``pairs, evaluations``: point distances an exact run over ``pairs(i, j)`` needs (sum of n times m)."""
    side = lambda c: paths.select(F.col("path_id").alias(c), F.col("n").cast("long").alias("n_" + c))
    both = pairs.join(side("i"), "i").join(side("j"), "j")
    return both.agg(F.count("*").alias("pairs"), F.sum(F.col("n_i") * F.col("n_j")).alias("evaluations"))


def encode_steps(paths: DataFrame) -> DataFrame:
    """``paths, steps``: recurrent steps of an embedding run: exactly one a point."""
    return paths.agg(F.count("*").alias("paths"), F.sum(F.col("n").cast("long")).alias("steps"))
