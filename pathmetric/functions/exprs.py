"""Catalyst expressions over points, paths, vectors; and the measures as pure SQL expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def point_dist(p: Column, q: Column) -> Column:
    dx, dy = p["x"] - q["x"], p["y"] - q["y"]
    return F.sqrt(dx * dx + dy * dy)


def path_length(pts) -> Column:
    """Sum of the steps of a path."""
    pts = _col(pts)
    steps = F.when(F.size(pts) > 1, F.sequence(F.lit(1), F.size(pts) - 1)).otherwise(F.array().cast("array<int>"))
    return F.aggregate(steps, F.lit(0.0), lambda s, i: s + point_dist(pts[i], pts[i - 1]))


def path_box(pts) -> Column:
    pts = _col(pts)
    xs, ys = F.transform(pts, lambda p: p["x"]), F.transform(pts, lambda p: p["y"])
    return F.struct(
        F.array_min(xs).alias("xmin"), F.array_max(xs).alias("xmax"), F.array_min(ys).alias("ymin"), F.array_max(ys).alias("ymax")
    )


def path_centroid(pts) -> Column:
    pts = _col(pts)
    mean = lambda c: F.aggregate(pts, F.lit(0.0), lambda s, p: s + p[c]) / F.size(pts)
    return F.struct(mean("x").alias("x"), mean("y").alias("y"))


def resample(pts, k: int) -> Column:
    """``k`` points at even places of the path (by index, interpolated)."""
    pts = _col(pts)

    def at(i):
        place = i * (F.size(pts) - 1) / F.lit(max(1, k - 1))
        low = F.floor(place).cast("int")
        part, p = place - low, pts[low]
        q = F.get(pts, F.least(low + 1, F.size(pts) - 1))
        return F.struct((p["x"] + part * (q["x"] - p["x"])).alias("x"), (p["y"] + part * (q["y"] - p["y"])).alias("y"))

    return F.transform(F.sequence(F.lit(0), F.lit(k - 1)), at)


def simplify_repeats(cells) -> Column:
    """Neighbouring equal elements once.

    Each element meets the next one in a zip: a look-up of the array from inside the lambda would
    evaluate the whole expression for every element.
    """
    cells = _col(cells)
    following = F.slice(cells, F.lit(2), F.size(cells))
    marked = F.zip_with(cells, following, lambda c, d: F.struct(c.alias("c"), c.eqNullSafe(d).alias("again")))
    return F.transform(F.filter(marked, lambda m: ~m["again"]), lambda m: m["c"])


def endpoint_bound(a, b, kind: str = "max") -> Column:
    """Distance of first points and of last points, combined: a lower bound of Fréchet (max) and DTW (sum)."""
    a, b = _col(a), _col(b)
    first, last = point_dist(a[0], b[0]), point_dist(F.element_at(a, -1), F.element_at(b, -1))
    if kind == "max":
        return F.greatest(first, last)
    return F.when((F.size(a) == 1) & (F.size(b) == 1), first).otherwise(first + last)


def box_gap(p: Column, q: Column) -> Column:
    """Distance of two boxes: a lower bound of Hausdorff, Fréchet and DTW."""
    dx = F.greatest(F.lit(0.0), p["xmin"] - q["xmax"], q["xmin"] - p["xmax"])
    dy = F.greatest(F.lit(0.0), p["ymin"] - q["ymax"], q["ymin"] - p["ymax"])
    return F.sqrt(dx * dx + dy * dy)


def vec_dot(a, b) -> Column:
    products = F.zip_with(_col(a), _col(b), lambda x, y: x.cast("double") * y.cast("double"))
    return F.aggregate(products, F.lit(0.0), lambda s, v: s + v)


def vec_l2(a, b) -> Column:
    squares = F.zip_with(_col(a), _col(b), lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, v: s + v))


def vec_sim(a, b) -> Column:
    """Similarity of two embeddings: exp of the negative distance."""
    return F.exp(-vec_l2(a, b))


# The measures in SQL alone: a fold over one path that carries the row of the table as an array.

_INF = float("inf")


def _fold_rows(a: Column, b: Column, start: Column, cell, edge) -> Column:
    def row(prev, p):
        first = F.array(edge(prev, p))
        places = F.sequence(F.lit(1), F.size(b))
        return F.aggregate(places, first, lambda acc, j: F.array_append(acc, cell(p, b[j - 1], F.element_at(acc, -1), prev[j], prev[j - 1])))

    return F.element_at(F.aggregate(a, start, row), -1)


def _edge_inf(b: Column) -> Column:
    return F.concat(F.array(F.lit(0.0)), F.array_repeat(F.lit(_INF), F.size(b)))


def _nonempty(a: Column, b: Column, value: Column) -> Column:
    return F.when((F.size(a) > 0) & (F.size(b) > 0), value)


def dtw_sql(a, b) -> Column:
    a, b = _col(a), _col(b)
    cell = lambda p, q, left, up, diag: point_dist(p, q) + F.least(left, up, diag)
    return _nonempty(a, b, _fold_rows(a, b, _edge_inf(b), cell, lambda prev, p: F.lit(_INF)))


def frechet_sql(a, b) -> Column:
    a, b = _col(a), _col(b)
    cell = lambda p, q, left, up, diag: F.greatest(point_dist(p, q), F.least(left, up, diag))
    return _nonempty(a, b, _fold_rows(a, b, _edge_inf(b), cell, lambda prev, p: F.lit(_INF)))


def erp_sql(a, b, gap: tuple[float, float] = (0.0, 0.0)) -> Column:
    a, b = _col(a), _col(b)
    g = F.struct(F.lit(gap[0]).alias("x"), F.lit(gap[1]).alias("y"))
    start = F.aggregate(b, F.array(F.lit(0.0)), lambda acc, q: F.array_append(acc, F.element_at(acc, -1) + point_dist(q, g)))
    cell = lambda p, q, left, up, diag: F.least(diag + point_dist(p, q), up + point_dist(p, g), left + point_dist(q, g))
    return _fold_rows(a, b, start, cell, lambda prev, p: prev[0] + point_dist(p, g))


def hausdorff_sql(a, b, directed: bool = False) -> Column:
    a, b = _col(a), _col(b)

    def one_way(p, q):
        return F.array_max(F.transform(p, lambda u: F.array_min(F.transform(q, lambda v: point_dist(u, v)))))

    return one_way(a, b) if directed else F.greatest(one_way(a, b), one_way(b, a))


SQL_MEASURES = {"dtw": dtw_sql, "frechet": frechet_sql, "erp": erp_sql, "hausdorff": hausdorff_sql}
