"""Grid of square cells over the plane."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class GridSpec:
    """``cols`` x ``rows`` cells of side ``size``; (x0, y0) is the lower corner."""

    x0: float
    y0: float
    size: float
    cols: int
    rows: int

    def cell(self, p):
        """Catalyst expression of a point's cell, clamped to the grid."""
        clamp = lambda v, n: F.greatest(F.lit(0), F.least(F.floor(v), F.lit(n - 1))).cast("int")
        return F.struct(
            clamp((p["x"] - self.x0) / self.size, self.cols).alias("cx"), clamp((p["y"] - self.y0) / self.size, self.rows).alias("cy")
        )

    def locate(self, x, y):
        """The same for numpy arrays: column and row numbers."""
        import numpy as np

        cx = np.clip(np.floor((x - self.x0) / self.size), 0, self.cols - 1)
        cy = np.clip(np.floor((y - self.y0) / self.size), 0, self.rows - 1)
        return cx.astype(np.int64), cy.astype(np.int64)


def fit_grid(paths: DataFrame, size: float) -> GridSpec:
    """Grid over the extent of all points, aligned to multiples of ``size``; four numbers reach the driver."""
    least = lambda c: F.min(F.array_min(F.transform("pts", lambda p: p[c])))
    most = lambda c: F.max(F.array_max(F.transform("pts", lambda p: p[c])))
    e = paths.agg(least("x").alias("x0"), least("y").alias("y0"), most("x").alias("x1"), most("y").alias("y1")).first()
    if e["x0"] is None:
        return GridSpec(0.0, 0.0, float(size), 1, 1)
    x0, y0 = (e["x0"] // size) * size, (e["y0"] // size) * size
    return GridSpec(x0, y0, float(size), int((e["x1"] - x0) // size) + 1, int((e["y1"] - y0) // size) + 1)


def to_cells(paths: DataFrame, grid: GridSpec) -> DataFrame:
    """Adds ``cells``, parallel to ``pts``."""
    return paths.withColumn("cells", F.transform("pts", grid.cell))


def packed_cell(c):
    """One long for a cell."""
    return c["cx"].cast("long") * F.lit(1 << 32) + c["cy"].cast("long")
