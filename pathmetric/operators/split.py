"""Seeds, splits and sub-corpora by a hash of the id: the same in every engine and layout."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Shares of seeds, tuning and test paths.
SHARES = (0.2, 0.1, 0.7)


def draw_key(salt: str, *cols):
    """52 bits of an MD5 over salt and columns, as a long."""
    text = F.concat_ws("|", F.lit(salt), *[F.col(c).cast("string") if isinstance(c, str) else c.cast("string") for c in cols])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")


def draw_uniform(salt: str, *cols):
    """The same bits as a number inside (0, 1)."""
    return (draw_key(salt, *cols).cast("double") + 0.5) / float(1 << 52)


def split(paths: DataFrame, shares: tuple[float, float, float] = SHARES, salt: str = "split") -> DataFrame:
    """Adds ``part``: seed, tune or test.  A scan: each path's hash decides."""
    u = draw_uniform(salt, "path_id")
    seed, tune = shares[0], shares[0] + shares[1]
    return paths.withColumn("part", F.when(u < seed, "seed").when(u < tune, "tune").otherwise("test"))


def draw_seeds(paths: DataFrame, n: int, salt: str = "seeds") -> DataFrame:
    """``n`` random paths with a dense ``seed_idx``: a distributed top-n, so that only ``n`` rows are numbered."""
    top = paths.withColumn("__k", draw_key(salt, "path_id")).orderBy("__k", "path_id").limit(n)
    return top.withColumn("seed_idx", F.row_number().over(Window.orderBy("__k", "path_id")) - 1).drop("__k")


def subcorpus(paths: DataFrame, size: int, salt: str = "corpus") -> DataFrame:
    """``size`` random paths."""
    return paths.withColumn("__k", draw_key(salt, "path_id")).orderBy("__k", "path_id").limit(size).drop("__k")
