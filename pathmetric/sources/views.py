"""Trajectories from the given tables.  Coordinates are integers until the last cast."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .tables import load

#: Least number of points of a path.
LEAST_POINTS = 10


def build_paths(points: DataFrame, order: Sequence[str], id_col: str = "path_id", x: str = "x", y: str = "y") -> DataFrame:
    """``path_id, n, pts`` from point records: one shuffle, points in the order of ``order``.

    Points with a null id or coordinate are dropped first.
    """
    good = points.filter(F.col(id_col).isNotNull() & F.col(x).isNotNull() & F.col(y).isNotNull())
    record = F.struct(*order, F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y"))
    ordered = F.array_sort(F.collect_list(record))
    paths = good.groupBy(F.col(id_col).cast("string").alias("path_id")).agg(ordered.alias("r"))
    pts = F.transform("r", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    return paths.select("path_id", F.size("r").alias("n"), pts.alias("pts"))


def build_paths_in_segments(points: DataFrame, order: Sequence[str], segment: int, id_col: str = "path_id") -> DataFrame:
    """As ``build_paths`` for ids with very many points: ranges of ``segment`` points become paths ``id#k``."""
    place = F.row_number().over(Window.partitionBy(id_col).orderBy(*order)) - 1
    part = F.concat_ws("#", F.col(id_col).cast("string"), F.floor(place / segment).cast("string"))
    return build_paths(points.withColumn("__part", part), order, "__part")


def crop(df: DataFrame, box: tuple[float, float, float, float], mode: str = "points") -> DataFrame:
    """Points (``x, y``) inside ``(xmin, ymin, xmax, ymax)``, or with ``mode='paths'`` paths wholly inside."""
    x0, y0, x1, y1 = box
    if mode == "points":
        return df.filter(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))
    return df.filter(F.forall("pts", lambda p: p["x"].between(x0, x1) & p["y"].between(y0, y1)))


def min_points(paths: DataFrame, least: int = LEAST_POINTS) -> DataFrame:
    return paths.filter(F.col("n") >= least)


def _running(points: DataFrame, order: Sequence[str], home_x=None, home_y=None) -> DataFrame:
    """Steps (``dx, dy``) to positions, from a home if given."""
    run = Window.partitionBy("path_id").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    x, y = F.sum("dx").over(run), F.sum("dy").over(run)
    return points.withColumn("x", x if home_x is None else home_x + x).withColumn("y", y if home_y is None else home_y + y)


def _event_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = load(spark, sf_dir, "events", "event_id", "ts", "user_id", "value", "props")
    k = F.from_json("props", "k int")["k"].cast("long")
    return ev.select(
        "user_id", "ts", "event_id", (2 * k - 99).alias("dx"), (2 * F.floor("value") - 99).cast("long").alias("dy")
    )


def _homes():
    u = F.col("user_id")
    return ((6 * u) % 41 - 20) * 100, (u % 37 - 18) * 100


def walks(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = _event_steps(spark, sf_dir).withColumn("path_id", F.col("user_id").cast("string"))
    return build_paths(_running(steps, ["ts", "event_id"], *_homes()), ["ts", "event_id"])


def weekly_walks(spark: SparkSession, sf_dir: str) -> DataFrame:
    week = F.date_format(F.date_trunc("week", "ts"), "yyyyMMdd")
    steps = _event_steps(spark, sf_dir).withColumn("path_id", F.concat_ws("|", F.col("user_id").cast("string"), week))
    return build_paths(_running(steps, ["ts", "event_id"], *_homes()), ["ts", "event_id"])


#: Order of line items: shipping date first, then whatever makes rows differ.
_ITEM_ORDER = (
    "l_shipdate l_orderkey l_linenumber l_partkey l_suppkey l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus".split()
)


def _item_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = load(spark, sf_dir, "lineitem", *_ITEM_ORDER)
    return items.withColumn("x", F.col("l_quantity")).withColumn("y", F.floor(F.col("l_extendedprice") / 2100))


def part_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build_paths(_item_points(spark, sf_dir), _ITEM_ORDER, "l_partkey")


def supplier_paths(spark: SparkSession, sf_dir: str, by_year: bool = False) -> DataFrame:
    points = _item_points(spark, sf_dir)
    if by_year:
        points = points.withColumn("k", F.concat_ws("|", F.col("l_suppkey").cast("string"), F.year("l_shipdate").cast("string")))
        return build_paths(points, _ITEM_ORDER, "k")
    return build_paths(points, _ITEM_ORDER, "l_suppkey")


def order_curves(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date"))
    points = orders.withColumn("x", day).withColumn("y", F.floor(F.col("o_totalprice") / 1000))
    return build_paths(points, ["o_orderdate", "o_orderkey"], "o_custkey")


def supplier_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``s_suppkey, x, y``: suppliers on a map, nations as tiles."""
    s = load(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey", "s_acctbal")
    x = (F.col("s_nationkey") % 5) * 1000 + F.floor((F.col("s_acctbal") + 1000) / 11)
    y = F.floor(F.col("s_nationkey") / 5) * 1000 + (37 * F.col("s_suppkey")) % 1000
    return s.select("s_suppkey", x.cast("long").alias("x"), y.cast("long").alias("y"))


def tours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' stops at suppliers, in the order of their orders."""
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    items = load(spark, sf_dir, "lineitem", *_ITEM_ORDER)
    stops = orders.join(items, F.col("o_orderkey") == F.col("l_orderkey"))
    stops = stops.join(supplier_places(spark, sf_dir), F.col("l_suppkey") == F.col("s_suppkey"))
    order = ["o_orderdate", "o_orderkey", "l_linenumber", *[c for c in _ITEM_ORDER if c not in ("l_orderkey", "l_linenumber")]]
    return build_paths(stops, order, "o_custkey")


def vector_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    pairs = F.transform(
        F.sequence(F.lit(0), F.floor(F.size("embedding") / 2).cast("int") - 1),
        lambda t: F.struct(
            F.round(F.col("embedding")[2 * t].cast("double") * 10000).cast("long").alias("dx"),
            F.round(F.col("embedding")[2 * t + 1].cast("double") * 10000).cast("long").alias("dy"),
        ),
    )
    steps = v.select(F.col("vec_id").cast("string").alias("path_id"), F.posexplode(pairs).alias("t", "s"))
    return build_paths(_running(steps.select("path_id", "t", "s.dx", "s.dy"), ["t"]), ["t"])


def text_walks(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    words = F.filter(F.split("text", r"[ \t\n\r\f]+"), lambda w: w != "")
    steps = docs.select(F.col("doc_id").cast("string").alias("path_id"), F.posexplode(words).alias("t", "w"))
    e = F.length("w") - F.length(F.replace("w", F.lit("e"), F.lit("")))
    steps = steps.select("path_id", "t", (F.length("w") - 5).cast("long").alias("dx"), (2 * e - 1).cast("long").alias("dy"))
    return build_paths(_running(steps, ["t"]), ["t"])


def dialogue_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")
    return build_paths(c.withColumn("x", F.col("turn")).withColumn("y", F.length("text")), ["turn", "role"], "conv_id")


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (walks, weekly_walks, part_paths, supplier_paths, order_curves, tours, vector_paths, text_walks, dialogue_paths)
}
