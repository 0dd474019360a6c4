"""Synthetic paths: random walks on a street network, with points between the nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .components import Scratch, dense_numbers
from .grid import GridSpec, to_cells
from .split import draw_key


def cell_network(paths: DataFrame, grid: GridSpec) -> tuple[DataFrame, DataFrame]:
    """Nodes ``(node, x, y)`` at the centres of occupied cells, edges ``(src, dst)`` between the 8 neighbours.

    Cells without a neighbour are left out.
    """
    cells = to_cells(paths, grid).select(F.explode("cells").alias("c")).select("c.cx", "c.cy").distinct()
    key = lambda x, y: (x.cast("long") * grid.rows + y).alias
    step = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1) if i or j])
    out = cells.withColumn("s", F.explode(step)).select(
        key(F.col("cx"), F.col("cy"))("src"), (F.col("cx") + F.col("s.i")).alias("nx"), (F.col("cy") + F.col("s.j")).alias("ny")
    )
    known = cells.select(F.col("cx").alias("nx"), F.col("cy").alias("ny"))
    edges = out.join(known, ["nx", "ny"]).select("src", key(F.col("nx"), F.col("ny"))("dst"))
    nodes = cells.select(
        key(F.col("cx"), F.col("cy"))("node"),
        (grid.x0 + (F.col("cx") + 0.5) * grid.size).alias("x"),
        (grid.y0 + (F.col("cy") + 0.5) * grid.size).alias("y"),
    )
    return nodes.join(edges.select(F.col("src").alias("node")).distinct(), "node", "left_semi"), edges


def nearest_network(places: DataFrame, id_col: str, neighbours: int = 4) -> tuple[DataFrame, DataFrame]:
    """Nodes at given places, edges from each to its nearest others, both ways (for small sets of places)."""
    a = places.select(F.col(id_col).cast("long").alias("src"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    b = places.select(F.col(id_col).cast("long").alias("dst"), F.col("x").alias("bx"), F.col("y").alias("by"))
    dx, dy = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    near = a.join(b, F.col("src") != F.col("dst")).withColumn("d2", dx * dx + dy * dy)
    w = Window.partitionBy("src").orderBy("d2", "dst")
    one = near.withColumn("k", F.row_number().over(w)).filter(F.col("k") <= neighbours).select("src", "dst")
    edges = one.unionByName(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    nodes = places.select(F.col(id_col).cast("long").alias("node"), F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    return nodes, edges


def walk_nodes(nodes: DataFrame, edges: DataFrame, count: int, hops: int, salt: str = "walk") -> DataFrame:
    """``walker, step, node``: ``count`` random walks of ``hops`` steps; every choice is a hash.

    Nodes carry their neighbours as a sorted array, so a step is one equi-join that every walker takes at once.
    """
    spark = nodes.sparkSession
    scratch = Scratch(spark)
    around = edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("out"))
    numbered = scratch.save(dense_numbers(nodes.select("node"), ["node"], "at", scratch))
    around = scratch.save(around)
    total = numbered.count()
    walkers = spark.range(count).select(F.col("id").alias("walker"))
    start = walkers.withColumn("at", draw_key(salt, "walker", F.lit(0)) % F.lit(max(1, total)))
    now = start.join(numbered, "at").select("walker", F.lit(0).alias("step"), "node")
    steps = [now]
    for k in range(1, hops + 1):
        choice = (draw_key(salt, "walker", F.lit(k)) % F.size("out")).cast("int")
        now = now.join(around, F.col("node") == F.col("src")).select("walker", F.lit(k).alias("step"), F.col("out")[choice].alias("node"))
        if k % 8 == 0:
            now = scratch.save(now)
        steps.append(now)
    out = steps[0]
    for s in steps[1:]:
        out = out.unionByName(s)
    return out


def simulate_paths(nodes: DataFrame, edges: DataFrame, count: int, hops: int, spacing: float, salt: str = "walk") -> DataFrame:
    """``path_id, n, pts``: walks with points every ``spacing`` along their edges."""
    places = nodes.select("node", "x", "y")
    walked = walk_nodes(nodes, edges, count, hops, salt).join(places, "node")
    w = Window.partitionBy("walker").orderBy("step")
    leg = walked.withColumn("px", F.lead("x").over(w)).withColumn("py", F.lead("y").over(w))
    dx, dy = F.col("px") - F.col("x"), F.col("py") - F.col("y")
    parts = F.greatest(F.lit(1), F.ceil(F.sqrt(dx * dx + dy * dy) / F.lit(float(spacing)))).cast("int")
    pieces = leg.withColumn("parts", F.coalesce(parts, F.lit(1)))
    pieces = pieces.withColumn("k", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    share = F.col("k") / F.col("parts")
    point = pieces.select(
        "walker", "step", "k", (F.col("x") + share * F.coalesce(dx, F.lit(0.0))).alias("x"), (F.col("y") + share * F.coalesce(dy, F.lit(0.0))).alias("y")
    )
    record = F.struct("step", "k", "x", "y")
    paths = point.groupBy("walker").agg(F.array_sort(F.collect_list(record)).alias("r"))
    pts = F.transform("r", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    return paths.select(F.concat(F.lit("sim"), F.col("walker").cast("string")).alias("path_id"), F.size("r").alias("n"), pts.alias("pts"))
