"""Registered queries of the library, each over whole tables."""

from __future__ import annotations


import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.exprs import path_length, resample
from ..neural.core import GridMemory, ModelSpec, TrainSpec
from ..neural.train import Model
from ..operators.approx import curve_collisions, snapped_hausdorff
from ..operators.cluster import cluster_curve, dbscan
from ..operators.components import Scratch
from ..operators.grid import GridSpec, fit_grid
from ..operators.index import box_candidates, build_boxes, build_postings, cell_candidates, involved
from ..operators.learn import embed, fit
from ..operators.network import cell_network, simulate_paths, walk_nodes
from ..operators.pairs import exact_topk, pair_matrix, pair_rows, pairs_within, with_distance
from ..operators.quality import cluster_scores, topk_quality
from ..operators.search import embed_and_search, rerank, similarity_rows, topk, topk_rerank
from ..operators.seeds import default_alpha, draw_pairs, loss_terms, sampling_entropy, seed_similarity
from ..operators.split import draw_seeds, split
from ..sources.tables import load
from ..sources.views import VIEWS, crop, min_points, walks, weekly_walks
from ..streaming.live import session_paths

QUERIES: dict = {}

#: Cell of the walk views (in their units), least neighbours and radius of the cluster queries.
CELL, CLUSTER_POINTS, EPS = 100.0, 3, 700.0


def query(f):
    QUERIES[f.__name__] = f
    return f


def _kept(spark: SparkSession, sf_dir: str) -> DataFrame:
    return min_points(weekly_walks(spark, sf_dir))


def _parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Whole corpus, and the tuning part as its queries."""
    c = split(_kept(spark, sf_dir))
    return c, c.filter("part = 'tune'")


#: Paths that a task of a search over stored paths takes at least, where there are fewer than four tasks a core.
PATHS_A_TASK = 512


def _stored_parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """As ``_parts``, for searches: paths are built once and written, so that no task builds and measures them at the same time, and dealt out evenly."""
    c = Scratch(spark).save(split(_kept(spark, sf_dir)))
    tasks = max(1, min(4 * spark.sparkContext.defaultParallelism, -(-c.count() // PATHS_A_TASK)))
    return c.repartition(tasks), c.filter("part = 'tune'")


def _seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return split(walks(spark, sf_dir)).filter("part = 'seed'")


# Views


def _summary(view: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = VIEWS[view](spark, sf_dir)
        total = lambda c: F.aggregate("pts", F.lit(0.0), lambda s, q: s + q[c])
        first, last = F.col("pts")[0], F.element_at("pts", -1)
        return p.select(
            "path_id",
            "n",
            first["x"].alias("x_first"),
            first["y"].alias("y_first"),
            last["x"].alias("x_last"),
            last["y"].alias("y_last"),
            total("x").alias("x_sum"),
            total("y").alias("y_sum"),
        )

    run.__name__ = f"{view}_summary"
    return query(run)


for _view in VIEWS:
    if _view != "dialogue_paths":
        _summary(_view)


@query
def dialogue_paths_dropped(spark, sf_dir):
    return VIEWS["dialogue_paths"](spark, sf_dir).agg(F.count("*").alias("paths"), F.count(F.when(F.col("n") >= 10, 1)).alias("kept"))


@query
def weekly_walk_lengths(spark, sf_dir):
    return _kept(spark, sf_dir).select("path_id", F.round(path_length("pts"), 5).alias("length"))


@query
def cropped_points(spark, sf_dir):
    points = walks(spark, sf_dir).select("path_id", F.inline("pts"))
    return crop(points, (-1500, -1500, 1500, 1500)).groupBy("path_id").agg(F.count("*").alias("points"))


@query
def grid_cells(spark, sf_dir):
    points = walks(spark, sf_dir).select(F.inline("pts"))
    cell = lambda c: F.floor(F.col(c) / CELL).alias("c" + c)
    return points.select(cell("x"), cell("y")).groupBy("cx", "cy").agg(F.count("*").alias("points"))


@query
def seed_split_counts(spark, sf_dir):
    return split(_kept(spark, sf_dir)).groupBy("part").agg(F.count("*").alias("paths"))


@query
def drawn_seeds(spark, sf_dir):
    return draw_seeds(_kept(spark, sf_dir), 100).select("seed_idx", "path_id")


# Exact measures


def _measure_queries(name: str):
    def seed_distances(spark, sf_dir):
        return pair_matrix(_seeds(spark, sf_dir), name).select("i", "j", F.round("d", 5).alias("d"))

    def exact(spark, sf_dir):
        corpus, queries = _parts(spark, sf_dir)
        return exact_topk(queries, corpus, 10, name).withColumn("dist", F.round("dist", 5))

    def brute_force(spark, sf_dir):
        corpus, queries = _stored_parts(spark, sf_dir)
        return exact_topk(queries, corpus, 10, name, prune=False).withColumn("dist", F.round("dist", 5))

    def in_sql(spark, sf_dir):
        return with_distance(pair_rows(_seeds(spark, sf_dir)), name, engine="sql").select("i", "j", F.round("d", 5).alias("d"))

    QUERIES[f"seed_distances_{name}"] = seed_distances
    QUERIES[f"exact_topk_{name}"] = exact
    QUERIES[f"brute_force_topk_{name}"] = brute_force
    if name in ("frechet", "dtw"):
        QUERIES[f"exact_topk_pruned_{name}"] = exact
        QUERIES[f"seed_distances_{name}_sql_engine"] = in_sql


for _name in ("dtw", "hausdorff", "frechet", "erp"):
    _measure_queries(_name)


# Seeds


def _similarity(spark, sf_dir) -> DataFrame:
    d = Scratch(spark).save(pair_matrix(_seeds(spark, sf_dir), "hausdorff", half=False))
    return seed_similarity(d, default_alpha(d))


@query
def seed_similarity_rows(spark, sf_dir):
    return _similarity(spark, sf_dir).select("i", "j", F.round("s", 8).alias("s"))


QUERIES["seed_similarity"] = QUERIES.pop("seed_similarity_rows")


def _draw_query(kind: str):
    def run(spark, sf_dir):
        d = draw_pairs(_similarity(spark, sf_dir), 10).filter(F.col("kind") == kind)
        return d.withColumn("sim", F.round("sim", 8)).withColumn("r", F.round("r", 8))

    QUERIES[f"{kind}_draws"] = run


_draw_query("similar")
_draw_query("dissimilar")


@query
def sampling_entropy_rows(spark, sf_dir):
    e = sampling_entropy(_similarity(spark, sf_dir))
    return e.select("i", F.round("h_similar", 6).alias("h_similar"), F.round("h_dissimilar", 6).alias("h_dissimilar"))


QUERIES["sampling_entropy"] = QUERIES.pop("sampling_entropy_rows")


@query
def loss_terms_rows(spark, sf_dir):
    mean = lambda c: F.aggregate("pts", F.lit(0.0), lambda s, p: s + p[c]) / F.size("pts") / 1000
    emb = _seeds(spark, sf_dir).select(F.col("path_id").alias("idx"), F.array(mean("x"), mean("y")).alias("emb"))
    out = loss_terms(draw_pairs(_similarity(spark, sf_dir), 10), emb)
    return out.select("a", F.round("loss_similar", 6).alias("loss_similar"), F.round("loss_dissimilar", 6).alias("loss_dissimilar"))


QUERIES["loss_terms"] = QUERIES.pop("loss_terms_rows")


# Encoder


def fixed_lstm() -> Model:
    """Two numbers, weights from a formula of the unit's place."""
    col = lambda n: (0.3 - 0.1 * n, 0.1 * n - 0.2, 0.05 * (n + 1), 0.2 - 0.05 * n, 0.01 * n)
    gates, cand = np.array([col(n) for n in range(6)]), np.array([col(n) for n in (6, 7)])
    par = {"Wg": gates[:, :2].T, "Ug": gates[:, 2:4].T, "bg": gates[:, 4], "Wc": cand[:, :2].T, "Uc": cand[:, 2:4].T, "bc": cand[:, 4]}
    return Model(ModelSpec(2, 0, "lstm", False), GridSpec(0, 0, 1, 1, 1), (0.0, 0.0, 1000.0, 1000.0), {k: v.copy() for k, v in par.items()})


@query
def lstm_embedding_fixed_weights(spark, sf_dir):
    e = embed(_kept(spark, sf_dir), fixed_lstm())
    return e.select("path_id", F.round(F.col("emb")[0].cast("double"), 4).alias("e1"), F.round(F.col("emb")[1].cast("double"), 4).alias("e2"))


def fixed_memory_model() -> Model:
    """As ``fixed_lstm``, with a grid memory whose cells follow a formula."""
    col = lambda n: (0.3 - 0.05 * n, 0.05 * n - 0.2, 0.04 * (n + 1), 0.2 - 0.03 * n, 0.01 * n)
    gates, cand = np.array([col(n) for n in range(8)]), np.array([col(n) for n in (8, 9)])
    reader = np.array([[0.5 - 0.2 * n, 0.3 * n - 0.1, 0.7 - 0.4 * n, 0.2 + 0.3 * n] for n in range(2)])
    par = {"Wg": gates[:, :2].T, "Ug": gates[:, 2:4].T, "bg": gates[:, 4], "Wc": cand[:, :2].T, "Uc": cand[:, 2:4].T, "bc": cand[:, 4]}
    par |= {"Wr": reader.T, "br": np.array([0.01, 0.06])}
    cx, cy = (g.ravel() for g in np.meshgrid(np.arange(120), np.arange(120), indexing="ij"))
    v = np.stack([((cx * 7 + cy * 3) % 11 - 5) / 10, ((cx * 5 + cy * 2) % 13 - 6) / 10], 1)
    grid, memory = GridSpec(-6000, -6000, 100, 120, 120), GridMemory.of_cells(120, 120, cx, cy, v)
    return Model(ModelSpec(2, 1), grid, (0.0, 0.0, 1000.0, 1000.0), {k: x.copy() for k, x in par.items()}, memory)


@query
def memory_embedding_fixed_weights(spark, sf_dir):
    e = embed(_kept(spark, sf_dir), fixed_memory_model())
    return e.select("path_id", F.round(F.col("emb")[0].cast("double"), 4).alias("e1"), F.round(F.col("emb")[1].cast("double"), 4).alias("e2"))


@query
def embedding_topk(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding").select(F.col("vec_id").cast("string").alias("path_id"), F.col("embedding").alias("emb"))
    return topk(e.filter("path_id % 20 = 0"), e, 10).withColumn("dist", F.round("dist", 6))


@query
def embedding_similarity(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    e = e.select(F.col("vec_id").cast("string").alias("path_id"), F.col("embedding").alias("emb"))
    g = similarity_rows(e.filter("path_id % 20 = 0"), e)
    return g.select(F.col("qid").cast("long").alias("i"), F.col("path_id").cast("long").alias("j"), F.round("sim", 6).alias("g"))


# Search


def shape_embedding(paths: DataFrame) -> DataFrame:
    """A stand-in for a trained embedding: four points at even places."""
    flat = F.flatten(F.transform(resample("pts", 4), lambda p: F.array(p["x"] / 1000, p["y"] / 1000)))
    return paths.select("path_id", flat.cast("array<float>").alias("emb"))


def _shape_answer(spark, sf_dir, k: int = 50):
    corpus, queries = _stored_parts(spark, sf_dir)
    e = shape_embedding(corpus)
    return corpus, queries, topk(shape_embedding(queries), e, k)


@query
def rerank_topk(spark, sf_dir):
    corpus, _, answer = _shape_answer(spark, sf_dir)
    return rerank(answer, corpus, 10, "frechet").withColumn("dist", F.round("dist", 5))


@query
def topk_quality_rows(spark, sf_dir):
    corpus, queries, answer = _shape_answer(spark, sf_dir)
    truth = exact_topk(queries, corpus, 50, "hausdorff")
    exact = rerank(answer, corpus, 50, "hausdorff")
    return topk_quality(truth, answer, exact).select("metric", "k", F.round("value", 5).alias("value"))


QUERIES["topk_quality"] = QUERIES.pop("topk_quality_rows")


@query
def setop_overlap(spark, sf_dir):
    corpus, queries, answer = _shape_answer(spark, sf_dir, 10)
    truth = exact_topk(queries, corpus, 10, "hausdorff")
    return truth.select("qid", "path_id").intersect(answer.select("qid", "path_id"))


@query
def box_candidates_rows(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    return box_candidates(build_boxes(queries, 800.0), build_boxes(corpus, 800.0), 0.0, 800.0)


QUERIES["box_candidates"] = QUERIES.pop("box_candidates_rows")


@query
def involved_counts(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    c = box_candidates(build_boxes(queries, 800.0), build_boxes(corpus, 800.0), 0.0, 800.0)
    return involved(c, queries.count())


@query
def cell_candidates_rows(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    grid = fit_grid(corpus, CELL)
    return cell_candidates(queries, build_postings(corpus, grid), grid, ring=1)


QUERIES["cell_candidates"] = QUERIES.pop("cell_candidates_rows")


@query
def snapped_hausdorff_rows(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    return snapped_hausdorff(queries, corpus, 10, CELL).withColumn("dist", F.round("dist", 5))


QUERIES["snapped_hausdorff"] = QUERIES.pop("snapped_hausdorff_rows")


@query
def curve_lsh_collisions(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    return curve_collisions(queries, corpus, (200.0, 400.0, 800.0, 1600.0), 4)


# Clusters


def _walk_pairs(spark, sf_dir, eps: float):
    """All walks, and their pairs within the largest radius asked for."""
    scratch = Scratch(spark)
    w = scratch.save(walks(spark, sf_dir))
    return w, scratch.save(pairs_within(w, "hausdorff", eps))


@query
def dbscan_labels_exact(spark, sf_dir):
    w, d = _walk_pairs(spark, sf_dir, EPS)
    return dbscan(w, d, EPS, CLUSTER_POINTS)


@query
def cluster_count_curve(spark, sf_dir):
    w, d = _walk_pairs(spark, sf_dir, 900.0)
    return cluster_curve(w, d, (500.0, 700.0, 900.0), CLUSTER_POINTS)


@query
def cluster_scores_rows(spark, sf_dir):
    w, d = _walk_pairs(spark, sf_dir, 900.0)
    s = cluster_scores(dbscan(w, d, EPS, CLUSTER_POINTS), dbscan(w, d, 900.0, CLUSTER_POINTS))
    return s.select(*[F.round(c, 6).alias(c) for c in s.columns])


QUERIES["cluster_scores"] = QUERIES.pop("cluster_scores_rows")


# Network


@query
def simulated_walks(spark, sf_dir):
    w = weekly_walks(spark, sf_dir)
    nodes, edges = cell_network(w, fit_grid(w, CELL))
    return walk_nodes(nodes, edges, 200, 12)


# Relational operators


@query
def accuracy_cube(spark, sf_dir):
    c = split(_kept(spark, sf_dir)).withColumn("size", F.when(F.col("n") >= 15, "long").otherwise("short"))
    return c.cube("part", "size").agg(F.count("*").alias("paths"), F.sum("n").alias("points"))


@query
def asof_latest_order(spark, sf_dir):
    """As-of join by union and a running last value: no range join, one shuffle by customer."""
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    items = load(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_suppkey", "l_shipdate")
    asked = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        "o_custkey", F.col("l_shipdate").alias("at"), F.lit(1).alias("asks"), F.lit(None).cast("timestamp_ntz").alias("seen"), *items.columns
    )
    known = orders.select("o_custkey", F.col("o_orderdate").alias("at"), F.lit(0).alias("asks"), F.col("o_orderdate").alias("seen"))
    both = asked.unionByName(known, allowMissingColumns=True)
    w = Window.partitionBy("o_custkey").orderBy("at", "asks").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("last_order", F.last("seen", ignorenulls=True).over(w)).filter("asks = 1")
    return out.groupBy("l_orderkey", "l_linenumber", "l_suppkey", "l_shipdate").agg(F.count("*").alias("n"), F.max("last_order").alias("last_order"))


@query
def interval_meetings(spark, sf_dir):
    """Events of one type within ten minutes of each other: time buckets make the interval join an equi-join."""
    width = 600_000_000
    e = load(spark, sf_dir, "events", "user_id", "event_type", "ts").select(
        "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t")
    )
    a = e.withColumn("slot", F.floor(F.col("t") / width))
    b = e.select(F.col("user_id").alias("v"), "event_type", F.col("t").alias("s"))
    b = b.withColumn("slot", F.explode(F.array(*[F.floor(F.col("s") / width) + k for k in (-1, 0, 1)])))
    met = a.join(b, ["event_type", "slot"]).filter((F.col("user_id") < F.col("v")) & (F.abs(F.col("t") - F.col("s")) <= width))
    return met.groupBy(F.col("user_id").alias("u"), "v").agg(F.count("*").alias("meetings"))


@query
def session_paths_summary(spark, sf_dir):
    p = session_paths(load(spark, sf_dir, "events"), "12 hours")
    last = F.element_at("pts", -1)
    return p.select("path_id", "n", last["x"].alias("x_last"), last["y"].alias("y_last"))


# Learned search (no SQL form)


#: Seeds that the registered learned queries train on at most, whatever the scale (a pool is one matrix of distances), and
#: simulated paths that take their place without real ones.
LEARNED_SEEDS, SIMULATED_SEEDS = 2000, 200
#: Width and scanned cells of the registered learned models.
LEARNED_MODEL = ModelSpec(32, 1)


def _learned(spark, sf_dir, spec: ModelSpec, how: TrainSpec, which: str = "frechet", most: int = LEARNED_SEEDS):
    """Whole corpus and a model trained on at most ``most`` seeds of its seed part: the pool is bounded, the search is not."""
    corpus = split(_kept(spark, sf_dir))
    seeds = Scratch(spark).save(draw_seeds(corpus.filter("part = 'seed'"), most))
    d = pair_matrix(seeds, which, id_col="seed_idx")
    grid = fit_grid(corpus, CELL)
    return corpus, fit(seeds, d, grid, spec, how)


@query
def memory_embedding(spark, sf_dir):
    """Embeddings of a model with memory, trained briefly on drawn seeds."""
    corpus, model = _learned(spark, sf_dir, LEARNED_MODEL, TrainSpec(epochs=2))
    return embed(corpus, model)


@query
def trained_topk_quality(spark, sf_dir):
    corpus, model = _learned(spark, sf_dir, LEARNED_MODEL, TrainSpec(epochs=5, alpha=None, norm="rowmax"))
    e = Scratch(spark).save(embed(corpus, model))
    queries = corpus.filter("part = 'tune'")
    answer = topk(e.join(queries.select("path_id"), "path_id", "left_semi"), e, 50)
    truth = exact_topk(queries, corpus, 50, "frechet", prune=True)
    return topk_quality(truth, answer, rerank(answer, corpus, 50, "frechet"))


@query
def new_path_search(spark, sf_dir):
    """Paths the model never saw are embedded and searched."""
    corpus, model = _learned(spark, sf_dir, LEARNED_MODEL, TrainSpec(epochs=2))
    stored = corpus.filter("part <> 'tune'")
    return embed_and_search(corpus.filter("part = 'tune'"), model, embed(stored, model), 10)


@query
def zero_shot_quality(spark, sf_dir):
    """Train on simulated paths alone, search real ones."""
    corpus, queries = _parts(spark, sf_dir)
    grid = fit_grid(corpus, CELL)
    nodes, edges = cell_network(corpus, grid)
    scratch = Scratch(spark)
    seeds = scratch.save(draw_seeds(simulate_paths(nodes, edges, SIMULATED_SEEDS, 12, 50.0), SIMULATED_SEEDS))
    model = fit(seeds, pair_matrix(seeds, "frechet", id_col="seed_idx"), grid, LEARNED_MODEL, TrainSpec(epochs=5, norm="rowmax"))
    e = scratch.save(embed(corpus, model))
    answer = topk(e.join(queries.select("path_id"), "path_id", "left_semi"), e, 50)
    truth = exact_topk(queries, corpus, 50, "frechet", prune=True)
    return topk_quality(truth, answer, rerank(answer, corpus, 50, "frechet"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seeds, a short training, embeddings, then the five nearest with exact re-ranking."""
    corpus, model = _learned(spark, sf_dir, LEARNED_MODEL, TrainSpec(epochs=3))
    e = embed(corpus, model)
    q = e.join(corpus.filter("part = 'tune'").select("path_id"), "path_id", "left_semi")
    return topk_rerank(q, e, corpus, 10, 5, "frechet")


QUERIES["learned_topk_rerank"] = flagship

from . import fixed  # noqa: E402, F401  (registers its queries here)
