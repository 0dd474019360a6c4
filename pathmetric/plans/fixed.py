"""Registered queries over fixed weights, fixed embeddings and plain counts: each has SQL, nothing is trained."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..functions.kernels import Measure, Paths
from ..neural.core import ModelSpec, forward, make_batch, read_memory
from ..neural.train import Model
from ..operators.approx import curve_lsh
from ..operators.cluster import dbscan
from ..operators.components import Scratch
from ..operators.grid import GridSpec, fit_grid
from ..operators.index import box_candidates, build_boxes, build_postings, cell_candidates, pack_tree, tree_candidates
from ..operators.learn import embed
from ..operators.network import cell_network, simulate_paths
from ..operators.pairs import pair_matrix, pair_rows
from ..operators.quality import cluster_scores, model_error
from ..operators.search import embed_and_search, embedding_pairs, topk, topk_rerank
from ..operators.seeds import default_alpha, draw_pairs, loss_terms, rank_weights, seed_similarity, weighted_mse
from ..operators.split import draw_seeds, subcorpus
from ..sources.tables import load
from ..sources.views import crop, weekly_walks
from .catalog import CELL, CLUSTER_POINTS, EPS, _kept, _parts, _seeds, _similarity, _walk_pairs, fixed_lstm, fixed_memory_model, query, shape_embedding
from .planner import distance_evaluations, encode_steps

#: Tile of the box queries and radius of clusters over the stand-in embedding.
TILE, EMBEDDING_EPS = 800.0, 1.5


def _two(e):
    """Both numbers of a two-number embedding, rounded."""
    return e.select("path_id", *[F.round(F.col("emb")[k].cast("double"), 4).alias(f"e{k + 1}") for k in (0, 1)])


def _mean_points(paths):
    mean = lambda c: F.aggregate("pts", F.lit(0.0), lambda s, p: s + p[c]) / F.size("pts") / 1000
    return paths.select(F.col("path_id").alias("idx"), F.array(mean("x"), mean("y")).alias("emb"))


# Preparation and measures


@query
def cropped_paths(spark, sf_dir):
    return crop(_kept(spark, sf_dir), (-2000, -2000, 2000, 2000), mode="paths").select("path_id", "n")


@query
def subcorpus_ids(spark, sf_dir):
    return subcorpus(_kept(spark, sf_dir), 100).select("path_id", "n")


def mean_nearest(ax, ay, na, bx, by, nb):
    """A user's own measure: mean distance to the nearest point of the other path, both ways added."""
    gap = np.sqrt((ax[:, :, None] - bx[:, None, :]) ** 2 + (ay[:, :, None] - by[:, None, :]) ** 2)
    one = lambda near, n: np.where(np.arange(near.shape[1]) < n[:, None], near, 0.0).sum(1) / n
    return one(gap.min(2), na) + one(gap.min(1), nb)


@query
def own_measure_distances(spark, sf_dir):
    own = Measure("mean_nearest", mean_nearest, False, (), {})
    return pair_matrix(_seeds(spark, sf_dir), own).select("i", "j", F.round("d", 5).alias("d"))


@query
def operation_counts(spark, sf_dir):
    """Point distances of an exact run over the seeds' pairs, steps of an embedding run."""
    s = _seeds(spark, sf_dir)
    exact = distance_evaluations(pair_rows(s).select("i", "j"), s)
    return exact.crossJoin(encode_steps(_kept(spark, sf_dir)))  # one row each


# Guidance


@query
def rank_weight_rows(spark, sf_dir):
    """Weights of the ranks of each customer's ten dearest orders."""
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_totalprice")
    top = rank_weights(orders, 10, "o_custkey", F.desc("o_totalprice"), "o_orderkey")
    return top.select(F.col("o_custkey").alias("a"), "l", F.col("o_orderkey").alias("j"), F.round("r", 8).alias("r"))


@query
def total_loss(spark, sf_dir):
    t = loss_terms(draw_pairs(_similarity(spark, sf_dir), 10), _mean_points(_seeds(spark, sf_dir)))
    return t.agg(F.round(F.sum(F.col("loss_similar") + F.col("loss_dissimilar")), 5).alias("loss"))


@query
def weighted_mse_loss(spark, sf_dir):
    pairs = _similarity(spark, sf_dir).filter("i < j").withColumn("weight", F.col("s"))
    return weighted_mse(pairs, _mean_points(_seeds(spark, sf_dir))).select("pairs", F.round("loss", 6).alias("loss"))


@query
def model_error_deciles(spark, sf_dir):
    d = Scratch(spark).save(pair_matrix(_seeds(spark, sf_dir), "hausdorff"))
    s = seed_similarity(d, default_alpha(d), "exp")
    e = _mean_points(_seeds(spark, sf_dir))
    from ..functions.exprs import vec_sim

    side = lambda c: e.select(F.col("idx").alias(c), F.col("emb").alias("e" + c))
    pairs = s.join(side("i"), "i").join(side("j"), "j").select(F.round(vec_sim("ei", "ej"), 9).alias("g"), F.round("s", 9).alias("s"))
    return model_error(pairs).select("decile", "n", *[F.round(c, 6).alias(c) for c in ("mean_error", "max_error")])


# Encoder


def fixed_simple(cell: str) -> Model:
    """As ``fixed_lstm`` for the simpler cells."""
    col = lambda n: (0.3 - 0.1 * n, 0.1 * n - 0.2, 0.05 * (n + 1), 0.2 - 0.05 * n, 0.01 * n)
    split = lambda rows: (rows[:, :2].T.copy(), rows[:, 2:4].T.copy(), rows[:, 4].copy())
    gates = 4 if cell == "gru" else 0
    par = dict(zip(("Wc", "Uc", "bc"), split(np.array([col(n) for n in (gates, gates + 1)]))))
    if gates:
        par |= dict(zip(("Wg", "Ug", "bg"), split(np.array([col(n) for n in range(gates)]))))
    return Model(ModelSpec(2, 0, cell, False), GridSpec(0, 0, 1, 1, 1), (0.0, 0.0, 1000.0, 1000.0), par)


@query
def gru_embedding_fixed_weights(spark, sf_dir):
    return _two(embed(_kept(spark, sf_dir), fixed_simple("gru")))


@query
def rnn_embedding_fixed_weights(spark, sf_dir):
    return _two(embed(_kept(spark, sf_dir), fixed_simple("rnn")))


@query
def memory_read_attention(spark, sf_dir):
    """One read: the window around a path's last point, attended by its scaled coordinates."""
    shared = spark.sparkContext.broadcast(fixed_memory_model())
    last = F.element_at("pts", -1)
    points = _kept(spark, sf_dir).select("path_id", last["x"].alias("x"), last["y"].alias("y"))

    def read(batches):
        m = shared.value
        for b in batches:
            x, y = (b.column(c).to_numpy() for c in ("x", "y"))
            blend, out = read_memory(m.spec, m.par, m.memory, *m.grid.locate(x, y), np.stack([x, y], 1) / 1000)
            yield pa.RecordBatch.from_arrays([b.column("path_id"), *(pa.array(v) for v in (*blend.T, *out.T))], ["path_id", "b1", "b2", "r1", "r2"])

    rows = points.mapInArrow(read, "path_id string, b1 double, b2 double, r1 double, r2 double")
    return rows.select("path_id", *[F.round(c, 6).alias(c) for c in ("b1", "b2", "r1", "r2")])


@query
def memory_writes_fixed_weights(spark, sf_dir):
    """What a hundred drawn seeds leave in the memory, written in the order of points, then of seeds."""
    m = fixed_memory_model()
    seeds = draw_seeds(_kept(spark, sf_dir), 100).select("seed_idx", "pts").toArrow().sort_by("seed_idx")  # a pool of fixed size
    p = Paths.from_arrow(seeds.column("pts"))
    batch = make_batch(p.x, p.y, p.off, np.arange(len(p)), m.scale, m.grid)
    pending = forward(m.spec, m.par, batch, m.memory, True, False, "batch")[2]
    for what in pending:
        m.memory.write(*what)
    at = np.unique(np.concatenate([cx * m.grid.rows + cy for cx, cy, _, _ in pending]))
    cx, cy = at // m.grid.rows, at % m.grid.rows
    v = m.memory.window(cx, cy, 0)[0][:, 0]
    rows = [(int(a), int(b), float(c), float(d)) for a, b, (c, d) in zip(cx, cy, v)]
    return spark.createDataFrame(rows, "cx long, cy long, v1 double, v2 double").select("cx", "cy", *[F.round(c, 5).alias(c) for c in ("v1", "v2")])


# Search


@query
def fixed_weight_topk_rerank(spark, sf_dir):
    """The whole query: embed, fetch fifty by embedding, ten of them by the exact measure."""
    corpus, queries = _parts(spark, sf_dir)
    e = Scratch(spark).save(embed(corpus, fixed_lstm()))
    q = e.join(queries.select("path_id"), "path_id", "left_semi")
    return topk_rerank(q, e, corpus, 50, 10, "frechet").withColumn("dist", F.round("dist", 5))


@query
def fixed_weight_new_path_search(spark, sf_dir):
    corpus, new = _parts(spark, sf_dir)
    stored = embed(corpus.filter("part <> 'tune'"), fixed_lstm())
    return embed_and_search(new, fixed_lstm(), stored, 10).withColumn("dist", F.round("dist", 5))


@query
def embedding_pairs_within(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding").select(F.col("vec_id").cast("string").alias("path_id"), F.col("embedding").alias("emb"))
    return embedding_pairs(e, 1.2).withColumn("d", F.round("d", 6))


def _behind(spark, sf_dir, candidates):
    corpus, queries = _parts(spark, sf_dir)
    e = shape_embedding(corpus)
    found = topk(shape_embedding(queries), e, 10, candidates(corpus, queries))
    return found.withColumn("dist", F.round("dist", 5))


@query
def indexed_topk_box(spark, sf_dir):
    return _behind(spark, sf_dir, lambda c, q: box_candidates(build_boxes(q, TILE), build_boxes(c, TILE), 0.0, TILE))


@query
def indexed_topk_tree(spark, sf_dir):
    return _behind(spark, sf_dir, lambda c, q: tree_candidates(build_boxes(q, TILE), pack_tree(build_boxes(c, TILE))))


@query
def indexed_topk_grid(spark, sf_dir):
    def found(c, q):
        grid = fit_grid(c, CELL)
        return cell_candidates(q, build_postings(c, grid), grid, ring=1)

    return _behind(spark, sf_dir, found)


@query
def tree_candidate_pairs(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    return tree_candidates(build_boxes(queries, TILE), pack_tree(build_boxes(corpus, TILE)))


@query
def curve_lsh_topk(spark, sf_dir):
    corpus, queries = _parts(spark, sf_dir)
    return curve_lsh(queries, corpus, 10, "frechet", (200.0, 400.0, 800.0, 1600.0), 4).withColumn("dist", F.round("dist", 5))


# Clusters and simulation


@query
def embedding_cluster_agreement(spark, sf_dir):
    """Clusters by embedding distance against those by the exact measure."""
    w, exact = _walk_pairs(spark, sf_dir, EPS)
    near = embedding_pairs(shape_embedding(w), EMBEDDING_EPS)  # written by dbscan
    s = cluster_scores(dbscan(w, exact, EPS, CLUSTER_POINTS), dbscan(w, near, EMBEDDING_EPS, CLUSTER_POINTS))
    return s.select(*[F.round(c, 6).alias(c) for c in s.columns])


@query
def simulated_paths(spark, sf_dir):
    w = weekly_walks(spark, sf_dir)
    nodes, edges = cell_network(w, fit_grid(w, CELL))
    p = simulate_paths(nodes, edges, 100, 8, 30.0)
    total = lambda c: F.round(F.aggregate("pts", F.lit(0.0), lambda s, q: s + q[c]), 4)
    return p.select("path_id", "n", total("x").alias("x_sum"), total("y").alias("y_sum"))
