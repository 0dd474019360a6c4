"""The experiments: accuracy, ablations, times, sweeps, case studies, clusters, zero-shot.

Each function returns rows ``(workload, name, value)``; ``python -m pathmetric.plans.workloads`` prints them.
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..neural.core import ModelSpec, TrainSpec
from ..neural.train import Model
from ..operators.approx import approximate
from ..operators.cluster import dbscan, matched_eps
from ..operators.components import Scratch
from ..operators.grid import fit_grid
from ..operators.index import box_candidates, build_boxes, build_postings, candidate_recall, cell_candidates, involved, pack_tree, tree_candidates
from ..operators.learn import VARIANTS, embed, sweep
from ..operators.network import cell_network, simulate_paths
from ..operators.pairs import exact_topk, pair_matrix
from ..operators.quality import cluster_scores, topk_quality
from ..operators.search import embedding_pairs, rerank, topk
from ..operators.split import draw_seeds, draw_uniform, split, subcorpus
from ..sources.views import VIEWS, min_points

Rows = list[tuple[str, str, float]]
MEASURES = ("frechet", "hausdorff", "erp", "dtw")
#: Cell sizes that stand in for 50 m, by view.
CELLS = {"walks": 100.0, "weekly_walks": 100.0, "tours": 100.0, "text_walks": 10.0, "part_paths": 1.0}
DEFAULT_MODEL, DEFAULT_TRAIN = ModelSpec(d=32, w=2), TrainSpec(epochs=15, norm="exp", rate=5e-3)
#: Paths of the tuning part that pick the epoch.
TUNING_PATHS = 200


def timed(action: Callable[[], object]) -> tuple[float, object]:
    began = time.time()
    out = action()
    return time.time() - began, out


def run(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def replicated(paths: DataFrame, size: int, jitter: float) -> DataFrame:
    """A synthetic corpus of ``size`` paths: copies get a suffix and are moved by up to ``jitter``, drawn from hashes; the paths themselves come first."""
    copies = -(-size // max(1, paths.count()))
    if copies <= 1:
        return subcorpus(paths, size)
    moved = paths.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    off = lambda c: F.when(F.col("copy") == 0, 0.0).otherwise((2 * draw_uniform("jitter" + c, "path_id", "copy") - 1) * jitter)
    moved = moved.withColumn("ox", off("x")).withColumn("oy", off("y"))
    pts = F.transform("pts", lambda p: F.struct((p["x"] + F.col("ox")).alias("x"), (p["y"] + F.col("oy")).alias("y")))
    name = F.when(F.col("copy") == 0, F.col("path_id")).otherwise(F.concat_ws("~", "path_id", F.col("copy").cast("string")))
    return subcorpus(moved.select(name.alias("path_id"), "n", pts.alias("pts")), size)


class Corpus:
    """A view split into seeds, tuning and test paths, written once."""

    def __init__(self, spark: SparkSession, sf_dir: str, view: str, seeds: int = 300, size: int | None = None, queries: int = 200):
        self.spark, self.view, self.scratch = spark, view, Scratch(spark)
        paths = min_points(VIEWS[view](spark, sf_dir))
        self.paths = self.scratch.save(split(subcorpus(paths, size) if size else paths))
        self.grid = fit_grid(self.paths, CELLS.get(view, 100.0))
        self.seeds = self.scratch.save(draw_seeds(self.paths.filter("part = 'seed'"), seeds))
        self.tuning = self.scratch.save(draw_seeds(self.paths.filter("part = 'tune'"), TUNING_PATHS))
        self.test = self.scratch.save(self.paths.filter("part = 'test'"))
        self.queries = self.scratch.save(subcorpus(self.test, queries, "queries"))
        self._d: dict[tuple[str, str], DataFrame] = {}

    def seed_distances(self, which: str, part: str = "seeds") -> DataFrame:
        if (which, part) not in self._d:
            self._d[which, part] = self.scratch.save(pair_matrix(getattr(self, part), which, id_col="seed_idx"))
        return self._d[which, part]

    def trained(self, which: str, specs: list[tuple[str, ModelSpec, TrainSpec]]) -> dict[str, Model]:
        """Models of one pool side by side; the tuning part picks each one's epoch."""
        return sweep(self.seeds, self.seed_distances(which), self.grid, specs, (self.tuning, self.seed_distances(which, "tuning")))

    def models(self, which: str, names: Sequence[str], spec: ModelSpec = DEFAULT_MODEL, how: TrainSpec = DEFAULT_TRAIN) -> dict[str, Model]:
        return self.trained(which, [(n, *VARIANTS[n](spec, how)) for n in names])

    def embedded(self, model: Model, paths: DataFrame | None = None) -> DataFrame:
        return self.scratch.save(embed(paths if paths is not None else self.test, model))

    def quality(self, which: str, answer: DataFrame, truth: DataFrame) -> dict[str, float]:
        answer = self.scratch.save(answer)
        exact = self.scratch.save(rerank(answer, self.test, 50, which))
        return {r["metric"]: r["value"] for r in topk_quality(truth, answer, exact).collect()}

    def truth(self, which: str, k: int = 50) -> DataFrame:
        return self.scratch.save(exact_topk(self.queries, self.test, k, which))

    def answer(self, e: DataFrame, k: int = 50, candidates: DataFrame | None = None) -> DataFrame:
        return topk(e.join(self.queries.select("path_id"), "path_id", "left_semi"), e, k, candidates)


def accuracy(spark, sf_dir, view: str, measures=MEASURES, variants=("pair_regression", "full"), spec=DEFAULT_MODEL, how=DEFAULT_TRAIN, **sizes) -> Rows:
    """W1 (with the approximate baseline) and W2 (give the ablations as variants); rows of another normalisation are marked with it."""
    c, rows = Corpus(spark, sf_dir, view, **sizes), []
    mark = "" if how.norm == DEFAULT_TRAIN.norm else f"/{how.norm}"
    for which in measures:
        truth = c.truth(which)
        if which != "erp" and "approximate" in variants:
            got = c.quality(which, approximate(c.queries, c.test, 50, which, c.grid.size), truth)
            rows += [("W1", f"{view}/approximate/{which}/{m}", v) for m, v in got.items()]
        learned = [v for v in variants if v != "approximate"]
        for name, model in c.models(which, learned, spec, how).items():
            got = c.quality(which, c.answer(c.embedded(model)), truth)
            rows += [("W1" if name in ("full", "pair_regression") else "W2", f"{view}/{name}{mark}/{which}/{m}", v) for m, v in got.items()]
    return rows


def query_time(spark, sf_dir, sizes=(1000, 5000, 10_000, 200_000), measures=MEASURES, n_queries: int = 200, brute_queries: int = 20, view: str = "part_paths", variants=("no_memory", "full"), epochs: int = 1, approximate_upto: int = 10_000, brute_upto: int = 200_000) -> Rows:
    """W3: seconds a query with the exact re-rank of 50, no index; the learned method's scan apart.

    Learned queries are asked ``n_queries`` at once, the others ``brute_queries`` (four beyond 20,000 paths).
    Beyond the view the corpus is replicated (names then say so).
    """
    rows: Rows = []
    whole = Corpus(spark, sf_dir, view, seeds=100)
    n_view = whole.paths.count()
    s = Scratch(spark)
    corpora = {size: s.save(replicated(whole.paths.select("path_id", "n", "pts"), size, whole.grid.size)) for size in sizes}
    for which in measures:
        models = whole.models(which, variants, DEFAULT_MODEL, DEFAULT_TRAIN.with_(epochs=epochs))
        for asked, corpus in corpora.items():
            size = f"{corpus.count()}{'_replicated' if asked > n_view else ''}"
            few = s.save(subcorpus(corpus, brute_queries if asked <= 20_000 else min(4, brute_queries), "queries"))
            n = few.count()
            if asked <= brute_upto:
                took, _ = timed(lambda: run(exact_topk(few, corpus, 50, which, prune=False)))
                rows.append(("W3", f"brute_force/{which}/{size}", took / n))
            if which != "erp" and asked <= approximate_upto:
                took, _ = timed(lambda: run(rerank(approximate(few, corpus, 50, which, whole.grid.size), corpus, 50, which)))
                rows.append(("W3", f"approximate/{which}/{size}", took / n))
            queries = s.save(subcorpus(corpus, n_queries, "queries"))
            n = queries.count()
            for name, model in models.items():
                e = s.save(embed(corpus, model))
                q = s.save(embed(queries, model))
                scan, answer = timed(lambda: s.save(topk(q, e, 50)))
                again, _ = timed(lambda: run(rerank(answer, corpus, 50, which)))
                rows.append(("W3", f"{name}/{which}/{size}", (scan + again) / n))
                rows.append(("W3", f"{name}/{which}/{size}/scan", scan / n))
                s.drop(e, q, answer)
    return rows


def index_time(spark, sf_dir, view: str = "weekly_walks", sizes=(1000, 5000, 10_000, 200_000), n_queries: int = 200, which: str = "frechet", approximate_upto: int = 10_000, tree: bool = True) -> Rows:
    """W4: behind the box index, the packed tree and the inverted grid: seconds a query of all methods (filter and re-rank included), involved share, recall of the true top 10."""
    c, rows = Corpus(spark, sf_dir, view, seeds=100), []
    s, tile = c.scratch, c.grid.size * 8
    model = c.models(which, ["full"], DEFAULT_MODEL, DEFAULT_TRAIN.with_(epochs=1))["full"]
    for asked in sizes:
        corpus = s.save(replicated(c.paths.select("path_id", "n", "pts"), asked, c.grid.size))
        queries = s.save(subcorpus(corpus, n_queries, "queries"))
        n, total = queries.count(), corpus.count()
        e = s.save(embed(corpus, model))
        q = s.save(embed(queries, model))
        boxes, postings = s.save(build_boxes(corpus, tile)), s.save(build_postings(corpus, c.grid))
        found = {
            "box": lambda: box_candidates(build_boxes(queries, tile), boxes, 0.0, tile),
            "grid": lambda: cell_candidates(queries, postings, c.grid, 1),
        }
        if tree:
            packed = tuple(s.save(t) for t in pack_tree(boxes))
            found["tree"] = lambda: tree_candidates(build_boxes(queries, tile), packed)
        truth = s.save(exact_topk(queries, corpus, 10, which))
        for name, candidates in found.items():
            filtering, held = timed(lambda: s.save(candidates()))
            took = {"brute_force": timed(lambda: run(rerank(held, corpus, 50, which)))[0]}
            if asked <= approximate_upto and name != "tree":
                took["approximate"], _ = timed(lambda: run(rerank(approximate(queries, corpus, 50, which, c.grid.size, candidates=held), corpus, 50, which)))
            took["full"], _ = timed(lambda: run(rerank(s.save(topk(q, e, 50, held)), corpus, 50, which)))
            rows.append(("W4", f"{name}/{total}/filter_s", filtering / n))
            rows.append(("W4", f"{name}/{total}/involved_share", involved(held, n).first()["involved"] / total))
            rows.append(("W4", f"{name}/{total}/recall_top10", candidate_recall(truth, held).first()["value"]))
            rows += [("W4", f"{name}/{total}/{k}_s", (filtering + t) / n) for k, t in took.items()]
    return rows


def training_time(spark, sf_dir, view: str = "weekly_walks", seeds: int = 300, variants=tuple(VARIANTS), epochs: int = 15, embed_view: str = "part_paths", embed_paths: int = 200_000) -> Rows:
    """W5: seconds an epoch, epochs until the tuning part stops it, seconds in all, seconds to embed the paths and paths a second."""
    c, rows = Corpus(spark, sf_dir, view, seeds=seeds), []
    many = c.scratch.save(replicated(VIEWS[embed_view](spark, sf_dir), embed_paths, CELLS[embed_view]))
    n = many.count()
    for name in variants:  # one at a time: nothing else takes the cores
        took, found = timed(lambda: c.models("frechet", [name], DEFAULT_MODEL, DEFAULT_TRAIN.with_(epochs=epochs, patience=2)))
        model = found[name]
        seconds = [h["seconds"] for h in model.history]
        rows += [("W5", f"{name}/epoch_s", sum(seconds) / len(seconds)), ("W5", f"{name}/epochs", len(seconds)), ("W5", f"{name}/total_s", took)]
        took, _ = timed(lambda: run(embed(many, model)))
        rows += [("W5", f"{name}/embed_{n}_s", took), ("W5", f"{name}/paths_per_s", n / took)]
    return rows


def convergence(spark, sf_dir, view: str = "weekly_walks", which: str = "frechet", epochs: int = 20, seeds: int = 200) -> Rows:
    """W6: loss and HR@10 of the tuning part by epoch, with and without memory."""
    c = Corpus(spark, sf_dir, view, seeds=seeds)
    models = c.models(which, ["full", "no_memory"], DEFAULT_MODEL, DEFAULT_TRAIN.with_(epochs=epochs, patience=epochs))
    rows: Rows = []
    for k, m in models.items():
        for h in m.history:
            rows += [("W6", f"{k}/loss/{h['epoch']}", h["loss_sim"] + h["loss_dis"]), ("W6", f"{k}/HR@10/{h['epoch']}", h["val_hr10"])]
    return rows


def sweep_parameter(spark, sf_dir, parameter: str, values: Sequence, view: str = "weekly_walks", which: str = "frechet", seeds: int = 200, how=DEFAULT_TRAIN, variants=("full", "no_memory")) -> Rows:
    """W7 (``seeds``: the first so many of one drawn pool), W8 (``d``), W9 (``w``), and training parameters: HR@10, all models side by side."""
    name = {"seeds": "W7", "d": "W8", "w": "W9"}.get(parameter, "sweep")
    c = Corpus(spark, sf_dir, view, seeds=max(values) if parameter == "seeds" else seeds)
    held, specs, seen = c.seeds.count(), [], set()
    for value in values:
        value = min(value, held) if parameter == "seeds" else value
        if value in seen:
            continue
        seen.add(value)
        for v in variants:
            m, t = VARIANTS[v](DEFAULT_MODEL, how)
            if parameter in ("d", "w"):
                m = m.with_(**{parameter: value})
            else:
                t = t.with_(**{"first" if parameter == "seeds" else parameter: value})
            if parameter != "w" or m.memory:  # without memory nothing is scanned
                specs.append((f"{v}/{parameter}={value}", m, t))
    truth = c.truth(which)
    found = c.trained(which, specs)
    return [(name, f"{k}/HR@10", c.quality(which, c.answer(c.embedded(found[k])), truth)["HR@10"]) for k, _, _ in specs]


def case_studies(spark, sf_dir, view: str = "text_walks", which: str = "frechet", **sizes) -> Rows:
    """W10: all measures of the shortest and of the longest query, their true top 5 (by distance) and where the answer has its top 3."""
    c = Corpus(spark, sf_dir, view, **sizes)
    model = c.models(which, ["full"])["full"]
    e, rows = c.embedded(model), []
    for tag, order in (("short", [F.asc("n"), "path_id"]), ("long", [F.desc("n"), "path_id"])):
        one = c.scratch.save(c.test.orderBy(*order).limit(1))
        rows.append(("W10", f"{tag}/points", float(one.first()["n"])))
        truth = c.scratch.save(exact_topk(one, c.test, 50, which))
        answer = c.scratch.save(topk(e.join(one.select("path_id"), "path_id", "left_semi"), e, 50))
        rows += [("W10", f"{tag}/{m}", v) for m, v in c.quality(which, answer, truth).items()]
        rows += [("W10", f"{tag}/true_top{r['rank']}/{r['path_id']}", r["dist"]) for r in truth.filter("rank <= 5").orderBy("rank").collect()]
        placed = answer.filter("rank <= 3").join(truth.select("path_id", F.col("rank").alias("place")), "path_id", "left").orderBy("rank")
        rows += [("W10", f"{tag}/found_top{r['rank']}/{r['path_id']}/true_rank", float(r["place"] or -1)) for r in placed.collect()]
    return rows


def clusters(spark, sf_dir, view: str = "walks", which: str = "frechet", shares=(0.005, 0.01, 0.02, 0.05), min_pts: int = 10, size: int | None = None) -> Rows:
    """W11: number of clusters and agreement of exact and learned distances; radii hold the same shares of all pairs on both scales."""
    c, rows = Corpus(spark, sf_dir, view, size=size), []
    exact = c.scratch.save(pair_matrix(c.paths, which))
    e = c.embedded(c.models(which, ["full"])["full"], c.paths)
    learned = c.scratch.save(embedding_pairs(e))
    for share in shares:
        r = float(exact.agg(F.percentile_approx("d", share, 100_000)).first()[0])
        near = matched_eps(exact, learned, r)
        a, b = c.scratch.save(dbscan(c.paths, exact, r, min_pts)), c.scratch.save(dbscan(c.paths, learned, near, min_pts))
        tag = f"{view}/{which}/share={share:g}"
        rows += [("W11", f"{tag}/{k}", v) for k, v in cluster_scores(a, b).first().asDict().items()]
        for side, labels in (("exact", a), ("learned", b)):
            rows.append(("W11", f"{tag}/clusters_{side}", labels.filter("cluster >= 0").select("cluster").distinct().count()))
    return rows


def zero_shot(spark, sf_dir, view: str = "weekly_walks", count: int = 6000, seeds: int = 300, measures=MEASURES, hops: int = 12, how=DEFAULT_TRAIN) -> Rows:
    """W12: HR@10 and R10@50 of a model trained on ``count`` simulated paths, beside one trained on real seeds."""
    c, rows = Corpus(spark, sf_dir, view, seeds=seeds), []
    nodes, edges = cell_network(c.paths, c.grid)
    made = c.scratch.save(draw_seeds(simulate_paths(nodes, edges, count, hops, c.grid.size / 2), count))
    for which in measures:
        truth = c.truth(which)
        d = c.scratch.save(pair_matrix(made, which, id_col="seed_idx"))
        zero = sweep(made, d, c.grid, [("zero", DEFAULT_MODEL, how)])["zero"]
        for tag, m in (("zero", zero), ("best", c.models(which, ["full"])["full"])):
            got = c.quality(which, c.answer(c.embedded(m)), truth)
            rows += [("W12", f"{tag}/{which}/{k}", got[k]) for k in ("HR@10", "R10@50")]
    return rows


def all_pairs_cost(spark, sf_dir, view: str = "weekly_walks", sample: int = 1000, which: str = "hausdorff") -> Rows:
    """W13: exact all-pairs seconds, from the pairs of a sample to those of the view."""
    paths = Scratch(spark).save(min_points(VIEWS[view](spark, sf_dir)))
    n = paths.count()
    took, _ = timed(lambda: run(pair_matrix(subcorpus(paths, sample), which)))
    m = min(n, sample)
    return [("W13", f"{which}/{n}_paths_s", took * n * (n - 1) / max(1, m * (m - 1)))]


_W1 = ("approximate", "pair_regression", "full")
ALL = {
    "W1": lambda s, d, **k: sum((accuracy(s, d, v, variants=_W1, **k) for v in ("walks", "weekly_walks")), []),
    "W1_text": lambda s, d, **k: accuracy(s, d, "text_walks", variants=_W1, **({"size": 2000} | k)),
    "W1_row": lambda s, d, **k: sum((accuracy(s, d, v, variants=("full",), how=DEFAULT_TRAIN.with_(norm="row"), **k) for v in ("walks", "weekly_walks")), []),
    "W2": lambda s, d, **k: sum((accuracy(s, d, v, variants=("no_ranking", "no_memory"), **k) for v in ("walks", "weekly_walks")), []),
    "W3": query_time,
    "W4": index_time,
    "W5": training_time,
    "W6": convergence,
    "W7": lambda s, d, **k: sweep_parameter(s, d, "seeds", **({"values": (250, 500, 1000, 2000)} | k)),
    "W8": lambda s, d, **k: sweep_parameter(s, d, "d", **({"values": (8, 16, 32, 64, 128, 256)} | k)),
    "W9": lambda s, d, **k: sweep_parameter(s, d, "w", **({"values": (0, 1, 2, 3, 4)} | k)),
    "W10": lambda s, d, **k: case_studies(s, d, **({"size": 2000} | k)),
    "W11": lambda s, d, **k: clusters(s, d, **k) + clusters(s, d, view="weekly_walks", **k),
    "W12": zero_shot,
    "W13": all_pairs_cost,
}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.appName("workloads").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or list(ALL):
        for w, what, value in ALL[name](spark, args[0]):
            print(f"{w}\t{what}\t{value:.5g}", flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
