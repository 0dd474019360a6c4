"""Training and encoding on Spark."""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, FloatType, StructField, StructType

from ..functions.kernels import Paths
from ..neural.core import Adam, GridMemory, ModelSpec, TrainSpec, forward, make_batch
from ..neural.train import Model, batch_gradient, draw, new_model, similarity_matrix, train
from .grid import GridSpec

_SHARD = pa.schema([("a", pa.int32()), ("near", pa.float64()), ("far", pa.float64()), ("grad", pa.list_(pa.float64()))])
_MODEL_ROWS = "spec_id string, header string, name string, shape array<int>, data array<double>"


#: Bytes of a pool's paths and distances that are gathered and broadcast (the matrix of 8,000 seeds takes half of it).
POOL_BYTES = 1 << 30


def _pool(seeds: DataFrame, d: DataFrame, id_col: str = "seed_idx"):
    """Seed paths and their distance matrix as arrays; a pool beyond ``POOL_BYTES`` is refused."""
    size = seeds.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("pts")), F.lit(0)).alias("p")).first()
    if 8 * size["n"] ** 2 + 16 * size["p"] > POOL_BYTES:
        raise ValueError(f"{size['n']} seeds are too many for one pool: draw fewer, or train shards of them")
    table = seeds.select(id_col, "pts").toArrow().sort_by(id_col)
    ids = table.column(id_col).to_numpy()
    p = Paths.from_arrow(table.column("pts"))
    dist = np.zeros((len(ids), len(ids)))
    rows = d.select("i", "j", "d").toArrow()
    i, j = (np.searchsorted(ids, rows.column(c).to_numpy()) for c in "ij")
    dist[i, j] = dist[j, i] = rows.column("d").to_numpy()
    return p, dist


def sweep(seeds: DataFrame, d: DataFrame, grid: GridSpec, specs: list[tuple[str, ModelSpec, TrainSpec]], tune: tuple | None = None) -> dict[str, Model]:
    """One training task for each ``(spec_id, model, training)``; the cluster works on many at once.

    The pool (paths and distances of at most a few thousand seeds) is broadcast; ``tune`` is another such
    ``(seeds, d)`` for early stopping.  A task repeats exactly when it is retried.
    """
    spark = seeds.sparkSession
    p, dist = _pool(seeds, d)
    more = _pool(*tune) if tune else None
    known = {name: (m, t) for name, m, t in specs}
    shared = spark.sparkContext.broadcast((p, dist, more, known))

    def fit_one(table: pa.Table) -> pa.Table:
        p, dist, more, known = shared.value
        out = []
        for name in table.column("spec_id").to_pylist():
            held = (more[0].x, more[0].y, more[0].off, more[1]) if more else None
            model = train(p.x, p.y, p.off, dist, grid, *known[name], tune=held)
            out += [(name, model.header(), *row) for row in model.rows()]
        cols = list(zip(*out))
        kinds = [pa.string(), pa.string(), pa.string(), pa.list_(pa.int32()), pa.list_(pa.float64())]
        return pa.table([pa.array(c, k) for c, k in zip(cols, kinds)], names=["spec_id", "header", "name", "shape", "data"])

    names = spark.createDataFrame([(n,) for n in known], "spec_id string")
    rows = names.groupBy("spec_id").applyInArrow(fit_one, _MODEL_ROWS).collect()  # parameters: bounded by the specs
    found: dict[str, list] = {}
    for r in rows:
        found.setdefault(r["spec_id"], []).append(r)
    return {k: Model.of_rows(v[0]["header"], [(r["name"], r["shape"], r["data"]) for r in v]) for k, v in found.items()}


def fit(seeds: DataFrame, d: DataFrame, grid: GridSpec, spec: ModelSpec = ModelSpec(), how: TrainSpec = TrainSpec(), tune: tuple | None = None) -> Model:
    """Train one model in one task (the exact sequential semantics)."""
    return sweep(seeds, d, grid, [("one", spec, how)], tune)["one"]


def fit_sync(seeds: DataFrame, d: DataFrame, grid: GridSpec, spec: ModelSpec, how: TrainSpec, shards: int = 4) -> Model:
    """As ``fit`` with every minibatch split over tasks: gradients are summed in anchor order on the driver.

    Tasks cannot see each other's writes inside a batch, so memory is read as it stood before the batch
    (``memory_scope='batch'``); writes are replayed on the driver in the order of one task.
    """
    spark = seeds.sparkSession
    p, dist = _pool(seeds, d)
    how = how.with_(memory_scope="batch")
    s = similarity_matrix(dist, how.alpha, how.norm)
    model = new_model(spec, grid, p.x, p.y, how.seed)
    adam = Adam(model.par, how.rate)
    data = spark.sparkContext.broadcast((p, s))
    for epoch in range(how.epochs):
        near = far = 0.0
        for at in range(0, len(s), how.batch):
            anchors = list(range(at, min(at + how.batch, len(s))))
            now = spark.sparkContext.broadcast(model)

            def shard(batches, epoch=epoch, now=now):
                p, s = data.value
                m = now.value
                for b in batches:
                    for a in b.column("a").to_pylist():
                        pairs = draw(s, np.array([a]), how, epoch)
                        one, two, grad, _ = batch_gradient(m, p.x, p.y, p.off, pairs, how, write=False)
                        names = sorted(grad)
                        flat = np.concatenate([grad[k].ravel() for k in names])
                        yield pa.RecordBatch.from_pydict({"a": [a], "near": [float(one)], "far": [float(two)], "grad": [flat]}, _SHARD)

            todo = spark.createDataFrame([(a,) for a in anchors], "a int").repartition(min(shards, len(anchors)), "a")
            rows = todo.mapInArrow(shard, "a int, near double, far double, grad array<double>").orderBy("a").collect()
            flat = np.sum([r["grad"] for r in rows], axis=0)
            grad, k = {}, 0
            for name in sorted(model.par):
                size = model.par[name].size
                grad[name], k = flat[k : k + size].reshape(model.par[name].shape), k + size
            near, far = near + sum(r["near"] for r in rows), far + sum(r["far"] for r in rows)
            if spec.memory:
                pairs = draw(s, np.array(anchors), how, epoch)
                used = np.unique(np.concatenate(pairs[:2]))
                batch = make_batch(p.x, p.y, p.off, used, model.scale, grid)
                for what in forward(spec, model.par, batch, model.memory, True, False, "batch")[2]:
                    model.memory.write(*what)
            adam.step(model.par, grad)
        model.history.append({"epoch": epoch, "loss_sim": float(near), "loss_dis": float(far), "val_hr10": None, "seconds": 0.0})
    return model


def fit_averaged(seeds: DataFrame, d: DataFrame, grid: GridSpec, spec: ModelSpec, how: TrainSpec, shards: int = 4) -> Model:
    """Approximate training for pools beyond one task: shards train apart for an epoch, then are averaged.

    Parameters are averaged by shard size; a cell's vectors are averaged over the shards that wrote it.
    """
    spark = seeds.sparkSession
    p, dist = _pool(seeds, d)
    model = new_model(spec, grid, p.x, p.y, how.seed)
    data = spark.sparkContext.broadcast((p, dist))
    for epoch in range(how.epochs):
        now = spark.sparkContext.broadcast(model)

        def shard(table: pa.Table) -> pa.Table:
            p, dist = data.value
            m = now.value
            part = np.sort(table.column("i").to_numpy())
            s = similarity_matrix(dist, how.alpha, how.norm)
            adam = Adam(m.par, how.rate)
            for at in range(0, len(part), how.batch):
                pairs = draw(s, part[at : at + how.batch], how, epoch)
                _, _, grad, pending = batch_gradient(m, p.x, p.y, p.off, pairs, how)
                for what in pending:
                    m.memory.write(*what)
                adam.step(m.par, grad)
            rows = m.rows()
            return pa.table({"n": [len(part)] * len(rows), "name": [r[0] for r in rows], "shape": [r[1] for r in rows], "data": [r[2] for r in rows]})

        dealt = spark.range(len(dist)).select(F.col("id").cast("int").alias("i"), (F.col("id") % shards).cast("int").alias("shard"))
        rows = dealt.groupBy("shard").applyInArrow(shard, "n long, name string, shape array<long>, data array<double>").collect()
        total = sum(r["n"] for r in rows if r["name"] == "Wc")
        for k in model.par:
            model.par[k] = sum(np.array(r["data"]).reshape(model.par[k].shape) * (r["n"] / total) for r in rows if r["name"] == k)
        if spec.memory:
            sums: dict[tuple[int, int], list] = {}
            ats, vs = ([np.array(r["data"]).reshape(r["shape"]) for r in rows if r["name"] == f"memory/{x}"] for x in ("at", "v"))
            for at, v in zip(ats, vs):
                for (cx, cy), vec in zip(at.astype(int).tolist(), v):
                    sums.setdefault((cx, cy), []).append(vec)
            at = np.array(sorted(sums)).reshape(-1, 2)
            v = np.array([np.mean(sums[tuple(c)], axis=0) for c in at.tolist()]).reshape(-1, spec.d)
            model.memory = GridMemory.of_cells(grid.cols, grid.rows, at[:, 0], at[:, 1], v)
    return model


def encode(paths: DataFrame, model: Model, pts_col: str = "pts", out: str = "emb") -> DataFrame:
    """``paths`` plus ``emb``: no shuffle, linear in the points.  Empty paths embed as zeros.

    The broadcast model is its parameters and the cells that seeds wrote, both bounded by the pool.
    """
    shared = paths.sparkSession.sparkContext.broadcast(model)
    schema = StructType([*paths.schema.fields, StructField(out, ArrayType(FloatType()))])

    def encoded(batches):
        m = shared.value
        for b in batches:
            p = Paths.from_arrow(b.column(pts_col))
            e = m.embed(p.x, p.y, p.off).astype(np.float32)
            cuts = pa.array(np.arange(len(e) + 1) * m.spec.d, pa.int32())
            yield pa.RecordBatch.from_arrays([*b.columns, pa.ListArray.from_arrays(cuts, pa.array(e.ravel()))], [*b.schema.names, out])

    return paths.mapInArrow(encoded, schema)


def embed(paths: DataFrame, model: Model) -> DataFrame:
    """``path_id, emb``."""
    return encode(paths.select("path_id", "pts"), model).select("path_id", "emb")


def write_model(spark: SparkSession, model: Model, path: str) -> None:
    rows = [("one", model.header(), n, [int(x) for x in s], d) for n, s, d in model.rows()]
    spark.createDataFrame(rows, _MODEL_ROWS).coalesce(1).write.mode("overwrite").parquet(path)


def read_model(spark: SparkSession, path: str) -> Model:
    rows = spark.read.parquet(path).collect()
    return Model.of_rows(rows[0]["header"], [(r["name"], r["shape"], r["data"]) for r in rows])


def history(spark: SparkSession, model: Model) -> DataFrame:
    """``epoch, loss_sim, loss_dis, val_hr10, seconds``."""
    rows = json.loads(json.dumps(model.history))
    kinds = "epoch int, loss_sim double, loss_dis double, val_hr10 double, seconds double"
    return spark.createDataFrame([(r["epoch"], r["loss_sim"], r["loss_dis"], r["val_hr10"], r["seconds"]) for r in rows], kinds)


#: Training variants by name: the full method, its ablations and the pair baseline.
VARIANTS = {
    "full": lambda m, t: (m, t),
    "no_ranking": lambda m, t: (m, t.with_(sampler="uniform")),
    "no_memory": lambda m, t: (m.with_(memory=False), t),
    "pair_regression": lambda m, t: (m.with_(memory=False), t.with_(sampler="uniform", loss="mse")),
}
