"""Training loop over a pool of seeds, and the model it makes."""

from __future__ import annotations

import hashlib
import json
import time
from dataclasses import dataclass, field

import numpy as np

from ..operators.grid import GridSpec
from .core import Adam, GridMemory, ModelSpec, TrainSpec, backward, forward, init_params, make_batch, pair_loss, spec_dict


@dataclass
class Model:
    """Frozen after training: embedding a path depends on the path and the model alone."""

    spec: ModelSpec
    grid: GridSpec
    scale: tuple[float, float, float, float]
    par: dict[str, np.ndarray]
    memory: GridMemory | None = None
    history: list[dict] = field(default_factory=list)

    def embed(self, x, y, off, batch: int = 2000) -> np.ndarray:
        """Embeddings of flat paths, in batches of like length."""
        n = np.diff(off)
        out = np.zeros((len(n), self.spec.d))
        order = np.argsort(n, kind="stable")
        order = order[n[order] > 0]
        for k in range(0, len(order), batch):
            rows = order[k : k + batch]
            out[rows] = forward(self.spec, self.par, make_batch(x, y, off, rows, self.scale, self.grid), self.memory)[0]
        return out

    def fingerprint(self) -> str:
        h = hashlib.sha256(json.dumps([spec_dict(self.spec), spec_dict(self.grid), self.scale]).encode())
        for k in sorted(self.par):
            h.update(np.ascontiguousarray(self.par[k]).tobytes())
        if self.memory is not None:
            for part in self.memory.cells():
                h.update(np.ascontiguousarray(part).tobytes())
        return h.hexdigest()[:16]

    def rows(self) -> list[tuple[str, list[int], list[float]]]:
        """Parameters and written cells as ``(name, shape, data)``."""
        out = [(k, list(v.shape), v.ravel().tolist()) for k, v in sorted(self.par.items())]
        if self.memory is not None:
            cx, cy, v = self.memory.cells()
            out.append(("memory/at", [len(cx), 2], np.stack([cx, cy], 1).astype(float).ravel().tolist()))
            out.append(("memory/v", list(v.shape), v.ravel().tolist()))
        return out

    def header(self) -> str:
        return json.dumps({"spec": spec_dict(self.spec), "grid": spec_dict(self.grid), "scale": list(self.scale), "history": self.history})

    @classmethod
    def of_rows(cls, header: str, rows) -> Model:
        head = json.loads(header)
        par = {name: np.array(data, float).reshape(shape) for name, shape, data in rows}
        spec, grid = ModelSpec(**head["spec"]), GridSpec(**head["grid"])
        at, v = par.pop("memory/at", None), par.pop("memory/v", None)
        memory = None
        if spec.memory:
            memory = GridMemory(grid.cols, grid.rows, spec.d)
            if at is not None and len(at):
                memory = GridMemory.of_cells(grid.cols, grid.rows, at[:, 0].astype(int), at[:, 1].astype(int), v)
        return cls(spec, grid, tuple(head["scale"]), par, memory, head["history"])


def similarity_matrix(dist: np.ndarray, alpha: float | None, norm: str = "row") -> np.ndarray:
    n = len(dist)
    if alpha is None:
        mean = dist.sum() / max(1, n * (n - 1))
        alpha = 1 / mean if mean > 0 else 1.0
    e = np.exp(-alpha * dist)
    if norm == "row":
        return e / e.sum(1, keepdims=True)
    if norm == "rowmax":
        off = np.where(np.eye(n, dtype=bool), 0, e)
        return e / np.maximum(off.max(1, keepdims=True), 1e-300)
    return e


def _uniforms(seed: int, epoch: int, anchors: np.ndarray, n: int, kind: int) -> np.ndarray:
    """Numbers in (0, 1) from (seed, epoch, anchor, partner, kind) alone."""
    with np.errstate(over="ignore"):
        x = np.uint64(seed * 1_000_003 + epoch * 7919 + kind * 104_729 + 1) + anchors[:, None].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        x = x + (np.arange(n, dtype=np.uint64) + np.uint64(1)) * np.uint64(0xD1B54A32D192ED03)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x = x ^ (x >> np.uint64(31))
    return ((x >> np.uint64(11)).astype(float) + 0.5) / float(1 << 53)


def draw(s: np.ndarray, anchors: np.ndarray, spec: TrainSpec, epoch: int, pair_weights: np.ndarray | None = None):
    """Pairs of some anchors: ``a, j, sim, r, kind`` (kind 0 similar, 1 dissimilar); ``pair_weights`` (a matrix) replace the rank weights."""
    n = len(s)
    size = min(spec.draws, n - 1)
    parts = []
    for kind in (0, 1):
        weight = s[anchors] if kind == 0 else 1 - s[anchors]
        weight = np.ones_like(weight) if spec.sampler == "uniform" else np.maximum(weight, 1e-300)
        key = -np.log(_uniforms(spec.seed, epoch, anchors, n, kind)) / weight
        key[np.arange(len(anchors)), anchors] = np.inf
        j = np.argpartition(key, size - 1, 1)[:, :size]
        sim = np.take_along_axis(s[anchors], j, 1)
        order = np.lexsort((j, -sim if kind == 0 else sim), axis=1)
        j, sim = np.take_along_axis(j, order, 1), np.take_along_axis(sim, order, 1)
        r = 1 / np.arange(1, size + 1) if spec.rank_weights == "reciprocal" and spec.loss == "ranked" else np.ones(size)
        r = np.broadcast_to(r / r.sum(), j.shape) if pair_weights is None else np.take_along_axis(pair_weights[anchors], j, 1)
        parts.append((np.repeat(anchors, size), j.ravel(), sim.ravel(), r.ravel(), np.full(j.size, kind)))
    return [np.concatenate(c) for c in zip(*parts)]


def batch_gradient(model: Model, x, y, off, pairs, spec: TrainSpec, write: bool = True):
    """Losses and parameter gradient of one set of pairs; each path of it is embedded (and writes) once."""
    a, j, sim, r, kind = pairs
    rows, back = np.unique(np.concatenate([a, j]), return_inverse=True)
    batch = make_batch(x, y, off, rows, model.scale, model.grid)
    e, trace, pending = forward(model.spec, model.par, batch, model.memory, write and model.spec.memory, True, spec.memory_scope)
    near, far, de = pair_loss(e, back[: len(a)], back[len(a) :], sim, r, kind, spec.loss)
    return near, far, backward(model.spec, model.par, batch, trace, de), pending


def new_model(spec: ModelSpec, grid: GridSpec, x, y, seed: int = 0) -> Model:
    scale = (float(x.mean()), float(y.mean()), float(x.std() or 1.0), float(y.std() or 1.0)) if len(x) else (0.0, 0.0, 1.0, 1.0)
    memory = GridMemory(grid.cols, grid.rows, spec.d) if spec.memory else None
    return Model(spec, grid, scale, init_params(spec, seed), memory)


def hit_ratio(e: np.ndarray, dist: np.ndarray, k: int = 10) -> float:
    """Mean overlap of the ``k`` nearest by embedding and by distance, inside one set."""
    n = len(e)
    if n < 2:
        return 0.0
    k = min(k, n - 1)
    near = ((e[:, None] - e[None]) ** 2).sum(2)
    own = np.eye(n, dtype=bool)
    top = [np.argsort(np.where(own, np.inf, m), 1, kind="stable")[:, :k] for m in (near, dist)]
    return float(np.mean([len(set(p) & set(q)) / k for p, q in zip(*top)]))


def train(x, y, off, dist: np.ndarray, grid: GridSpec, spec: ModelSpec, how: TrainSpec, tune=None, pair_weights: np.ndarray | None = None) -> Model:
    """Fit on seeds ``(x, y, off)`` with distances ``dist``; ``tune`` (x, y, off, dist) stops early and picks the best epoch.

    ``pair_weights`` is a matrix of free weights of the seeds' pairs: with ``loss='mse'`` the general weighted loss.
    """
    if how.first is not None:
        n = min(how.first, len(dist))
        off, dist = off[: n + 1], dist[:n, :n]
        x, y = x[: off[-1]], y[: off[-1]]
    s = similarity_matrix(dist, how.alpha, how.norm)
    model = new_model(spec, grid, x, y, how.seed)
    adam = Adam(model.par, how.rate)
    best, stale = None, 0
    for epoch in range(how.epochs):
        began, near, far = time.time(), 0.0, 0.0
        if how.reset_each_epoch and spec.memory:
            model.memory = GridMemory(grid.cols, grid.rows, spec.d)
        for at in range(0, len(s), how.batch):
            anchors = np.arange(at, min(at + how.batch, len(s)))
            one, two, grad, pending = batch_gradient(model, x, y, off, draw(s, anchors, how, epoch, pair_weights), how)
            for what in pending:
                model.memory.write(*what)
            adam.step(model.par, grad)
            near, far = near + one, far + two
        row = {"epoch": epoch, "loss_sim": float(near), "loss_dis": float(far), "val_hr10": None, "seconds": time.time() - began}
        if tune is not None:
            row["val_hr10"] = hit_ratio(model.embed(*tune[:3]), tune[3])
            if best is None or row["val_hr10"] > best[0]:
                best, stale = (row["val_hr10"], model.rows()), 0
            else:
                stale += 1
        model.history.append(row)
        if tune is not None and stale > how.patience:
            break
    if best is not None:
        model = Model.of_rows(model.header(), best[1])
    return model
