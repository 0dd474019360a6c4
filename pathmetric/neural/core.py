"""Cells, memory, encoder, loss and their gradients."""

from __future__ import annotations

from dataclasses import asdict, dataclass, replace

import numpy as np

#: Gates in the order of the stacked parameters.
GATES = {"lstm": 3, "gru": 2, "rnn": 0}


@dataclass(frozen=True)
class ModelSpec:
    """``cell``: lstm, gru or rnn; ``memory``: read and write the grid memory (lstm only has the full form)."""

    d: int = 32
    w: int = 2
    cell: str = "lstm"
    memory: bool = True
    attend: str = "all"
    write_gate: str = "double"

    def with_(self, **changes) -> ModelSpec:
        return replace(self, **changes)


@dataclass(frozen=True)
class TrainSpec:
    """Training parameters; ``loss`` is ranked or mse, ``sampler`` weighted or uniform; ``first``: only so many seeds of the pool."""

    draws: int = 10
    batch: int = 20
    epochs: int = 20
    rate: float = 1e-3
    alpha: float | None = None
    norm: str = "row"
    sampler: str = "weighted"
    loss: str = "ranked"
    rank_weights: str = "reciprocal"
    patience: int = 3
    seed: int = 0
    memory_scope: str = "step"
    reset_each_epoch: bool = False
    first: int | None = None

    def with_(self, **changes) -> TrainSpec:
        return replace(self, **changes)


def sigmoid(x):
    return 0.5 * (1 + np.tanh(0.5 * x))


#: Grids of at most so many cells look written cells up in a table (16 MB) that is made on first use and never sent.
TABLE_CELLS = 1 << 22


class GridMemory:
    """One vector a cell, zero until written; cells beyond the border read as zero.

    Only written cells are held, sorted by number: one stray point that stretches the grid costs nothing.
    """

    def __init__(self, cols: int, rows: int, d: int):
        self.cols, self.rows, self.d = cols, rows, d
        self.key = np.zeros(0, np.int64)  # written cells, sorted
        self.place = np.zeros(0, np.int64)  # their rows of v; row 0 stands for all others
        self.v = np.zeros((1, d))
        self.table = None

    def __getstate__(self):
        return self.__dict__ | {"table": None}

    def _slots(self, at: np.ndarray) -> np.ndarray:
        if self.cols * self.rows <= TABLE_CELLS:
            if self.table is None:
                self.table = np.zeros(self.cols * self.rows, np.int32)
                self.table[self.key] = self.place
            return self.table[at]
        if not len(self.key):
            return np.zeros(at.shape, np.int64)
        k = np.minimum(np.searchsorted(self.key, at), len(self.key) - 1)
        return np.where(self.key[k] == at, self.place[k], 0)

    def window(self, cx, cy, w: int) -> tuple[np.ndarray, np.ndarray]:
        """Vectors of the (2w+1)^2 cells around each cell, and which of them were written."""
        step = np.arange(-w, w + 1)
        x = (cx[:, None, None] + step[:, None]).repeat(2 * w + 1, 2).reshape(len(cx), -1)
        y = (cy[:, None, None] + step[None, :]).repeat(2 * w + 1, 1).reshape(len(cx), -1)
        inside = (x >= 0) & (x < self.cols) & (y >= 0) & (y < self.rows)
        slot = np.where(inside, self._slots(np.where(inside, x * self.rows + y, 0)), 0)
        return self.v[slot], slot > 0

    def write(self, cx, cy, rate, state) -> None:
        """Blend states into cells; of rows that meet in a cell the later one blends with what the earlier left."""
        at = cx * self.rows + cy
        self._open(np.unique(at[self._slots(at) == 0]))
        slot = self._slots(at)
        order = np.argsort(slot, kind="stable")
        place = np.arange(len(slot)) - np.searchsorted(slot[order], slot[order])
        for k in range(int(place.max(initial=-1)) + 1):  # the k-th row of each cell together
            rows = order[place == k]
            s = slot[rows]
            self.v[s] = rate[rows] * state[rows] + (1 - rate[rows]) * self.v[s]

    def _open(self, fresh: np.ndarray) -> None:
        if not len(fresh):
            return
        place = len(self.v) + np.arange(len(fresh))
        at = np.searchsorted(self.key, fresh)
        self.key, self.place = np.insert(self.key, at, fresh), np.insert(self.place, at, place)
        self.v = np.concatenate([self.v, np.zeros((len(fresh), self.d))])
        if self.table is not None:
            self.table[fresh] = place

    def cells(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return self.key // self.rows, self.key % self.rows, self.v[self.place]

    @classmethod
    def of_cells(cls, cols, rows, cx, cy, v) -> GridMemory:
        m = cls(cols, rows, v.shape[1])
        at = cx * rows + cy
        order = np.argsort(at, kind="stable")
        m.key, m.place = at[order].astype(np.int64), 1 + order
        m.v = np.concatenate([np.zeros((1, v.shape[1])), v])
        return m


def init_params(spec: ModelSpec, seed: int = 0) -> dict[str, np.ndarray]:
    rng, d, bound = np.random.default_rng(seed), spec.d, 1 / np.sqrt(spec.d)
    gates = GATES[spec.cell] + (1 if spec.memory else 0)
    shapes = {"Wg": (2, gates * d), "Ug": (d, gates * d), "bg": (gates * d,)} if gates else {}
    shapes |= {"Wc": (2, d), "Uc": (d, d), "bc": (d,)}
    if spec.memory:
        shapes |= {"Wr": (2 * d, d), "br": (d,)}
    return {k: rng.uniform(-bound, bound, s) for k, s in shapes.items()}


@dataclass
class Batch:
    """Paths padded to the longest, longest first: ``p`` (n, length, 2) scaled, ``cx, cy`` cells, lengths."""

    p: np.ndarray
    cx: np.ndarray
    cy: np.ndarray
    n: np.ndarray
    order: np.ndarray


def make_batch(x, y, off, rows, scale, grid) -> Batch:
    """Scaled points and cells of some rows of flat coordinates."""
    n = np.diff(off)[rows]
    order = np.argsort(-n, kind="stable")
    rows, n = rows[order], n[order]
    width = int(n.max(initial=1))
    at = off[rows][:, None] + np.minimum(np.arange(width), np.maximum(n - 1, 0)[:, None])
    px, py = x[at], y[at]
    cx, cy = grid.locate(px, py)
    p = np.stack([(px - scale[0]) / scale[2], (py - scale[1]) / scale[3]], 2)
    return Batch(p, cx, cy, n, order)


def forward(spec: ModelSpec, par: dict, batch: Batch, memory: GridMemory | None, write: bool = False, keep: bool = False, scope: str = "step", start=None):
    """Last hidden state of each path (in the caller's order), and what the backward pass needs.

    ``start`` (hidden state, cell state) continues paths of one batch; the cell states then come last.
    """
    d, count = spec.d, len(batch.n)
    h, c = (np.zeros((count, d)), np.zeros((count, d))) if start is None else (start[0][batch.order], start[1][batch.order])
    trace, pending = [], []
    for t in range(batch.p.shape[1]):
        live = int(np.searchsorted(-batch.n, -t, "left"))  # rows with more than t points
        if not live:
            break
        p, h0, c0 = batch.p[:live, t], h[:live], c[:live]
        step: dict = {"live": live, "p": p, "h0": h0, "c0": c0}
        read = None
        if spec.cell == "lstm":
            g = sigmoid(p @ par["Wg"] + h0 @ par["Ug"] + par["bg"]).reshape(live, -1, d)
            cand = np.tanh(p @ par["Wc"] + h0 @ par["Uc"] + par["bc"])
            mid = g[:, 0] * c0 + g[:, 1] * cand
            state = mid
            if spec.memory:
                read = _read(spec, par, memory, batch.cx[:live, t], batch.cy[:live, t], mid, step)
                state = mid + g[:, 2] * read
            th = np.tanh(state)
            h1 = g[:, -1] * th
            step |= {"g": g, "cand": cand, "mid": mid, "th": th}
            rate = g[:, 2] if spec.memory else None
        elif spec.cell == "gru":
            z = sigmoid(p @ par["Wg"] + h0 @ par["Ug"] + par["bg"]).reshape(live, -1, d)
            cand = np.tanh(p @ par["Wc"] + (z[:, 1] * h0) @ par["Uc"] + par["bc"])
            mid = z[:, 0] * h0 + (1 - z[:, 0]) * cand
            state, h1, rate = mid, mid, None
            step |= {"g": z, "cand": cand, "mid": mid}
            if spec.memory:
                read = _read(spec, par, memory, batch.cx[:live, t], batch.cy[:live, t], mid, step)
                h1 = state = mid + z[:, 2] * read
                rate = z[:, 2]
        else:
            mid = np.tanh(p @ par["Wc"] + h0 @ par["Uc"] + par["bc"])
            state, h1, rate = mid, mid, None
            step |= {"mid": mid}
            if spec.memory:
                s = sigmoid(p @ par["Wg"] + h0 @ par["Ug"] + par["bg"]).reshape(live, -1, d)
                read = _read(spec, par, memory, batch.cx[:live, t], batch.cy[:live, t], mid, step)
                h1 = state = mid + s[:, 0] * read
                rate = s[:, 0]
                step |= {"g": s}
        if write and spec.memory:
            rate = sigmoid(rate) if spec.write_gate == "double" else rate
            # Rows in the caller's order: that, not the padding order, decides who writes last.
            slot = np.argsort(batch.order[:live], kind="stable")
            what = (batch.cx[:live, t][slot], batch.cy[:live, t][slot], rate[slot], state[slot])
            memory.write(*what) if scope == "step" else pending.append(what)
        h, c = h.copy(), c.copy()
        h[:live], c[:live] = h1, state
        if keep:
            step |= {"read": read, "state": state}
            trace.append(step)
    out = np.empty_like(h)
    out[batch.order] = h
    if start is not None:
        cell = np.empty_like(c)
        cell[batch.order] = c
        return out, trace, pending, cell
    return out, trace, pending


def _read(spec, par, memory, cx, cy, mid, step):
    """Attention of the intermediate state over the window, mixed back through a dense layer."""
    window, written = memory.window(cx, cy, spec.w)
    score = np.einsum("bkd,bd->bk", window, mid)
    if spec.attend == "written":
        score = np.where(written, score, -np.inf)
        score = np.where(written.any(1, keepdims=True), score, 0.0)
    e = np.exp(score - score.max(1, keepdims=True))
    a = e / e.sum(1, keepdims=True)
    blend = np.einsum("bk,bkd->bd", a, window)
    both = np.concatenate([mid, blend], 1)
    read = np.tanh(both @ par["Wr"] + par["br"])
    step |= {"window": window, "a": a, "both": both}
    return read


def read_memory(spec: ModelSpec, par: dict, memory: GridMemory, cx, cy, mid) -> tuple[np.ndarray, np.ndarray]:
    """One read of the memory: the attended blend of the window around each cell, and what the reader makes of it."""
    step: dict = {}
    out = _read(spec, par, memory, cx, cy, mid, step)
    return step["both"][:, spec.d :], out


def backward(spec: ModelSpec, par: dict, batch: Batch, trace: list, d_out: np.ndarray) -> dict[str, np.ndarray]:
    """Gradient of the parameters for a gradient of the embeddings; memory contents are constants."""
    grad = {k: np.zeros_like(v) for k, v in par.items()}
    d, count = spec.d, len(batch.n)
    dh, dc = np.zeros((count, d)), np.zeros((count, d))
    given = d_out[batch.order]
    seen = 0
    for t in range(len(trace) - 1, -1, -1):
        s = trace[t]
        n = s["live"]
        dh[seen:n] += given[seen:n]  # rows whose last point is here
        seen = max(seen, n)
        dh1, dc1 = dh[:n], dc[:n]
        p, h0, c0 = s["p"], s["h0"], s["c0"]
        if spec.cell == "lstm":
            g, cand, th = s["g"], s["cand"], s["th"]
            dg = np.zeros_like(g)
            dg[:, -1] = dh1 * th
            dstate = dc1 + dh1 * g[:, -1] * (1 - th * th)
            dmid = dstate
            if spec.memory:
                dg[:, 2] = dstate * s["read"]
                dmid = dstate + _read_back(par, grad, s, dstate * g[:, 2])
            dg[:, 0], dg[:, 1] = dmid * c0, dmid * cand
            dz = dmid * g[:, 1] * (1 - cand * cand)
            dcand_h = _affine_back(par, grad, "c", p, h0, dz)
            dpre = (dg * g * (1 - g)).reshape(n, -1)
            dh[:n] = dcand_h + _affine_back(par, grad, "g", p, h0, dpre)
            dc[:n] = dmid * g[:, 0]
        elif spec.cell == "gru":
            g, cand = s["g"], s["cand"]
            dg = np.zeros_like(g)
            dmid = dh1
            if spec.memory:
                dg[:, 2] = dh1 * s["read"]
                dmid = dh1 + _read_back(par, grad, s, dh1 * g[:, 2])
            dg[:, 0] = dmid * (h0 - cand)
            dz = dmid * (1 - g[:, 0]) * (1 - cand * cand)
            back = _affine_back(par, grad, "c", p, g[:, 1] * h0, dz)
            dg[:, 1] = back * h0
            dpre = (dg * g * (1 - g)).reshape(n, -1)
            dh[:n] = dmid * g[:, 0] + back * g[:, 1] + _affine_back(par, grad, "g", p, h0, dpre)
        else:
            dmid, extra = dh1, 0.0
            if spec.memory:
                g = s["g"]
                dg = (dh1 * s["read"])[:, None] * g * (1 - g)
                extra = _affine_back(par, grad, "g", p, h0, dg.reshape(n, -1))
                dmid = dh1 + _read_back(par, grad, s, dh1 * g[:, 0])
            dh[:n] = _affine_back(par, grad, "c", p, h0, dmid * (1 - s["mid"] ** 2)) + extra
    return grad


def _affine_back(par, grad, name, p, h, dz):
    grad["W" + name] += p.T @ dz
    grad["U" + name] += h.T @ dz
    grad["b" + name] += dz.sum(0)
    return dz @ par["U" + name].T


def _read_back(par, grad, s, dread):
    """Gradient that reaches the intermediate state through the reader."""
    dz = dread * (1 - s["read"] ** 2)
    grad["Wr"] += s["both"].T @ dz
    grad["br"] += dz.sum(0)
    dboth = dz @ par["Wr"].T
    d = dboth.shape[1] // 2
    da = np.einsum("bkd,bd->bk", s["window"], dboth[:, d:])
    a = s["a"]
    dscore = a * (da - (a * da).sum(1, keepdims=True))
    return dboth[:, :d] + np.einsum("bk,bkd->bd", dscore, s["window"])


def pair_loss(e: np.ndarray, a, j, sim, r, kind, loss: str = "ranked"):
    """Losses of pairs of embedding rows, and the gradient of the embeddings.

    ``ranked``: weighted squares for similar pairs (kind 0), squares of the excess alone for dissimilar
    ones (kind 1).  ``mse``: plain weighted squares.  Returns (similar, dissimilar, gradient).
    """
    diff = e[a] - e[j]
    dist = np.sqrt((diff**2).sum(1) + 1e-12)
    g = np.exp(-dist)
    gap = g - sim
    if loss == "ranked":
        gap = np.where(kind == 1, np.maximum(gap, 0.0), gap)
    each = r * gap * gap
    d_dist = 2 * r * gap * -g
    d_diff = (d_dist / dist)[:, None] * diff
    grad = np.zeros_like(e)
    np.add.at(grad, a, d_diff)
    np.add.at(grad, j, -d_diff)
    return each[kind == 0].sum(), each[kind == 1].sum(), grad


class Adam:
    def __init__(self, par: dict, rate: float = 1e-3, b1: float = 0.9, b2: float = 0.999):
        self.rate, self.b1, self.b2, self.t = rate, b1, b2, 0
        self.m = {k: np.zeros_like(v) for k, v in par.items()}
        self.v = {k: np.zeros_like(v) for k, v in par.items()}

    def step(self, par: dict, grad: dict) -> None:
        self.t += 1
        for k, g in grad.items():
            self.m[k] += (1 - self.b1) * (g - self.m[k])
            self.v[k] += (1 - self.b2) * (g * g - self.v[k])
            up = self.m[k] / (1 - self.b1**self.t)
            par[k] -= self.rate * up / (np.sqrt(self.v[k] / (1 - self.b2**self.t)) + 1e-8)


def spec_dict(spec) -> dict:
    return asdict(spec)
