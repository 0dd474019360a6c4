"""Exact measures for many pairs at once: numpy over padded batches, one anti-diagonal a step."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa

#: Table cells of a batch; bounds the temporaries of a kernel.
CELL_BUDGET = 1 << 21
#: Pairs whose diagonals are filled together.
PAIRS_IN_CACHE = 1024
#: Cells that are filled together where no diagonals are, and the fewest pairs for which that pays.
CELLS_IN_CACHE, PAIRS_AT_LEAST = 1 << 15, 32


@dataclass
class Paths:
    """Paths of one batch: flat coordinates and offsets."""

    x: np.ndarray
    y: np.ndarray
    off: np.ndarray

    @classmethod
    def from_arrow(cls, column) -> Paths:
        """From a ``list<struct<x, y>>`` column; null paths read as empty."""
        arr = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
        lengths = arr.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
        flat = arr.flatten()
        return cls(
            flat.field("x").to_numpy(zero_copy_only=False),
            flat.field("y").to_numpy(zero_copy_only=False),
            np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64),
        )

    @classmethod
    def from_lists(cls, paths) -> Paths:
        size = [len(p) for p in paths]
        flat = np.array([q for p in paths for q in p], float).reshape(-1, 2)
        return cls(flat[:, 0], flat[:, 1], np.concatenate([[0], np.cumsum(size)]).astype(np.int64))

    def __len__(self) -> int:
        return len(self.off) - 1

    @property
    def n(self) -> np.ndarray:
        return np.diff(self.off)

    def some(self, rows: np.ndarray) -> Paths:
        n = self.n[rows]
        at = np.repeat(self.off[rows] - np.cumsum(n) + n, n) + np.arange(n.sum())
        return Paths(self.x[at], self.y[at], np.concatenate([[0], np.cumsum(n)]))

    def padded(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Coordinates of ``rows`` as matrices (padded with the last point) and their lengths."""
        n = self.n[rows]
        width = max(1, int(n.max(initial=1)))
        at = self.off[rows][:, None] + np.minimum(np.arange(width), np.maximum(n - 1, 0)[:, None])
        at = np.minimum(at, max(0, len(self.x) - 1))
        if not len(self.x):
            zero = np.zeros((len(rows), width))
            return zero, zero, n
        return self.x[at], self.y[at], n


def _gap(dx, dy):
    return np.sqrt(dx * dx + dy * dy)


def _diagonals(ax, ay, na, bx, by, nb, inner, first_col, first_row):
    """Fill the table of all pairs, one anti-diagonal a step; only three diagonals are held.

    Points run along the first axis and pairs along the second, a few at a time: a diagonal's points are slices (the
    second path's backwards) and stay in the processor's cache.
    """
    out = np.zeros(len(ax))
    for at in range(0, len(ax), PAIRS_IN_CACHE):
        part = slice(at, at + PAIRS_IN_CACHE)
        turned = (np.ascontiguousarray(v[part].T) for v in (ax, ay, bx[:, ::-1], by[:, ::-1], first_col, first_row))
        out[part] = _some_diagonals(*turned, na[part], nb[part], inner, part)
    return out


def _some_diagonals(ax, ay, bx, by, first_col, first_row, na, nb, inner, part):
    (n, pairs), m = ax.shape, len(bx)
    out, end = np.zeros(pairs), na + nb
    ends = set(end.tolist())
    now, last, before = (np.full((n + 1, pairs), np.inf) for _ in range(3))
    last[0] = 0.0
    for k in range(1, n + m + 1):
        # What an older diagonal left outside ``lo - 1 .. hi`` is not read again, but for the two edges.
        if k <= m:
            now[0] = first_row[k]
        else:
            now[k - m - 1] = np.inf
        if k <= n:
            now[k] = first_col[k]
        lo, hi = max(1, k - m), min(n, k - 1)
        if lo <= hi:
            i, back = slice(lo - 1, hi), slice(m - k + lo, m - k + hi + 1)
            rho = _gap(ax[i] - bx[back], ay[i] - by[back])
            now[lo : hi + 1] = inner(rho, last[lo - 1 : hi], last[lo : hi + 1], before[lo - 1 : hi], i, back, part)
        if k in ends:
            done = np.flatnonzero(end == k)
            out[done] = now[na[done], done]
        before, last, now = last, now, before
    return out


def _infinite(width: int, pairs: int) -> np.ndarray:
    edge = np.full((pairs, width + 1), np.inf)
    edge[:, 0] = 0.0
    return edge


def dtw(ax, ay, na, bx, by, nb, band: int | None = None):
    """Cheapest monotone alignment: sum of the distances of aligned points (``band``: most index gap)."""

    def inner(rho, up, left, diag, i, back, part):
        cost = rho + np.minimum(np.minimum(up, left), diag)
        if band is None:
            return cost
        far = np.abs(np.arange(i.start, i.stop) - (bx.shape[1] - 1 - np.arange(back.start, back.stop))) > band
        return np.where(far[:, None], np.inf, cost)

    out = _diagonals(ax, ay, na, bx, by, nb, inner, _infinite(ax.shape[1], len(ax)), _infinite(bx.shape[1], len(ax)))
    return np.where((na == 0) | (nb == 0), np.nan, out)


def frechet(ax, ay, na, bx, by, nb):
    """Discrete Fréchet: the alignment whose largest step is smallest."""

    def inner(rho, up, left, diag, i, back, part):
        return np.maximum(rho, np.minimum(np.minimum(up, left), diag))

    out = _diagonals(ax, ay, na, bx, by, nb, inner, _infinite(ax.shape[1], len(ax)), _infinite(bx.shape[1], len(ax)))
    return np.where((na == 0) | (nb == 0), np.nan, out)


def erp(ax, ay, na, bx, by, nb, gap: tuple[float, float] = (0.0, 0.0)):
    """Edit distance whose gaps cost the distance to a fixed point."""
    ga, gb = _gap(ax - gap[0], ay - gap[1]), _gap(bx - gap[0], by - gap[1])
    edge = lambda g: np.concatenate([np.zeros((len(g), 1)), np.cumsum(g, 1)], 1)
    a_gaps, b_gaps = np.ascontiguousarray(ga.T), np.ascontiguousarray(gb[:, ::-1].T)

    def inner(rho, up, left, diag, i, back, part):
        return np.minimum(np.minimum(diag + rho, up + a_gaps[i, part]), left + b_gaps[back, part])

    out = _diagonals(ax, ay, na, bx, by, nb, inner, edge(ga), edge(gb))
    return np.where((na == 0) & (nb == 0), 0.0, out)


def hausdorff(ax, ay, na, bx, by, nb, directed: bool = False):
    """Largest distance from a point to the nearest one of the other path; ``directed``: from the first only."""
    if len(ax) < PAIRS_AT_LEAST:
        sq = (ax[:, :, None] - bx[:, None, :]) ** 2 + (ay[:, :, None] - by[:, None, :]) ** 2
        out = sq.min(2).max(1)
        return np.where((na == 0) | (nb == 0), np.nan, np.sqrt(out if directed else np.maximum(out, sq.min(1).max(1))))
    out = np.zeros(len(ax))
    step = max(PAIRS_AT_LEAST, CELLS_IN_CACHE // max(1, bx.shape[1]))
    for at in range(0, len(ax), step):
        x, y, u, v = (np.ascontiguousarray(w[at : at + step].T) for w in (ax, ay, bx, by))
        far, near = np.zeros(x.shape[1]), np.full(u.shape, np.inf)
        # Padding repeats the last point, which changes no minimum and no maximum.
        for i in range(len(x)):
            sq, dy = x[i] - u, y[i] - v
            sq *= sq
            dy *= dy
            sq += dy
            np.maximum(far, sq.min(0), out=far)
            if not directed:
                np.minimum(near, sq, out=near)
        out[at : at + step] = far if directed else np.maximum(far, near.max(0))
    return np.where((na == 0) | (nb == 0), np.nan, np.sqrt(out))


# Lower bounds from a few numbers of each path; summaries are rows of ``summaries``.
SUMMARY = ("x_first", "y_first", "x_last", "y_last", "xmin", "xmax", "ymin", "ymax", "gap_cost", "n", "x_gaps", "y_gaps")


def summaries(paths: Paths, gap: tuple[float, float] = (0.0, 0.0)) -> np.ndarray:
    """End points, box, total gap cost, length and summed gaps of each path."""
    out = np.zeros((len(paths), len(SUMMARY)))
    full = np.flatnonzero(paths.n > 0)
    if len(full):
        a, b = paths.off[:-1][full], paths.off[1:][full] - 1
        cost = _gap(paths.x - gap[0], paths.y - gap[1])
        out[full] = np.stack(
            [
                paths.x[a], paths.y[a], paths.x[b], paths.y[b],
                np.minimum.reduceat(paths.x, a), np.maximum.reduceat(paths.x, a),
                np.minimum.reduceat(paths.y, a), np.maximum.reduceat(paths.y, a),
                np.add.reduceat(cost, a), paths.n[full],
                np.add.reduceat(paths.x - gap[0], a), np.add.reduceat(paths.y - gap[1], a),
            ],
            1,
        )
    return out


def box_bound(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Gap between the boxes."""
    dx = np.maximum(0, np.maximum(p[..., 4] - q[..., 5], q[..., 4] - p[..., 5]))
    dy = np.maximum(0, np.maximum(p[..., 6] - q[..., 7], q[..., 6] - p[..., 7]))
    return _gap(dx, dy)


def sides_bound(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Largest difference of a side of the boxes: the outermost point of one path is that far from the other's box."""
    out = np.abs(p[..., 4] - q[..., 4])
    for side in (5, 6, 7):
        np.maximum(out, np.abs(p[..., side] - q[..., side]), out=out)
    return out


def _ends(p, q):
    return _gap(p[..., 0] - q[..., 0], p[..., 1] - q[..., 1]), _gap(p[..., 2] - q[..., 2], p[..., 3] - q[..., 3])


def ends_max_bound(p, q):
    return np.maximum(*_ends(p, q))


def steps_bound(p, q):
    """Both ends, and between them as many steps as the longer path needs, each at least the gap between the boxes."""
    first, last = _ends(p, q)
    longer = np.maximum(p[..., 9], q[..., 9])
    return np.where(longer == 1, first, first + last + np.maximum(longer - 2, 0) * box_bound(p, q))


def gap_cost_bound(p, q):
    return np.abs(p[..., 8] - q[..., 8])


def gap_sum_bound(p, q):
    """No edit changes the sum of a path's vectors from the gap by more than it costs; less what rounding may add."""
    return np.maximum(0, _gap(p[..., 10] - q[..., 10], p[..., 11] - q[..., 11]) - 1e-12 * (p[..., 8] + q[..., 8]))


@dataclass(frozen=True)
class Measure:
    """A symmetric measure: its kernel, whether it is a metric, lower bounds from summaries."""

    name: str
    kernel: Callable
    metric: bool
    bounds: tuple[Callable, ...] = ()
    options: dict = field(default_factory=dict, compare=False)

    def with_options(self, **options) -> Measure:
        bounds = tuple(b for b in self.bounds if not (options.get("directed") and b is sides_bound))  # holds both ways only
        return Measure(self.name, self.kernel, self.metric, bounds, self.options | options)

    def lower_bound(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Largest of the bounds, never above the measure."""
        out = np.zeros(np.broadcast_shapes(p.shape[:-1], q.shape[:-1]))
        for bound in self.bounds:
            out = np.maximum(out, bound(p, q))
        return out * (1 - 1e-12)  # rounding of sums must not push a bound over the measure

    def block_bound(self, p: tuple[np.ndarray, np.ndarray], q: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
        """Below ``lower_bound`` of all paths of two blocks, for blocks given by the least and the largest summaries of their paths; 0 where none is known."""
        sides, sums = sides_bound in self.bounds, gap_sum_bound in self.bounds
        out = np.zeros((len(p[0]), len(q[0])))
        for c in (4, 5, 6, 7) if sides else (10, 11) if sums else ():
            out = np.maximum(out, np.maximum(p[0][:, None, c] - q[1][None, :, c], q[0][None, :, c] - p[1][:, None, c]))
        if sums and not sides:
            out = np.maximum(0, out - 1e-12 * (p[1][:, None, 8] + q[1][None, :, 8]))
        return out * (1 - 2e-12)


MEASURES: dict[str, Measure] = {}


def register_measure(name: str, kernel: Callable, metric: bool, bounds: tuple[Callable, ...] = ()) -> Measure:
    """Make any symmetric measure usable by name."""
    MEASURES[name] = Measure(name, kernel, metric, tuple(bounds))
    return MEASURES[name]


register_measure("dtw", dtw, False, (steps_bound, sides_bound))
register_measure("hausdorff", hausdorff, True, (box_bound, sides_bound))
register_measure("frechet", frechet, True, (ends_max_bound, sides_bound))
register_measure("erp", erp, True, (gap_cost_bound, gap_sum_bound))


def measure(which: str | Measure, **options) -> Measure:
    found = which if isinstance(which, Measure) else MEASURES[which]
    return found.with_options(**options) if options else found


def pair_distances(m: Measure, a: Paths, i: np.ndarray, b: Paths, j: np.ndarray) -> np.ndarray:
    """Distances of pairs (a[i], b[j]); pairs of like size share a batch, whose cells are bounded."""
    out = np.zeros(len(i))
    na, nb = a.n[i], b.n[j]
    order = np.lexsort((nb, na))
    at = 0
    while at < len(order):
        # The longest path of a batch pads the others: it grows while its table stays in the budget.
        step = max(1, CELL_BUDGET // max(1, int(na[order[at]] + 1) * int(nb[order[at]] + 1)))
        part = order[at : at + step]
        while len(part) > 1 and len(part) * (na[part].max() + 1) * (nb[part].max() + 1) > 2 * CELL_BUDGET:
            part = part[: len(part) // 2]
        ax, ay, n = a.padded(i[part])
        bx, by, k = b.padded(j[part])
        out[part] = m.kernel(ax, ay, n, bx, by, k, **m.options)
        at += len(part)
    return out


# All pairs of a block in single precision, with a bound on what that may lose.


#: Paths whose tables are filled together in single precision, and cells that are held of them at once.
ROUGH_PATHS, ROUGH_CELLS = 2048, 1 << 16
#: Shapes of tables whose cuts are held.
SHAPES = 64
#: Half a unit in the last place of single precision, relative.
_HALF_UNIT = 2.0**-24


class Turned:
    """Paths of a block for ``rough``: by length, points along the first axis, in parts that fit the processor's cache."""

    def __init__(self, paths: Paths, gap: tuple[float, float]):
        self.size, self.odd, self.reach = len(paths), _odd(paths), _reach(paths)
        order = np.flatnonzero(~self.odd)
        order = order[np.argsort(paths.n[order], kind="stable")]
        self.parts, at = [], 0
        while at < len(order):
            rows = order[at : at + ROUGH_PATHS]
            while len(rows) > 1 and len(rows) * paths.n[rows[-1]] > ROUGH_CELLS:
                rows = rows[: len(rows) // 2]
            at += len(rows)
            x, y, n = paths.padded(rows)
            gaps = _gap(x - gap[0], y - gap[1])
            edge = np.concatenate([np.zeros((len(rows), 1)), np.cumsum(gaps, 1)], 1)
            # The last point first: a diagonal then runs the same way through both paths.
            x, y, gaps = (np.ascontiguousarray(v[:, ::-1].T, dtype=np.float32) for v in (x, y, gaps))
            self.parts.append((rows, x, y, n, gaps, np.ascontiguousarray(edge.T, dtype=np.float32)))


def _odd(paths: Paths) -> np.ndarray:
    """Paths that are not measured in single precision: empty ones, and those with coordinates that are not finite or very large."""
    bad = ~((np.abs(paths.x) < 1e15) & (np.abs(paths.y) < 1e15))
    return (paths.n == 0) | (np.diff(np.concatenate([[0], np.cumsum(bad)])[paths.off]) > 0)


def _reach(paths: Paths) -> float:
    """Largest coordinate of the paths that are not odd."""
    row = np.repeat(_odd(paths), paths.n)
    return max(np.abs(v[~row]).max(initial=0.0) for v in (paths.x, paths.y))


def has_rough(m: Measure) -> bool:
    return (m.kernel in (dtw, frechet) and not m.options) or (m.kernel is hausdorff and set(m.options) <= {"directed"}) or (m.kernel is erp and set(m.options) <= {"gap"})


def rough(m: Measure, a: Paths, rows: np.ndarray, b: Turned) -> tuple[np.ndarray, np.ndarray]:
    """Two tables over ``rows`` of ``a`` and all paths of ``b`` that hold the distance between them: every pair is measured, in single precision.

    A step is off by its coordinates' rounding and a few units of its own; least and largest steps by no more, sums by as many
    as they have terms.  Pairs with an odd path get minus and plus infinity.
    """
    sums, gap = m.kernel in (dtw, erp), m.options.get("gap", (0.0, 0.0))
    d = np.full((len(rows), b.size), np.nan, np.float32)
    terms = np.ones((len(rows), b.size), np.float32)
    n_all, some = a.n[rows], a.some(rows)
    odd, gaps = _odd(some), _gap(some.x - gap[0], some.y - gap[1])
    most = max([int(n_all.max(initial=0)), *(len(part[1]) for part in b.parts)]) + 1
    room = Room(max(ROUGH_CELLS, most))
    for r in np.flatnonzero(~odd):
        own = slice(some.off[r], some.off[r + 1])
        ax, ay = (v[own, None].astype(np.float32) for v in (some.x, some.y))
        for cols, x, y, n, b_gaps, b_edge in b.parts:
            high = max(len(ax), len(x)) + 1
            for c in range(0, len(cols), step := max(1, ROUGH_CELLS // high)):
                c = slice(c, min(c + step, len(cols)))
                if m.kernel is hausdorff:
                    d[r, cols[c]] = _rough_hausdorff(ax, ay, x[:, c], y[:, c], m.options.get("directed", False), [v[: high * (c.stop - c.start)].reshape(high, -1) for v in room.flat])
                else:
                    d[r, cols[c]] = _rough_diagonals(m.kernel, ax, ay, gaps[own], x[:, c], y[:, c], n[c], b_gaps[:, c], b_edge[:, c], room)
            if sums:
                terms[r, cols] = n_all[r] + n
    reach = max(b.reach, _reach(some), *(abs(g) for g in gap))
    d, terms = d.astype(np.float64), terms.astype(np.float64)
    off = _HALF_UNIT * ((2 * terms + 16) * d + 8 * terms * reach) + 1e-15 * terms
    low, high = d - off, d + off
    wild = ~np.isfinite(off)
    low[wild], high[wild] = -np.inf, np.inf
    return low, high


def _rough_hausdorff(ax, ay, x, y, directed, spare):
    sq, dy, near = (v[: len(x)] for v in spare[:3])
    near.fill(np.inf)
    far = np.zeros(x.shape[1], np.float32)
    for i in range(len(ax)):
        np.subtract(x, ax[i], out=sq)
        np.multiply(sq, sq, out=sq)
        np.subtract(y, ay[i], out=dy)
        np.multiply(dy, dy, out=dy)
        np.add(sq, dy, out=sq)
        np.maximum(far, sq.min(0), out=far)
        if not directed:
            np.minimum(near, sq, out=near)
    return np.sqrt(far if directed else np.maximum(far, near.max(0)))


class Room:
    """Space for the diagonals of one path against many.  The pieces that a diagonal takes are cut once a shape, not once a path."""

    def __init__(self, cells: int):
        self.flat, self.cuts = [np.empty(cells, np.float32) for _ in range(5)], {}
        self.own = [np.empty(cells, np.float32) for _ in range(3)]

    def cut(self, n: int, m: int, pairs: int):
        """The five tables, the first path's points spread over all pairs, and for each diagonal its cells and what they come from."""
        if (n, m, pairs) in self.cuts:
            return self.cuts[n, m, pairs]
        rho, tmp, *turn = [v[: (max(n, m) + 1) * pairs].reshape(-1, pairs) for v in self.flat]
        own = [v[: n * pairs].reshape(n, pairs) for v in self.own]
        steps = []
        for k in range(1, n + m + 1):
            now, last, before = (turn[(k - t) % 3] for t in (0, 1, 2))
            lo, hi = max(1, k - m), min(n, k - 1)
            i, back = slice(lo - 1, hi), slice(m - k + lo, m - k + hi + 1)
            # Whole slices of contiguous tables: numpy goes through them as through one row.
            cells = (rho[: hi - lo + 1], tmp[: hi - lo + 1], now[lo : hi + 1], last[i], last[lo : hi + 1], before[i], *(v[i] for v in own))
            steps.append((now, back, cells if lo <= hi else None))
        if len(self.cuts) >= SHAPES:
            self.cuts.clear()
        self.cuts[n, m, pairs] = turn, own, steps
        return self.cuts[n, m, pairs]


def _rough_diagonals(kernel, ax, ay, a_gaps, x, y, nb, b_gaps, b_edge, room: Room):
    """As ``_some_diagonals``, of one path against many that are in order of length; Fréchet's steps are squared."""
    n, m, pairs = len(ax), len(x), x.shape[1]
    turn, own, steps = room.cut(n, m, pairs)
    gaps, over = kernel is erp, np.maximum if kernel is frechet else np.add
    # Neither path's start is met again but for the corner: row 0 and the rows not yet reached stay infinite.
    for v in turn:
        v[: n + 1].fill(np.inf)
    turn[0][0] = 0.0
    own[0][:], own[1][:] = ax, ay
    if gaps:
        own[2][:] = a_gaps[:, None]
        a_edge = np.concatenate([[0.0], np.cumsum(a_gaps)])
    out, ends = np.zeros(pairs, np.float32), np.searchsorted(nb, np.arange(1, m + 2)).tolist()
    for k, (now, back, cells) in enumerate(steps, 1):
        if gaps:
            if k <= m:
                now[0] = b_edge[k]
            if k <= n:
                now[k] = a_edge[k]
        elif k == 3:
            now[0] = np.inf
        if cells:
            r, t, cell, up, left, across, px, py, p_gap = cells
            np.subtract(x[back], px, out=r)
            np.multiply(r, r, out=r)
            np.subtract(y[back], py, out=t)
            np.multiply(t, t, out=t)
            np.add(r, t, out=r)
            if kernel is not frechet:
                np.sqrt(r, out=r)
            if gaps:
                np.add(r, across, out=r)
                np.add(up, p_gap, out=t)
                np.minimum(r, t, out=r)
                np.add(left, b_gaps[back], out=t)
                np.minimum(r, t, out=cell)
            else:
                np.minimum(up, left, out=t)
                np.minimum(t, across, out=t)
                over(r, t, out=cell)
        if k > n and ends[k - n - 1] < ends[k - n]:
            done = slice(ends[k - n - 1], ends[k - n])
            out[done] = now[n, done]
    return np.sqrt(out) if kernel is frechet else out


# Hausdorff's distances of two blocks of paths by fields: how far the cells of one block's points are from each path of the other.


#: Cells across a radius, and numbers of a field, at first; a field's cells grow until it fits.
FIELD_ACROSS, FIELD_SIZE = 8, 1 << 23
#: Points that are measured against paths at once.
POINTS_AT_ONCE = 1 << 18


class Field:
    """Distances of cells that hold the points of ``a`` to each path of ``b``; a point's own differs by no more than its ``reach`` from its cell's.

    A path's points of one cell stand together: ``points`` from ``start[g]`` to ``start[g + 1]`` for its groups ``g``, which begin at ``first[path]``.
    """

    def __init__(self, a: Paths, b: Paths, eps: float):
        x0, y0, across = _extent(a, b)
        size = max(min(eps, across) / FIELD_ACROSS, across / 2**30)
        while True:
            cx, cy = (np.floor((v - o) / size).astype(np.int64) for v, o in ((a.x, x0), (a.y, y0)))
            cells, at = np.unique((cx << 31) + cy, return_inverse=True)
            if len(cells) <= max(1, FIELD_SIZE // len(b)):
                break
            size *= 2
        x, y = ((v + 0.5) * size for v in (cells >> 31, cells & (1 << 31) - 1))
        slip = 2e-6 * (across + size)  # of single precision
        reach = (_gap(a.x - x0 - x[at], a.y - y0 - y[at]) * (1 + 1e-6) + slip).astype(np.float32)
        row = np.repeat(np.arange(len(a)), a.n)
        self.points = np.lexsort((at, row))
        at, row, self.reach = at[self.points], row[self.points], reach[self.points]
        cut = np.flatnonzero((np.diff(at, prepend=-1) != 0) | (np.diff(row, prepend=-1) != 0))
        self.start, self.first = np.append(cut, len(at)), np.searchsorted(row[cut], np.arange(len(a) + 1))
        self.cell, self.least, self.most = at[cut], np.minimum.reduceat(self.reach, cut)[:, None], np.maximum.reduceat(self.reach, cut)[:, None]
        x, y, bx, by = ((v / across).astype(np.float32) for v in (x, y, b.x - x0, b.y - y0))
        near = np.empty((len(b), len(cells)), np.float32)
        for k in range(len(b)):
            near[k] = _nearest(bx[b.off[k] : b.off[k + 1]], by[b.off[k] : b.off[k + 1]], x, y)
        self.far = np.ascontiguousarray(np.sqrt(near).T) * np.float32(across)

    def low(self, r: int, cols: slice) -> np.ndarray:
        """No more than the farthest point of path ``r`` of ``a`` is from each path."""
        own = slice(self.first[r], self.first[r + 1])
        f = np.take(self.far, self.cell[own], 0)[:, cols]
        f -= self.least[own]
        return f.max(0)

    def may_be(self, r: int, cols: slice, least: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Points of path ``r`` of ``a``, and paths, that may be ``least`` apart or more."""
        own = slice(self.first[r], self.first[r + 1])
        f = np.take(self.far, self.cell[own], 0)[:, cols]
        f += self.most[own]
        group, path = np.nonzero(f >= least)
        count = (self.start[own.start + 1 : own.stop + 1] - self.start[own])[group]
        k = np.repeat(self.start[own][group] - np.cumsum(count) + count, count) + np.arange(count.sum())
        group, path = np.repeat(group, count), np.repeat(path, count)
        ok = self.far[self.cell[own][group], path + cols.start] + self.reach[k] >= least[path]
        return self.points[k[ok]], path[ok] + cols.start


def _extent(a: Paths, b: Paths) -> tuple[float, float, float]:
    """Least coordinates of two blocks, and how far they reach from there."""
    x0, y0 = min(a.x.min(), b.x.min()), min(a.y.min(), b.y.min())
    return x0, y0, max(a.x.max() - x0, b.x.max() - x0, a.y.max() - y0, b.y.max() - y0)


def _nearest(ux, uy, x, y) -> np.ndarray:
    """Squared distance of each point ``x, y`` to the nearest of ``ux, uy``; a bounded number of pairs at once."""
    out = np.empty(len(x), x.dtype)
    step = max(1, CELLS_IN_CACHE // max(1, len(ux)))
    for k in range(0, len(x), step):
        sq, dy = ux[:, None] - x[k : k + step], uy[:, None] - y[k : k + step]
        sq *= sq
        dy *= dy
        sq += dy
        sq.min(0, out=out[k : k + step])
    return out


def hausdorff_within(a: Paths, b: Paths, wanted: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``i, j, d`` of the wanted pairs (a table) with a distance of ``eps`` at most; no path may be empty or have points that are not finite.

    Fields bound how far each point is from the other path.  Only points that may be the farthest of a pair are measured.
    """
    if not wanted.any():
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    if not 1e-30 < _extent(a, b)[2] < 1e30:  # beyond single precision
        i, j = np.nonzero(wanted)
        d = pair_distances(MEASURES["hausdorff"], a, i, b, j)
        return i[d <= eps], j[d <= eps], d[d <= eps]
    low = np.zeros(wanted.shape, np.float32)
    ways = [(a, b, Field(a, b, eps), low, wanted), (b, a, Field(b, a, eps), low.T, wanted.T)]
    for _, _, field, lower, want in ways:
        for r, cols in _spans(want):
            np.maximum(lower[r, cols], field.low(r, cols), out=lower[r, cols])
    wanted = wanted & (low <= eps)
    sq = np.zeros(wanted.shape)
    for (p, q, field, lower, _), want, table in zip(ways, (wanted, wanted.T), (sq, sq.T)):
        held, n = [], 0
        for r, cols in _spans(want):
            point, path = field.may_be(r, cols, np.where(want[r, cols], lower[r, cols], np.float32(np.inf)))
            held.append((np.full(len(point), r), point, path))
            n += len(point)
            if n >= POINTS_AT_ONCE:
                _farthest(p, q, held, table)
                held, n = [], 0
        _farthest(p, q, held, table)
    i, j = np.nonzero(wanted)
    d = np.sqrt(sq[i, j])
    keep = d <= eps
    return i[keep], j[keep], d[keep]


def _spans(want: np.ndarray):
    """Rows of a table that hold something, and from where to where."""
    for r in np.flatnonzero(want.any(1)).tolist():
        yield r, slice(int(want[r].argmax()), want.shape[1] - int(want[r, ::-1].argmax()))


def _farthest(p: Paths, q: Paths, held: list, table: np.ndarray) -> None:
    """Raises a table's squares by those of given points of ``p`` to the nearest points of given paths of ``q``."""
    if not held:
        return
    row, point, path = (np.concatenate(v) for v in zip(*held))
    order = np.argsort(path, kind="stable")
    row, point, path = row[order], point[order], path[order]
    cut = np.flatnonzero(np.diff(path, prepend=-1))
    near = np.empty(len(path))
    for s, e in zip(cut.tolist(), [*cut[1:].tolist(), len(path)]):
        own = slice(q.off[path[s]], q.off[path[s] + 1])
        near[s:e] = _nearest(q.x[own], q.y[own], p.x[point[s:e]], p.y[point[s:e]])
    # Points of a path stand together.
    cut = np.flatnonzero((np.diff(path, prepend=-1) != 0) | (np.diff(row, prepend=-1) != 0))
    if len(cut):
        most = np.maximum.reduceat(near, cut)
        table[row[cut], path[cut]] = np.maximum(table[row[cut], path[cut]], most)
