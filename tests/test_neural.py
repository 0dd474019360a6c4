import numpy as np
import pytest

from pathmetric.functions.kernels import Paths, measure, pair_distances
from pathmetric.neural.core import GridMemory, ModelSpec, TrainSpec, forward, init_params, make_batch, pair_loss, sigmoid
from pathmetric.neural.train import Model, batch_gradient, draw, hit_ratio, new_model, similarity_matrix, train
from pathmetric.operators.grid import GridSpec

GRID = GridSpec(-8, -8, 1.0, 16, 16)


def pool(n=24, seed=0, length=8):
    rng = np.random.default_rng(seed)
    size = rng.integers(3, length, n)
    off = np.concatenate([[0], np.cumsum(size)])
    x = np.concatenate([rng.normal(0, 3) + np.cumsum(rng.normal(0, 0.6, k)) for k in size])
    y = np.concatenate([rng.normal(0, 3) + np.cumsum(rng.normal(0, 0.6, k)) for k in size])
    p = Paths(x, y, off)
    i, j = (g.ravel() for g in np.meshgrid(np.arange(n), np.arange(n), indexing="ij"))
    return x, y, off, pair_distances(measure("hausdorff"), p, i, p, j).reshape(n, n)


def filled(d, seed=1):
    rng = np.random.default_rng(seed)
    cx, cy = np.meshgrid(np.arange(16), np.arange(16), indexing="ij")
    return GridMemory.of_cells(16, 16, cx.ravel()[::2], cy.ravel()[::2], rng.normal(size=(128, d)))


@pytest.mark.parametrize("cell", ["lstm", "gru", "rnn"])
@pytest.mark.parametrize("memory", [True, False])
@pytest.mark.parametrize("attend", ["all", "written"])
def test_gradients(cell, memory, attend):
    x, y, off, _ = pool(6)
    m = new_model(ModelSpec(4, 1, cell, memory, attend), GRID, x, y, 2)
    if memory:
        m.memory = filled(4)
    pairs = (np.array([0, 0, 1, 1]), np.array([1, 2, 3, 4]), np.array([0.5, 0.1, 0.2, 0.01]), np.array([0.7, 0.3, 0.6, 0.4]), np.array([0, 1, 0, 1]))
    loss = lambda: sum(batch_gradient(m, x, y, off, pairs, TrainSpec(), write=False)[:2])
    grad = batch_gradient(m, x, y, off, pairs, TrainSpec(), write=False)[2]
    rng = np.random.default_rng(3)
    for k, v in m.par.items():
        for _ in range(4):
            at = np.unravel_index(rng.integers(v.size), v.shape)
            v[at] += 1e-6
            up = loss()
            v[at] -= 2e-6
            down = loss()
            v[at] += 1e-6
            num = (up - down) / 2e-6
            assert abs(num - grad[k][at]) < 1e-5 * (1e-3 + abs(num) + abs(grad[k][at])), k


def test_gate_at_zero_is_a_plain_lstm():
    x, y, off, _ = pool(5)
    spec = ModelSpec(4, 1)
    par = init_params(spec)
    par["Wg"][:, 8:12] = par["Ug"][:, 8:12] = 0
    par["bg"][8:12] = -1e9
    plain = {k: v for k, v in par.items() if k not in ("Wr", "br")}
    for k in ("Wg", "Ug"):
        plain[k] = np.delete(par[k], np.s_[8:12], 1)
    plain["bg"] = np.delete(par["bg"], np.s_[8:12])
    b = make_batch(x, y, off, np.arange(5), (0, 0, 1, 1), GRID)
    a = forward(spec, par, b, filled(4))[0]
    assert np.allclose(a, forward(spec.with_(memory=False), plain, b, None)[0])


def test_memory_reads_and_writes():
    m = GridMemory(4, 4, 2)
    v, written = m.window(np.array([0]), np.array([0]), 1)
    assert v.shape == (1, 9, 2) and not v.any() and not written.any()
    m.write(np.array([1, 1]), np.array([1, 1]), np.full((2, 2), 0.5), np.array([[2.0, 0], [0, 4.0]]))
    assert np.allclose(m.window(np.array([1]), np.array([1]), 0)[0][0, 0], [0.5, 2.0])  # the later row blends with the earlier
    assert len(m.cells()[0]) == 1
    # Four written cells take all attention under 'written'; the weights sum to one.
    spec, par = ModelSpec(2, 1, attend="written"), init_params(ModelSpec(2, 1))
    full = GridMemory.of_cells(3, 3, np.array([0, 0, 1, 2]), np.array([0, 1, 1, 2]), np.eye(4, 2) + 1)
    b = make_batch(np.array([1.5]), np.array([1.5]), np.array([0, 1]), np.array([0]), (0, 0, 1, 1), GridSpec(0, 0, 1, 3, 3))
    trace = forward(spec, par, b, full, keep=True)[1]
    a = trace[0]["a"][0]
    assert abs(a.sum() - 1) < 1e-12 and (a > 0).sum() == 4
    # Printed write rate: a sigmoid of a sigmoid stays in (0.5, 0.731).
    rate = sigmoid(sigmoid(np.linspace(-30, 30, 50)))
    assert rate.min() >= 0.5 and rate.max() < 0.7311


def test_frozen_memory_makes_embedding_independent_of_batches():
    x, y, off, _ = pool(20)
    m = new_model(ModelSpec(6, 2), GRID, x, y)
    m.memory = filled(6)
    assert np.allclose(m.embed(x, y, off, 3), m.embed(x, y, off, 20), atol=1e-12)


def test_similarity():
    d = np.array([[0, 1, 2], [1, 0, 4], [2, 4, 0.0]])
    s = similarity_matrix(d, 1.0)
    assert np.allclose(s.sum(1), 1) and (np.argsort(-s[0]) == [0, 1, 2]).all()
    assert np.allclose(similarity_matrix(d, 1e-9), 1 / 3, atol=1e-6)
    assert np.allclose(similarity_matrix(d, 1e3), np.eye(3))
    assert np.allclose(similarity_matrix(d, 1.0, "rowmax")[0, 1], 1)


def test_draws():
    _, _, _, dist = pool(30)
    s = similarity_matrix(dist, None)
    a, j, sim, r, kind = draw(s, np.arange(30), TrainSpec(draws=5), 0)
    for k in (0, 1):
        for anchor in range(30):
            own = (a == anchor) & (kind == k)
            assert own.sum() == 5 == len(set(j[own])) and anchor not in j[own]
            assert abs(r[own].sum() - 1) < 1e-12 and (np.diff(sim[own]) * (1 if k else -1) >= 0).all()
    counts = np.zeros(30)
    for e in range(4000):
        _, jj, _, _, kk = draw(s, np.array([0]), TrainSpec(draws=1), e)
        counts[jj[kk == 0]] += 1
    off = np.delete(np.arange(30), 0)
    assert np.corrcoef(counts[off], s[0, off])[0, 1] > 0.8


def test_loss():
    e = np.array([[0.0, 0], [3, 4], [0, 0]])
    g = np.exp(-5)
    near, far, grad = pair_loss(e, np.array([0]), np.array([1]), np.array([g + 0.5]), np.array([1.0]), np.array([1]))
    assert near == 0 and far == 0 and not grad.any()  # a far pair that is far enough costs nothing
    near, _, _ = pair_loss(e, np.array([0]), np.array([1]), np.array([g]), np.array([1.0]), np.array([0]))
    assert near < 1e-12


def test_training_learns_and_repeats():
    x, y, off, dist = pool(60, 4)
    spec, how = ModelSpec(8, 1), TrainSpec(draws=5, epochs=12, norm="rowmax", rate=1e-2)
    m = train(x, y, off, dist, GRID, spec, how)
    losses = [h["loss_sim"] + h["loss_dis"] for h in m.history]
    assert losses[-1] < losses[0]
    raw = new_model(spec, GRID, x, y)
    assert hit_ratio(m.embed(x, y, off), dist) > max(10 / 59, hit_ratio(raw.embed(x, y, off), dist))
    again = train(x, y, off, dist, GRID, spec, how)
    assert m.fingerprint() == again.fingerprint()
    back = Model.of_rows(m.header(), m.rows())
    assert back.fingerprint() == m.fingerprint()
    stopped = train(x, y, off, dist, GRID, spec, how.with_(epochs=30, patience=0, rate=1e-9), tune=(x, y, off, dist))
    assert len(stopped.history) < 30
