import hashlib
from math import sqrt

import numpy as np
import pytest

from anonspark.functions.hashing import block_uniforms, uniform_py
from anonspark.functions.packed import at, pack, pairs, unpack
from anonspark.operators import kernels as K

rng = np.random.default_rng(5)


def merged(parts):
    return sum(p[0] for p in parts), sum(p[1] for p in parts), sum(p[2] for p in parts)


def test_packed_places():
    for d in (1, 2, 5):
        assert [at(i, j, d) for i, j in pairs(d)] == list(range(d * (d + 1) // 2))
        m = rng.normal(size=(d, d))
        assert np.allclose(unpack(pack(m + m.T), d), m + m.T)


def test_two_points_by_hand():
    n, fs, sc = K.moments(np.array([[0.0, 0.0], [2.0, 2.0]]))
    assert (n, fs.tolist(), sc.tolist()) == (2, [2, 2], [4, 4, 4])
    c = K.covariance(n, fs, sc)
    assert np.allclose(c, 1)
    values, axes = K.decompose(c)
    assert np.allclose(values, [2, 0]) and np.allclose(axes[0], 1 / sqrt(2))
    a, b = K.halve(n, fs, sc, 1)
    step = sqrt(24) / 4 / sqrt(2)
    assert np.allclose(a[1], 1 + step) and np.allclose(b[1], 1 - step)
    assert np.allclose(K.decompose(K.covariance(*a))[0], [0.5, 0])


@pytest.mark.parametrize("d", [1, 2, 4, 7])
@pytest.mark.parametrize("n1", [None, 3, 13])
def test_halving_conserves(d, n1):
    n, fs, sc = K.moments(rng.normal(size=(40, d)) @ rng.normal(size=(d, d)))
    total = merged(K.halve(n, fs, sc, n1))
    assert total[0] == n and np.allclose(total[1], fs) and np.allclose(total[2], sc)


def test_printed_split_does_not_conserve():
    n, fs, sc = K.moments(rng.normal(size=(40, 3)) + 5)
    assert not np.allclose(merged(K.halve_printed(n, fs, sc))[1], fs)


def test_decompose_is_orthonormal_and_rebuilds():
    c = np.cov(rng.normal(size=(6, 50)))
    values, axes = K.decompose(c)
    assert np.allclose(axes @ axes.T, np.eye(6)) and (np.diff(values) <= 0).all()
    assert np.allclose((axes.T * values) @ axes, c)
    for a in axes:
        assert a[np.abs(a).argmax()] > 0
    with pytest.raises(ValueError):
        K.decompose(np.diag([1.0, -0.5]))


def by_hand(x, k, order):
    """The static procedure, row by row."""
    live, group, m = set(range(len(x))), {}, 0
    dist = lambda a, b: float(((a - b) ** 2).sum())
    while len(live) >= k:
        seed = next(i for i in order if i in live)
        near = [seed, *sorted((i for i in live if i != seed), key=lambda i: (dist(x[i], x[seed]), i))[: k - 1]]
        for i in near:
            group[i] = m
        live -= set(near)
        m += 1
    centres = [x[[i for i in group if group[i] == g]].mean(0) for g in range(m)]
    for i in sorted(live):
        group[i] = min(range(m), key=lambda g: (dist(x[i], centres[g]), g))
    return [group[i] for i in range(len(x))]


@pytest.mark.parametrize("k", [1, 2, 5, 9])
def test_static_equals_the_slow_version(k):
    x = rng.integers(0, 6, size=(43, 2)).astype(float)  # many ties
    order = rng.permutation(43)
    g = K.form_groups(x, k, order)
    assert g.tolist() == by_hand(x, k, order.tolist())
    sizes = np.bincount(g)
    assert len(sizes) == 43 // k and sizes.min() >= k and sizes.max() <= 2 * k - 1


def test_static_small_cases():
    assert sorted(np.bincount(K.form_groups(rng.normal(size=(5, 2)), 2, np.arange(5)))) == [2, 3]
    with pytest.raises(ValueError):
        K.form_groups(np.zeros((3, 1)), 5, np.arange(3))
    for how in ({"leftover": "sequential"}, {"seed_order": "farthest"}):
        sizes = np.bincount(K.form_groups(rng.normal(size=(47, 2)), 5, np.arange(47), **how))
        assert sizes.sum() == 47 and sizes.min() >= 5


def test_absorbing_one_by_one():
    k, cell, rows = 5, K.Cell(2, 5), rng.normal(size=(200, 2))
    cell.add("r", *K.moments(rows[:k]))
    for i, v in enumerate(rows[k:], k + 1):
        cell.absorb(v)
        sizes = cell.n[: cell.m]
        assert sizes.min() >= k and sizes.max() <= 2 * k - 1 and sizes.sum() == i
    assert np.allclose(cell.fs[: cell.m].sum(0), rows.sum(0)) and np.allclose(cell.sc[: cell.m].sum(0), K.moments(rows)[2])
    one = K.Cell(1, 5)
    one.add("r", *K.moments(np.arange(5.0)[:, None]))
    for v in range(4):
        one.absorb(np.array([float(v)]))
    assert one.m == 1 and one.splits == 0
    one.absorb(np.array([0.0]))
    assert one.m == 2 and one.splits == 1 and one.path == ["r.0", "r.1"]


def test_k_one():
    x = np.array([[0.0], [1.0]])
    cell = K.Cell(1, 1)
    cell.add("r", *K.moments(x[:1]))
    cell.absorb(x[1])
    off = sqrt(3) / 4
    assert np.allclose(sorted(cell.mean[:2, 0]), [0.5 - off, 0.5 + off])
    n, fs, sc = K.moments(x[:1])
    assert np.allclose(K.draw(n, fs, sc, np.array([[0.9]])), x[:1])


def test_draws():
    n, fs, sc = K.moments(rng.normal(size=(60, 3)) @ rng.normal(size=(3, 3)) + 4)
    u = rng.random((5000, 3))
    y = K.draw(n, fs, sc, u)
    c = K.covariance(n, fs, sc)
    assert np.allclose(y.mean(0), fs / n, atol=0.1) and np.allclose(np.cov(y.T, bias=True), c, atol=0.1 * np.abs(c).max())
    assert (((y - fs / n) ** 2).sum(1) <= 3 * np.trace(c) + 1e-9).all()
    e = K.draw(n, fs, sc, u[:60], exact=True)
    assert np.allclose(e.mean(0), fs / n) and np.allclose(np.cov(e.T, bias=True), c)
    d = K.draw(n, fs, sc, u, diagonal=True)
    assert abs(np.corrcoef(d.T)[0, 1]) < 0.06
    g = K.draw(n, fs, sc, rng.random((5000, 6)), dist="gaussian")
    assert np.allclose(np.cov(g.T, bias=True), c, atol=0.1 * np.abs(c).max())
    same = np.ones((4, 2))
    assert np.allclose(K.draw(*K.moments(same), rng.random((4, 2))), same)


def test_uniforms():
    u = uniform_py("a", "b", 1)
    assert u == int(hashlib.md5(b"a:b:1").hexdigest()[:12], 16) / 2**48
    assert block_uniforms("s", "g", 2, 3, "md5")[1, 2] == uniform_py("s", "g", 2, 3)
    assert (block_uniforms("s", "g", 2, 3, "philox") == block_uniforms("s", "g", 2, 3, "philox")).all()


@pytest.mark.parametrize("d", [1, 3, 6])
def test_boxes_change_no_result(monkeypatch, d):
    """Searching boxes finds what searching all rows finds, copies and ties included."""
    x = rng.normal(size=(2500, d))
    x[:800], x[1000:1240] = np.round(x[:800], 1), np.repeat(x[:4], 60, 0)
    order = rng.permutation(len(x))

    def found():
        cell, near = K.Cell(d, 2), K.nearest_rows(x, x[:200] + 0.05, 3)
        cell.absorb(x[0])
        cell.absorb_all(x[1:])
        return K.form_groups(x, 2, order), list(cell.rows()), near, cell

    groups, rows, near, cell = found()
    assert cell.m > K.SCANNED and (d == 1 or len(cell.boxes) > 1)
    monkeypatch.setattr(K, "SCANNED", 1 << 60)
    monkeypatch.setattr(K.Cell, "absorb_all", lambda self, v: [self.absorb(r) for r in v])
    all_groups, all_rows, all_near, _ = found()
    assert (groups == all_groups).all() and (near[0] == all_near[0]).all() and np.allclose(near[1], all_near[1])
    assert [r[:2] for r in rows] == [r[:2] for r in all_rows]
    assert all(np.array_equal(a[2], b[2]) and np.array_equal(a[3], b[3]) for a, b in zip(rows, all_rows, strict=True))
