import numpy as np
import pytest

from nnscope.functions import kernels as k


def some(seed, n=25, top=80):
    r = np.random.default_rng(seed)
    return np.column_stack((r.uniform(0, 1e4, (n, 2)), r.uniform(0, top, n)))


@pytest.mark.parametrize("seed", range(4))
def test_envelope_and_clipping_give_the_same_exact_cell(seed):
    p = some(seed)
    phi = np.random.default_rng(seed).uniform(0, k.TURN, 400)
    for i in range(4):
        others = np.delete(p, i, 0)
        t = np.vstack((k.polar(p[i], others)[0], k.sides(p[i])))
        truth = 1 / k.heights(t, phi).max(axis=0)
        order = np.random.default_rng(seed + 9).permutation(len(others))
        for arcs in (k.cell(p[i], others), k.clipped_cell(p[i], others), k.clipped_cell(p[i], others[order]), k.clipped_cell(p[i], others, solver="pencil")):
            assert np.allclose(k.reach_at(arcs, phi), truth, rtol=1e-6)
        assert len(k.cell(p[i], others)) <= 2 * (len(others) + 4)


@pytest.mark.parametrize("seed", range(3))
def test_cells_follow_the_definition(seed):
    p = some(seed)
    r = np.random.default_rng(seed)
    q = r.uniform(0, 1e4, (500, 2))
    d = np.hypot(q[:, None, 0] - p[:, 0], q[:, None, 1] - p[:, 1])
    possible = np.maximum(d - p[:, 2], 0) <= (d + p[:, 2]).min(axis=1, keepdims=True)
    assert possible.any(axis=1).all()
    for i in range(len(p)):
        arcs = k.cell(p[i], np.delete(p, i, 0))
        v = q - p[i, :2]
        inside = np.hypot(v[:, 0], v[:, 1]) <= k.reach_at(arcs, np.mod(np.arctan2(v[:, 1], v[:, 0]), k.TURN))
        assert (inside == possible[:, i]).all()


def test_solvers_agree_on_crossings():
    p = some(3)
    t = np.vstack((k.polar(p[0], p[1:])[0], k.sides(p[0])))
    for i in range(len(t)):
        for j in range(i):
            a = np.sort(k.polar_meet(t[i], t[j]))
            a = a[k.heights(t[[i]], a)[0] > 1e-9]
            assert np.allclose(a, k.pencil_meet(t[i], t[j]), atol=1e-6)


def test_worked_examples():
    toy3 = np.array([[2000, 3000, 200.0], [8000, 3500, 300], [5000, 8000, 400]])
    cells = [k.cell(toy3[i], np.delete(toy3, i, 0)) for i in range(3)]
    assert [round(k.area(c, 7200) / 1e4) for c in cells] == [3438, 3595, 4204]
    assert all({a[2] for a in c if a[2] >= 0} == {0, 1} for c in cells)
    toy2 = np.array([[2000, 5000, 200.0], [8000, 5000, 400]])
    a, b = (k.cell(toy2[i], np.delete(toy2, i, 0)) for i in range(2))
    assert np.isclose(k.reach_at(a, np.array([0.0]))[0], 3300) and np.isclose(k.reach_at(b, np.array([np.pi]))[0], 3300)
    assert np.isclose(k.area(a, 7200), k.area(b, 7200), rtol=1e-4)


def test_special_cases():
    alone = k.cell((5000, 5000, 10), np.zeros((0, 3)))
    assert np.isclose(k.area(alone, 7200), 1e8, rtol=1e-3)
    same = k.cell((5000, 5000, 10), np.array([[5000.0, 5000, 10], [5015, 5000, 10]]))
    assert {a[2] for a in same} <= set(k.SIDES)
    bisector = k.cell((4000, 5000, 0), np.array([[6000.0, 5000, 0]]))
    assert np.isclose(k.reach_at(bisector, np.array([0.0]))[0], 1000)


def test_circles_and_hulls():
    r = np.random.default_rng(0)
    for _ in range(50):
        p = r.normal(size=(r.integers(1, 30), 2))
        x, y, rad = k.enclosing_circle(p)
        far = np.hypot(p[:, 0] - x, p[:, 1] - y)
        assert far.max() <= rad + 1e-9 and (len(p) < 2 or (far > rad - 1e-7).sum() >= 2)
    assert len(k.hull(np.array([[0, 0], [2, 0], [1, 1], [1, 0.2]]))) == 3


def test_polygon_in_zone():
    rng = np.random.default_rng(5)
    seen = set()
    for _ in range(300):
        (i, j), at = some(int(rng.integers(1e6)), 2), rng.uniform(0, 1e4, 2)
        poly = k.hull(at + rng.uniform(-1500, 1500, (6, 2)))
        w = rng.dirichlet(np.ones(len(poly)), 400)
        p = np.vstack((poly, w @ poly))
        near = np.maximum(np.hypot(p[:, 0] - i[0], p[:, 1] - i[1]) - i[2], 0)
        gone = near > np.hypot(p[:, 0] - j[0], p[:, 1] - j[1]) + j[2]
        got = k.poly_in_zone(i, j, poly)
        assert got == gone.all()
        seen.add(got)
    assert seen == {True, False}


def test_region_changes_if_its_border_does():
    """An object changes a region if and only if the smaller region has a piece of it; then its area is less."""
    seen = set()
    for seed in range(60):
        p = some(seed, 12)
        arcs = k.cell(p[0], p[1:11])
        smaller = k.cell(p[0], p[1:])
        owns = any(a[2] == 10 for a in smaller)
        assert k.changes_region(p[0], arcs, p[11]) == owns == (k.area(smaller, 7200) < k.area(arcs, 7200) - 1e-6)
        seen.add(owns)
    assert seen == {True, False}
    assert not k.changes_region(p[0], arcs, p[0])
