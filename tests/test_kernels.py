"""Kernels against brute force, the worked fixtures, and counterexamples of naive readings."""

import numpy as np
import pytest

from lofspark.functions import kernels as K
from lofspark.operators.core import Options, core_box, crowded
from lofspark.operators.partitioning import Box

INF = float("inf")


def brute(ids, x, k):
    d = K.squares(x, x)
    np.fill_diagonal(d, INF)
    return K.least(ids, d, k)


def lof_of(ids, x, k):
    nid, nd = brute(ids, x, k)
    at = np.searchsorted(ids, nid)
    reach = np.maximum(nd, nd[at][:, :, -1])
    lrd = K.divide(np.ones(len(ids)), reach.mean(axis=1))
    return K.divide(lrd[at], lrd[:, None]).mean(axis=1), nd


def whole(d):
    return Box(0, (-INF,) * d, (INF,) * d)


@pytest.mark.parametrize("d,k,n", [(1, 2, 500), (2, 6, 3000), (4, 3, 1500), (8, 10, 700)])
def test_index_is_exact(d, k, n):
    rng = np.random.default_rng(d)
    x = rng.normal(size=(n, d))
    x[: n // 4] = np.round(x[: n // 4])  # ties and coincident points
    ids = rng.permutation(n * 3)[:n].astype(np.int64)
    got = K.Index(ids, x).search(ids, x, k)
    want = brute(ids, x, k)
    assert (got[0] == want[0]).all() and (got[1] == want[1]).all()


def test_fewer_points_than_k():
    ids, x = np.arange(3), np.array([[0.0], [1.0], [5.0]])
    nid, nd = K.Index(ids, x).search(ids, x, 4)
    assert nid[0].tolist() == [1, 2, -1, -1] and nd[0].tolist() == [1.0, 5.0, INF, INF]


def test_lattice_ties_follow_ids():
    x = np.array([[i, j] for i in range(5) for j in range(5)], dtype=float)
    ids = np.arange(25)
    nid, _ = K.Index(ids, x).search(ids, x, 3)
    assert nid[12].tolist() == [7, 11, 13]


def test_chain_fixture():
    ids, x = np.arange(1, 6), np.array([[0.0], [1], [2], [3], [10]])
    lof, nd = lof_of(ids, x, 2)
    assert nd[:, -1].tolist() == [2, 1, 1, 2, 8]
    assert np.allclose(lof, [1, 1, 1, 1, 5])
    _, r = core_box(ids, x, whole(1), [(0, 10)], (), Options(k=2, n=1, ct=5.0))
    assert np.allclose(r["bound"], [2, 2, 2, 2, 8]) and r["point"].tolist() == [True] * 4 + [False]


def test_face_bound_fixture():
    x = np.array([[9.0, 2], [8, 2], [1, 2], [9, 1]])
    lo, hi = (-INF, -INF), (10.0, INF)
    within = [(0.0, 10.0), (0.0, 4.0)]
    safe = K.unsafe_mask(x, 2, lo, hi, within, (0,), 1, use_index=False) == 0
    assert safe.tolist() == [False, False, True, False]
    pieces = [(a, b) for _, _, a, b in K.faces(lo, hi, within, (0, 1), 4)]
    assert len(pieces) == 1 and pieces[0][0][:, 1].tolist() == [0, 1, 2, 3]
    many = K.unsafe_mask(x, 2, lo, hi, within, (0, 1), 4, use_index=False)
    assert many[1] != 0  # safe for one piece, not for all


def test_more_pieces_never_make_points_unsafe():
    rng = np.random.default_rng(4)
    x = rng.random((2000, 2))
    lo, hi, within = (0.0, -INF), (1.0, 1.0), [(0.0, 1.0), (0.0, 1.0)]
    last = None
    for pieces in (1, 2, 4, 8, 64):
        safe = K.unsafe_mask(x, 6, lo, hi, within, (0, 1), pieces) == 0
        assert (safe == (K.unsafe_mask(x, 6, lo, hi, within, (0, 1), pieces, use_index=False) == 0)).all()
        perp = K.unsafe_mask(x, 6, lo, hi, within, (0, 1), pieces, mode="perp") == 0
        assert not (perp & ~safe).any()
        assert last is None or not (last & ~safe).any()
        last = safe
    assert last.mean() > 0.5


def test_no_safe_point_is_a_foreign_neighbour():
    rng = np.random.default_rng(7)
    x = np.concatenate([rng.random((3000, 2)), rng.normal(0.5, 0.02, (500, 2))])
    ids = np.arange(len(x))
    nid, _ = brute(ids, x, 5)
    pid = (x[:, 0] >= 0.5) * 2 + (x[:, 1] >= 0.4)
    for p in range(4):
        lo = (0.5 if p >> 1 else -INF, 0.4 if p & 1 else -INF)
        hi = (INF if p >> 1 else 0.5, INF if p & 1 else 0.4)
        own = pid == p
        safe = np.zeros(len(x), dtype=bool)
        safe[own] = K.unsafe_mask(x[own], 5, lo, hi, [(x[:, j].min(), x[:, j].max()) for j in (0, 1)], (0, 1), 16) == 0
        assert not safe[nid[~own]].any()
        assert safe.any()


def test_single_box_has_no_faces():
    x = np.random.default_rng(1).random((50, 2))
    assert (K.unsafe_mask(x, 3, (-INF, -INF), (INF, INF), [(0, 1), (0, 1)], (), 4) == 0).all()


def test_underfull_box_has_nothing_safe():
    x = np.array([[0.1, 0.1]])
    assert K.unsafe_mask(x, 2, (-INF, -INF), (1.0, INF), [(0, 2), (0, 2)], (0,), 4)[0] != 0


def test_cell_needs_k_plus_one_points():
    x = np.array([[0.0], [1.0], [50.0]])
    out = crowded(x, (-INF,), (INF,), 49.0, 1.0, 1, (0,), margin=False)
    assert not out[2]


def test_local_closest_pair_is_not_used_at_the_border():
    left = np.array([[0.0], [1.0], [2.0]])
    assert not crowded(left, (-INF,), (2.5,), 5.0, 1.0, 2, (0,), margin=True).any()
    assert crowded(left, (-INF,), (2.5,), 5.0, 1.0, 2, (0,), margin=False).any()
    ids, x = np.arange(7), np.array([[0.0], [1], [2], [3], [3.01], [3.02], [3.03]])
    assert lof_of(ids, x, 2)[0][2] > 5


def test_correlated_cells_check_the_other_extent():
    x = np.array([[0.1, 0.0], [0.11, 0.1], [0.12, 9.0]])
    kwargs = dict(lo=(-INF, -INF), hi=(INF, INF), ct=20.0, cp=0.1, k=2, margin=False)
    assert not crowded(x, cell_dims=(0,), **kwargs).any()
    x[2, 1] = 0.2
    assert crowded(x, cell_dims=(0,), **kwargs).all()


def test_coincident_points():
    ids, x = np.arange(5), np.array([[0.0]] * 4 + [[1.0]])
    lof, _ = lof_of(ids, x, 2)
    assert lof[:4].tolist() == [1, 1, 1, 1] and lof[4] == INF
    _, r = core_box(ids, x, whole(1), [(0, 1)], (), Options(k=2, n=1, ct=3.0))
    assert not r["point"].any() and r["bound"][4] == INF


def test_bounds_hold():
    rng = np.random.default_rng(11)
    x = rng.exponential(size=(800, 3))
    ids = np.arange(800)
    lof, nd = lof_of(ids, x, 4)
    _, r = core_box(ids, x, whole(3), [(0, 9)] * 3, (), Options(k=4, n=10, ct=1e-9))
    assert (r["bound"] >= lof - 1e-12).all()
    for ct in (2.0, 20.0, 200.0):
        hit = crowded(x, (-INF,) * 3, (INF,) * 3, ct, K.closest_pair(x), 4, (0, 1, 2), margin=False)
        assert (lof[hit] <= ct).all()
    small = K.closest_pair(x)
    d = K.squares(x, x)
    np.fill_diagonal(d, INF)
    assert small == np.sqrt(d.min())


def test_bands_keep_the_safe_test_sound_and_sharpen_it():
    rng = np.random.default_rng(12)
    a = rng.random(3000) * 100
    x = np.column_stack([a, 2 * a + rng.uniform(-0.3, 0.3, 3000)])
    ids = np.arange(3000)
    nid, _ = brute(ids, x, 5)
    band = x[:, 1] - 2 * x[:, 0]
    lines = [(1, 0, 2.0, band.min(), band.max())]
    within = [(x[:, j].min(), x[:, j].max()) for j in (0, 1)]
    for cut in (30.0, 62.0):
        own = x[:, 0] < cut
        safe = np.zeros((2, 3000), dtype=bool)
        for row, some in enumerate((None, lines)):
            safe[row, own] = K.unsafe_mask(x[own], 5, (-INF, -INF), (cut, INF), within, (0,), 4, lines=some) == 0
        assert not safe[1][nid[~own]].any()
        assert not (safe[0] & ~safe[1]).any() and safe[1].sum() > 0.9 * own.sum() > safe[0].sum()


def test_hull_lines_are_narrower_than_a_band_where_data_form_a_cone(spark):
    """Both sound: no safe point is a foreign neighbour."""
    from lofspark.operators.correlation import hull_lines
    from lofspark.operators.partitioning import GridPlan

    rng = np.random.default_rng(21)
    a = rng.exponential(size=4000) * 20
    x = np.column_stack([a, a * rng.uniform(0.9, 1.1, 4000), a * rng.uniform(1.5, 1.7, 4000)])
    cut = float(np.median(a)) * 2
    plan = GridPlan(3, (0,), (((cut,),),), tuple((float(x[:, j].min()), float(x[:, j].max())) for j in range(3)))
    points = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id long, x0 double, x1 double, x2 double")
    lines = hull_lines(points, plan, x)
    assert all(lo <= (x[:, r] - s * x[:, i]).min() and hi >= (x[:, r] - s * x[:, i]).max() for r, i, s, lo, hi in lines)
    flat = [line for line in lines if line[2] == 0.0]
    nid, _ = brute(np.arange(4000), x, 5)
    safe = {}
    for name, some in (("hull", lines), ("extent", flat)):
        safe[name] = np.zeros(4000, dtype=bool)
        for own, lo, hi in ((x[:, 0] < cut, -INF, cut), (x[:, 0] >= cut, cut, INF)):
            safe[name][own] = K.unsafe_mask(x[own], 5, (lo, -INF, -INF), (hi, INF, INF), plan.extent, (0,), 4, lines=some) == 0
            assert not (safe[name] & own)[nid[~own]].any()
    assert safe["hull"].sum() > 2 * safe["extent"].sum() and safe["hull"].mean() > 0.5


@pytest.mark.parametrize("pieces", [1, 9])
def test_bounds_of_pieces_equal_brute_force(pieces):
    rng = np.random.default_rng(pieces)
    x = rng.random((1500, 3))
    lo, hi, within = (0.0, -INF, 0.0), (1.0, 1.0, INF), [(0.0, 1.0)] * 3
    want = np.zeros(len(x), dtype=np.int64)
    for axis, side, lows, highs in K.faces(lo, hi, within, (0, 1, 2), pieces):
        for a, b in zip(lows, highs, strict=True):
            far = np.maximum(np.abs(x - a), np.abs(x - b))
            u = np.sqrt(np.sort((far * far).sum(axis=1))[6])
            gap = np.maximum(np.maximum(a - x, x - b), 0.0)
            want[np.sqrt((gap * gap).sum(axis=1)) <= u] |= 1 << (2 * axis + side)
    assert (K.unsafe_mask(x, 7, lo, hi, within, (0, 1, 2), pieces) == want).all()
    assert (K.unsafe_mask(x, 7, lo, hi, within, (0, 1, 2), pieces, use_index=False) == want).all()


@pytest.mark.parametrize("make", [lambda r: r.random((300, 2)), lambda r: np.column_stack([np.ones(400), r.random(400)]), lambda r: np.round(r.normal(size=(200, 3)) * 3) / 3, lambda r: np.concatenate([r.random((150, 2)) * 1e-4, r.random((150, 2))]), lambda r: r.normal(size=(120, 6))])
def test_closest_pair_equals_brute_force(make):
    for seed in range(10):
        x = make(np.random.default_rng(seed))
        d = K.squares(x, x)
        np.fill_diagonal(d, INF)
        assert K.closest_pair(x) == np.sqrt(d.min())


def test_closest_pair_of_a_constant_coordinate_is_quick():
    import time

    began = time.perf_counter()
    y = np.random.default_rng(3).random(500_000)
    assert K.closest_pair(np.column_stack([np.ones(500_000), y])) == np.diff(np.sort(y)).min()
    assert time.perf_counter() - began < 10


def test_sparsest_finds_lone_points():
    rng = np.random.default_rng(13)
    x = np.concatenate([rng.normal(size=(500, 3)), [[9.0, 9, 9], [-9, 9, 0]]])
    assert {500, 501} <= set(K.sparsest(x, 4, 5).tolist())
    assert K.sparsest(np.zeros((9, 2)), 3, 5).tolist() == [0, 1, 2]


def test_search_meets_only_points_within_reach():
    """Of the leaves around a block only points that a query may reach are compared; ties and coincident points come out by id."""
    r = np.random.default_rng(5)
    base = r.uniform(0, 30, (1500, 2))
    x = np.repeat(np.concatenate([base, base + 0.05 * r.integers(-5, 6, (1500, 2))], axis=1), 6, axis=0)
    x[:, 3] += 0.05 * np.tile(np.arange(6) % 3, 1500)
    ids = r.permutation(len(x))
    index = K.Index(ids, x)
    nid, nd = index.search(ids, x, 6)
    assert index.evaluated < 800 * len(x)
    for row in range(0, len(x), 37):
        d = K.squares(x[row : row + 1], x)[0]
        d[row] = np.inf
        want = np.lexsort((ids, d))[:6]
        assert nid[row].tolist() == ids[want].tolist() and np.array_equal(nd[row], np.sqrt(d[want]))


def test_pieces_end_their_search_early(monkeypatch):
    """A piece that is wide in dimensions without cuts looks at few leaves, and the mask is that of all points."""
    r, turns = np.random.default_rng(6), []
    x = np.concatenate([r.uniform(0, 1, (6000, 2)), r.uniform(0, 100, (6000, 2))], axis=1)
    lo, hi, within = [0.0, 0.0, -np.inf, -np.inf], [1.0, 1.0, np.inf, np.inf], [(0.0, 1.0), (0.0, 1.0), (0.0, 100.0), (0.0, 100.0)]
    real = np.partition
    monkeypatch.setattr(K.np, "partition", lambda *a, **k: turns.append(1) or real(*a, **k))
    got = K.unsafe_mask(x, 6, lo, hi, within, (0, 1), 8)
    assert len(turns) < 4 * 10
    assert np.array_equal(got, K.unsafe_mask(x, 6, lo, hi, within, (0, 1), 8, use_index=False))
    assert (got != 0).any()
