"""What larger tables need, at small sizes."""

import numpy as np
import pytest

from lofspark.operators.partitioning import plan_grid, slabs_per_axis
from lofspark.operators.semantics import knn_brute, scores, top_n
from lofspark.plans import search as S


@pytest.fixture(scope="module")
def points(spark):
    r = np.random.default_rng(5)
    x = np.concatenate([r.normal(0, 1, (700, 2)), r.normal(8, 3, (300, 2)), [[40.0, 40.0], [-30.0, 5.0]]])
    rows = [(i, float(a), float(b)) for i, (a, b) in enumerate(x)] + [(5000 + i, float(x[i, 0]), float(x[i, 1])) for i in range(120)]
    return spark.createDataFrame(rows, "id long, x0 double, x1 double")


def answer(df):
    return [(r["rank"], r["id"], round(r["lof"], 6)) for r in df.orderBy("rank").collect()]


def test_single_node_takes_more_rows_than_one_box(spark, points, monkeypatch):
    monkeypatch.setattr(S, "WHOLE_ROWS", 200)
    found = S.single_node(points, 5, 10)
    assert found.plan.size > 1
    assert answer(found.top(10, 6)) == answer(top_n(scores(knn_brute(points, 5)), 10, decimals=6))


def test_single_node_has_no_limit_of_its_own(spark, points, monkeypatch):
    """Six million rows were refused."""
    monkeypatch.setattr(type(points), "count", lambda self: 6_000_000)
    assert S.single_node(points, 5, 10).n == 10


def test_wide_balls_read_few_boxes(spark, points, monkeypatch):
    """Neighbours of far points have wide first balls; their own box's k-th distance narrows them."""
    asked = []
    real = S._search_boxes
    monkeypatch.setattr(S, "_search_boxes", lambda a, boxes, *rest: (asked.append(sum(map(len, boxes.values()))), real(a, boxes, *rest))[1])
    plan = plan_grid(points, None, 60, 5)
    placed = S.assign(points, plan)
    rows = points.orderBy("id").collect()
    ids, x = np.array([r["id"] for r in rows]), np.array([[r["x0"], r["x1"]] for r in rows])
    some = np.arange(0, len(ids), 40)
    nid, _, nd = S.nearest_of(placed, plan, ids[some], x[some], np.full(len(some), 100.0), 5)
    assert sum(asked) < 6 * len(some) < plan.size * len(some)
    for q, i in enumerate(some):
        d = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
        d[i] = np.inf
        order = np.lexsort((ids, d))[:5]
        assert nid[q].tolist() == ids[order].tolist() and nd[q] == pytest.approx(d[order])


def test_a_dimension_of_few_values_gets_few_slabs(spark):
    """Windows of a stream are set far apart; the boxes within them are cut along the other dimensions."""
    assert slabs_per_axis(64, [1e6, 1.0, 1.0], [4, 1000, 1000]) == [4, 4, 4]
    assert slabs_per_axis(64, [1e6], [4]) == [4]
    r = np.random.default_rng(1)
    df = spark.createDataFrame([(i, 1e6 * (i % 4), float(r.random()), float(r.random())) for i in range(4000)], "id long, x0 double, x1 double, x2 double")
    assert plan_grid(df, None, 100, 5).size >= 36


def test_boxes_grow_with_the_table():
    from lofspark.plans.queries import BOX_ROWS, box_rows

    assert box_rows(150_000) == BOX_ROWS and box_rows(9_000_000) == 90_000


def test_a_sweep_holds_one_search_at_a_time(spark, monkeypatch):
    from tests.conftest import SF

    from lofspark.plans import queries as Q

    freed = []
    monkeypatch.setattr(S, "remove", lambda session, paths: freed.append(len(paths)))
    got = Q.sweep_k(Q.W.EVENTS, (3, 6))(spark, SF)
    assert len(freed) == 2 and min(freed) > 3 and got.groupBy("k").count().filter("count = 10").count() == 2


def test_copies_are_those_of_the_search(spark, points):
    for o, seed, found in ((S.Options(k=5, **S.BASIC), False, S.three_step(points, 5, target_rows=200)), (S.Options(k=5), True, S.dual_safe(points, 5, 10, target_rows=200))):
        assert S.copies_of(points, o, 200, seed) == (points.count(), found.replicas.count())


def test_boxes_are_searched_once_for_both_rates(spark, monkeypatch):
    from tests.conftest import SF

    from lofspark.plans import queries as Q

    runs = []
    real = Q.outer_points
    monkeypatch.setattr(Q, "outer_points", lambda *a: (runs.append(1), real(*a))[1])
    assert Q.QUERIES["duplication_rate"](spark, SF).count() == 2 and len(runs) == 1



@pytest.mark.parametrize("k", [1, 5, 900])
def test_outermost_points_span_what_all_balls_span(k):
    from lofspark.functions import kernels as K

    r = np.random.default_rng(4)
    x = np.concatenate([r.normal(0, 1, (600, 2)), r.uniform(-9, 9, (20, 2)), np.repeat(r.normal(0, 2, (5, 2)), 50, axis=0)])
    ids = np.arange(len(x))
    at, kdist = K.outermost(ids, x, k)
    every = K.Index(ids, x).search(ids, x, k)[1][:, -1]
    assert kdist.tolist() == every[at].tolist() and (len(at) < 300 or k == 900)
    assert ((x[at] - kdist[:, None]).min(axis=0) == (x - every[:, None]).min(axis=0)).all()
    assert ((x[at] + kdist[:, None]).max(axis=0) == (x + every[:, None]).max(axis=0)).all()


@pytest.mark.parametrize("mode", ["clamped", "perp"])
def test_points_times_pieces_never_become_rows(spark, points, mode):
    from lofspark.operators.partitioning import assign, fixed_grid
    from lofspark.operators.safe import safe_points

    plan = fixed_grid(points, {0: (2.0,), 1: (1.0, 5.0)})
    placed = assign(points, plan)
    found = safe_points(placed, plan, 5, 16, mode)
    assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
    assert found.count() == points.count() and found.select("safe").distinct().count() == 2


def test_density_rule_only_prunes_smaller_scores():
    """Cells around a point bound its score without a search; a place with k + 1 points is settled by itself."""
    from lofspark.functions import kernels

    r = np.random.default_rng(7)
    x = np.concatenate([r.random((3000, 2)) * 50, np.repeat(r.random((40, 2)) * 50, 12, axis=0), r.normal(20, 0.2, (500, 2)), [[90.0, 90.0], [-40.0, 10.0]]])
    ids = r.permutation(len(x)) + 1
    every = np.array([-np.inf] * 2), np.array([np.inf] * 2)
    for k in (3, 6, 20):
        nid, nd = kernels.Index(ids, x).search(ids, x, k)
        place = np.argsort(ids)[nid - 1]
        lrd = kernels.divide(np.ones(len(x)), np.maximum(nd, nd[place, -1]).mean(axis=1))
        lof = kernels.divide(lrd[place], lrd[:, None]).mean(axis=1)
        for ct in (1.5, 20.0, 300.0, np.inf):
            pruned = kernels.sparse_scores(x, *every, ct, k)
            assert (lof[pruned] < ct).all()
            inside = kernels.sparse_scores(x[x[:, 0] < 25], np.array([-np.inf] * 2), np.array([25.0, np.inf]), ct, k)
            assert (lof[x[:, 0] < 25][inside] < ct).all()
        assert pruned.mean() > 0.2


def test_a_halo_leaves_few_points_open(spark):
    """A sweep kept the points near faces with their lists; the answer stays that of a search without halos."""
    r = np.random.default_rng(3)
    x = np.concatenate([r.random((4000, 2)) * 60, [[90.0 + 9 * i, 20.0 * i] for i in range(10)]])
    df = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(x)], "id long, x0 double, x1 double")
    want = S.dual_safe(df, 6, 10, target_rows=1000)
    ready = S.prepared(df, 6, 1000)
    assert S.prepared(df, 6, 1000, ready) is ready
    got = S.dual_safe(df, 6, 10, target_rows=1000, ready=ready, halo=4.0)
    assert got.plan.size == want.plan.size > 1 and answer(got.top(10, 6)) == answer(want.top(10, 6))
    lists = [f.core.filter("kind = 0 and nid is not null").count() for f in (got, want)]
    assert lists[0] < lists[1] / 2, lists
