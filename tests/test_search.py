"""The distributed plans on constructed sets: identity of answers, retention, edges, plans."""

import numpy as np
import pytest

from lofspark.functions import kernels as K
from lofspark.operators.core import RETAINED, Options, core_phase
from lofspark.operators.partitioning import assign, fixed_grid, parts_per_axis, plan_grid
from lofspark.operators import semantics
from lofspark.operators.semantics import knn_brute, nth_score, resolve_n, scores, top_n
from lofspark.plans.metrics import identical, phase_frame, speedup
from lofspark.plans.search import dual_safe, early_finish, elimination, exact_scores, single_node, three_step
from lofspark.sources.points import dedupe, read_points, replicate_shift, to_points, window, write_answer

INF = float("inf")


def frame(spark, x, ids=None):
    ids = np.arange(len(x)) if ids is None else ids
    cols = ", ".join(f"x{j} double" for j in range(x.shape[1]))
    return spark.createDataFrame([(int(i), *map(float, r)) for i, r in zip(ids, x, strict=True)], f"id long, {cols}").cache()


@pytest.fixture(scope="module")
def clustered(spark):
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.normal((0, 0), 1, (700, 2)), rng.normal((30, 5), 2, (700, 2)), rng.uniform(-20, 60, (12, 2))])
    return frame(spark, x), x


def answer(found, n=10):
    return [(r["rank"], r["id"], round(r["lof"], 6)) for r in found.top(n, 6).collect()]


def truth(points, k, n=10):
    return [(r["rank"], r["id"], round(r["lof"], 6)) for r in top_n(scores(knn_brute(points, k)), n, decimals=6).collect()]


@pytest.mark.parametrize("k", [1, 4, 9])
def test_all_methods_agree(spark, clustered, k):
    points, _ = clustered
    plan = fixed_grid(points, {0: (0.0, 15.0, 31.0), 1: (3.0,)})
    want = truth(points, k)
    assert answer(three_step(points, k, plan)) == want
    assert answer(three_step(points, k, plan, route="spatial")) == want
    assert answer(early_finish(points, k, plan)) == want
    assert answer(single_node(points, k, 10)) == want
    found = dual_safe(points, k, 10, plan)
    assert answer(found) == want
    assert found.ct > 0 and elimination(found.core).first()["eliminated_share"] > 0


@pytest.mark.parametrize("options", [{"cell": False}, {"point": False}, {"safe": False}, {"early": False}, {"segments": 1}, {"segments": 32, "use_index": False}, {"min_mode": "perp"}])
def test_ablations_agree(spark, clustered, options):
    points, _ = clustered
    plan = fixed_grid(points, {0: (0.0, 31.0), 1: (3.0,)})
    assert answer(dual_safe(points, 5, 10, plan, **options)) == truth(points, 5)


def test_fewer_copies_than_the_pipeline(spark, clustered):
    points, _ = clustered
    plan = fixed_grid(points, {0: (15.0,)})
    assert dual_safe(points, 5, 10, plan).replicas.count() <= three_step(points, 5, plan).replicas.count()


def test_two_hop_neighbours_are_kept(spark):
    x = np.array([[7.5], [8.0], [9.0], [11.0], [15.0]])
    points = frame(spark, x)
    plan = fixed_grid(points, {0: (10.0,)})
    assert answer(dual_safe(points, 1, 2, plan), 2) == truth(points, 1, 2)


def test_underfull_and_empty_boxes(spark):
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.random((60, 2)), [[5.0, 5.0], [9.0, 9.0]]])
    points = frame(spark, x)
    plan = fixed_grid(points, {0: (3.0, 4.0, 7.0), 1: (3.0,)})
    for run in (three_step, early_finish):
        assert answer(run(points, 4, plan), 5) == truth(points, 4, 5)
    assert answer(dual_safe(points, 4, 5, plan), 5) == truth(points, 4, 5)


def test_points_on_cuts(spark):
    x = np.array([[i, j] for i in range(-6, 7) for j in range(-3, 4)], dtype=float)
    x = np.concatenate([x, [[20.3, 0.1], [-19.7, 2.2]]])
    points = frame(spark, x)
    plan = fixed_grid(points, {0: (-2.0, 2.0), 1: (0.0,)})
    assert {r["pid"] for r in assign(points.filter("x0 = 2 AND x1 = 0"), plan).collect()} == {5}
    assert answer(dual_safe(points, 3, 2, plan), 2) == truth(points, 3, 2)
    assert answer(three_step(points, 3, plan), 2) == truth(points, 3, 2)


def test_scores_of_interior_points_survive_shifted_copies(spark, clustered):
    points, x = clustered
    far = replicate_shift(points, [1000.0, 1000.0])
    a = {r["id"]: r["lof"] for r in scores(knn_brute(points, 5)).collect()}
    b = {r["id"]: r["lof"] for r in three_step(far, 5, target_rows=1500).scored.collect()}
    assert all(abs(a[i] - b[4 * i]) < 1e-9 for i in a)


def test_translation_and_scale(spark, clustered):
    points, x = clustered
    moved = frame(spark, x * 4 + 1024)
    assert [r[1] for r in answer(dual_safe(moved, 5, 5, target_rows=400), 5)] == [r[1] for r in truth(points, 5, 5)]


def test_correlated_dimensions(spark):
    rng = np.random.default_rng(9)
    a, b = rng.random(1200) * 50, rng.random(1200) * 50
    x = np.column_stack([a, b, a + rng.normal(0, 0.05, 1200), b + rng.normal(0, 0.05, 1200)])
    x[:6, 2] += 25
    points = frame(spark, x)
    found = dual_safe(points, 5, 6, target_rows=300, correlation=True)
    assert len(found.plan.axes) <= 2
    assert answer(found, 6) == truth(points, 5, 6) == answer(dual_safe(points, 5, 6, target_rows=300), 6)


def test_exact_scores_of_a_few_points(spark, clustered):
    points, x = clustered
    plan = fixed_grid(points, {0: (10.0,), 1: (2.0,)})
    want = {r["id"]: r["lof"] for r in scores(knn_brute(points, 5)).filter("id >= 1395").collect()}
    ids = np.array(sorted(want))
    got = exact_scores(assign(points, plan), plan, ids, x[ids], np.full(len(ids), 1e6), 5)
    assert np.allclose(got, [want[i] for i in ids])


def test_plans(spark, clustered):
    points, _ = clustered
    plan = plan_grid(points, target_rows=100, k=5)
    counts = [r["n"] for r in assign(points, plan).groupBy("pid").agg({"*": "count"}).withColumnRenamed("count(1)", "n").collect()]
    assert sum(counts) == 1412 and max(counts) < 4 * 1412 / len(plan.boxes)
    assert parts_per_axis(16, 2) == [4, 4] and parts_per_axis(1, 3) == [1, 1, 1] and np.prod(parts_per_axis(10, 2)) >= 10
    with pytest.raises(ValueError):
        single_node(points, 5, 10, max_rows=100)


def test_both_ways_of_assignment(spark, clustered):
    from lofspark.operators.partitioning import _assign_many

    points, _ = clustered
    plan = plan_grid(points, target_rows=60, k=5)
    a, b = assign(points, plan).select("id", "pid"), _assign_many(points, plan).select("id", "pid")
    assert a.exceptAll(b).isEmpty() and b.count() == 1412


def test_core_phase_is_one_shuffle_by_box(spark, clustered):
    points, _ = clustered
    plan = fixed_grid(points, {0: (10.0,)})
    text = core_phase(assign(points, plan), plan, Options())._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    assert text.split("== Physical Plan ==")[1].count("Exchange hashpartitioning(pid") == 1
    assert core_phase(assign(points, plan), plan, Options()).filter(f"kind = {RETAINED}").count() > 0


def test_sources_and_sinks(spark, tmp_path):
    from tests.conftest import SF

    p = read_points(spark, f"{SF}/orders.parquet", "o_orderkey", ["o_totalprice", "o_orderdate"])
    plan = p._jdf.queryExecution().toString()
    assert "ReadSchema: struct<o_orderkey:bigint,o_totalprice:double,o_orderdate:timestamp_ntz>" in plan
    assert p.count() == 1500 and p.columns == ["id", "x0", "x1"]
    rows = spark.createDataFrame([(1, 1.0, "2.5"), (2, None, "3"), (3, float("nan"), "1"), (None, 1.0, "1"), (5, 2.0, "x")], "k long, a double, b string")
    assert [tuple(r) for r in to_points(rows, "k", ["a", "b"]).collect()] == [(1, 1.0, 2.5)]
    with pytest.raises(Exception, match="lacks a coordinate"):
        to_points(rows, "k", ["a"], nulls="fail").collect()
    two = spark.createDataFrame([(7, 0.0, 1.0), (3, 0.0, 1.0), (4, 4.0, 1.0)], "id long, x0 double, x1 double")
    assert sorted(map(tuple, dedupe(two).collect())) == [(3, 0.0, 1.0, 2), (4, 4.0, 1.0, 1)]
    assert sorted(r["x0"] for r in to_points(two, "id", ["x0"], scale="minmax").collect()) == [0.0, 0.0, 1.0]
    assert window(two, [0, 0], [4, 9]).count() == 2
    for fmt in ("parquet", "json", "orc"):
        write_answer(two, str(tmp_path / fmt), fmt)
    back = read_points(spark, str(tmp_path / "json"), "id", ["x0", "x1"], "json", schema="id long, x0 double, x1 double")
    assert back.count() == 3
    with pytest.raises(ValueError):
        read_points(spark, str(tmp_path / "json"), "id", ["x0"], "csv")


def test_sizes_and_large_answers(spark, clustered, monkeypatch):
    points, _ = clustered
    assert resolve_n(points) == 10 and resolve_n(points, fraction=0.05) == 71 and resolve_n(points, n=3) == 3
    s = scores(knn_brute(points, 5)).cache()
    want = {n: [(r["rank"], r["id"]) for r in top_n(s, n, decimals=6).orderBy("rank").collect()] for n in (50, 1411, 5000)}
    lofs = sorted((r["lof"] for r in s.collect()), reverse=True)
    assert nth_score(s, 50) == lofs[49] and nth_score(s, 5000) == 0
    monkeypatch.setattr(semantics, "HEAP_ROWS", 7)
    assert lofs[49] - 1e-6 <= nth_score(s, 50) <= lofs[49] and nth_score(s, 5000) == 0
    for n, rows in want.items():
        assert [(r["rank"], r["id"]) for r in top_n(s, n, decimals=6).orderBy("rank").collect()] == rows


def test_large_answers_of_the_search(spark, clustered, monkeypatch):
    from lofspark.plans import search as S

    points, _ = clustered
    want = truth(points, 5, 40)
    monkeypatch.setattr(S, "FEW", 5)
    monkeypatch.setattr(semantics, "HEAP_ROWS", 5)
    found = dual_safe(points, 5, 40, target_rows=300)
    assert answer(found, 40) == want and found.ct > 0
    assert found.n == 40 and found.best.count() >= 40


def test_a_share_of_the_rows(spark, clustered):
    points, _ = clustered
    assert dual_safe(points, 5, None, target_rows=300, fraction=0.01).top().count() == 15
    assert three_step(points, 5, n=None).top().count() == 10


def test_areas_meet_the_boxes_that_all_pairs_show(spark, clustered):
    from lofspark.operators.support import meeting, routes, support_bounds

    points, _ = clustered
    plan = plan_grid(points, target_rows=60, k=5)
    placed = assign(points, plan).withColumn("kdist", points["x0"] * 0 + 1.5)
    want = set()
    for r in support_bounds(placed, plan).collect():
        _, lo, hi = meeting(plan, r["pid"], r["ext_lo"], r["ext_hi"])
        want |= {(b.pid, r["pid"]) for b in plan.boxes if b.pid != r["pid"] and all(a <= h and l <= z for a, z, l, h in zip(lo, hi, b.lo, b.hi, strict=True))}
    assert {(r["pid"], r["target"]) for r in routes(placed, plan).collect()} == want
    lo, hi = plan.bounds()
    assert all(plan.box(b.pid) == b and tuple(lo[b.pid]) == b.lo and tuple(hi[b.pid]) == b.hi for b in plan.boxes)


def test_many_boxes_are_looked_up_in_seconds():
    import time

    from lofspark.operators.partitioning import GridPlan, _plan_from
    from lofspark.operators.support import meeting

    began = time.perf_counter()
    plan = _plan_from(np.random.default_rng(0).random((400_000, 2)), [(0, 316), (1, 316)], GridPlan(2, (), (), ((0, 1), (0, 1))))
    lo, hi = plan.bounds()
    assert plan.size > 99_000
    some = np.random.default_rng(1).integers(0, plan.size, 5_000)
    assert all(len(meeting(plan, int(p), (lo[p] - 1e-4).tolist(), (hi[p] + 1e-4).tolist())[0]) >= 2 for p in some)
    assert time.perf_counter() - began < 20


def test_measures(spark, clustered):
    points, _ = clustered
    a, b = three_step(points, 5, target_rows=500), early_finish(points, 5, target_rows=500)
    assert identical(a.top(10, 6), b.top(10, 6))
    report = phase_frame(spark, {"three_step": a, "early_finish": b})
    assert {r["algo"] for r in speedup(report).collect()} == {"three_step", "early_finish"}


def test_too_few_points_and_release(spark):
    points = frame(spark, np.arange(5.0)[:, None])
    for run in (three_step, early_finish):
        with pytest.raises(ValueError, match="neighbours"):
            run(points, 5)
    found = dual_safe(points, 2, 2)
    paths = list(found.paths)
    assert found.top(2).count() == 2 and paths
    found.release()
    with pytest.raises(Exception, match="PATH_NOT_FOUND|FILE_NOT_EXIST|does not exist"):
        spark.read.parquet(paths[0]).count()


def test_brute_force_refuses_large_sets(spark, clustered):
    with pytest.raises(ValueError):
        knn_brute(clustered[0], 3, max_rows=100)


def test_merge_of_lists():
    a = (np.array([[1, 2]]), np.array([[1.0, 3.0]]))
    b = (np.array([[9, -1]]), np.array([[3.0, INF]]))
    assert K.merge(*a, *b)[0].tolist() == [[1, 2]]
    assert K.merge(a[0], a[1], np.array([[0, -1]]), b[1])[0].tolist() == [[1, 0]]
