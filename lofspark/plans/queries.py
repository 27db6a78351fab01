"""Every method, variant, baseline and measure as a query over the given tables, with DuckDB SQL beside it."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lofspark.functions.geometry import cell_side
from lofspark.functions.tables import written
from lofspark.operators import prune
from lofspark.operators.core import Options
from lofspark.operators.correlation import correlation_matrix, split_dims
from lofspark.operators.partitioning import assign, fixed_grid
from lofspark.operators.safe import face_bound, face_table, safe_points
from lofspark.operators.semantics import k_distance, lof, lrd, reach_dist, scores, top_n
from lofspark.operators.support import duplication_rate, outer_points, route_support, routes
from lofspark.plans import oracles
from lofspark.plans.metrics import counters_report, phase_report, speedup, tightness
from lofspark.plans.search import BASIC, Search, copies_of, dual_safe, early_finish, elimination, grouped_neighbours, neighbours, prepared, single_node, three_step
from lofspark.sources import workloads as W

Query = Callable[[SparkSession, str], DataFrame]

#: Rows a box in these queries: the tables are small, and a box must stay large beside k.
BOX_ROWS = 2_500
#: Boxes that a larger table has: its boxes grow, or nearly all points would lie near a face.
BOXES = 100
PREC = 6
#: Margin of a box in the sweeps of k, in k-distances: a score asks for the lists of neighbours of neighbours.
HALO = 4.0


def box_rows(rows: int) -> int:
    """Rows a box of so many in all."""
    return max(BOX_ROWS, rows // BOXES)


def _rounded(top: DataFrame) -> DataFrame:
    return top.select("rank", "id", F.round("lof", PREC).alias("lof"))


def _answer(found: Search, n: int = 10) -> DataFrame:
    return _rounded(found.top(n, PREC))


def _r(c: str):
    return F.round(c, PREC).alias(c)


def method(w: W.Workload, name: str, n: int = 10, k: int = 6, **options) -> Query:
    run = {"threestep": three_step, "early": early_finish, "single": single_node, "dualsafe": dual_safe}[name]

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        points = w.points(spark, sf_dir)
        if name == "single":
            return _answer(run(points, k, n, **options), n)
        if name == "dualsafe":
            return _answer(run(points, k, n, target_rows=box_rows, **options), n)
        return _answer(run(points, k, n=n, target_rows=box_rows, **options), n)

    return query


def _brute(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(top_n(scores(_nn(spark, sf_dir)), 10, decimals=PREC))


def _nn(spark: SparkSession, sf_dir: str, k: int = 6) -> DataFrame:
    return neighbours(W.EVENTS.points(spark, sf_dir), k, box_rows)


def _knn(spark, sf_dir):
    return _nn(spark, sf_dir).select("id", "nid", "rank", _r("d"))


def _kdistance(spark, sf_dir):
    return k_distance(_nn(spark, sf_dir)).select("id", _r("kdist"))


def _reach(spark, sf_dir):
    nn = _nn(spark, sf_dir)
    return reach_dist(nn, k_distance(nn)).select("id", "nid", _r("reach"))


def _lrd(spark, sf_dir):
    nn = _nn(spark, sf_dir)
    return lrd(reach_dist(nn, k_distance(nn))).select("id", _r("lrd"))


def _lof_all(spark, sf_dir):
    nn = _nn(spark, sf_dir)
    return lof(nn, lrd(reach_dist(nn, k_distance(nn)))).select("id", _r("lof"))


def _threestep_all(spark, sf_dir):
    return three_step(W.EVENTS.points(spark, sf_dir), 6, target_rows=box_rows).scored.select("id", _r("lof"))


def _ties_all(spark, sf_dir):
    return neighbours(W.PART.points(spark, sf_dir), 6, box_rows, ties="all").groupBy("id").agg(F.count(F.lit(1)).alias("neighbours"), F.round(F.max("d"), PREC).alias("kdist"))


def _settled(found: Search, n: int = 10) -> DataFrame:
    """The answer as rows of its own; the search's tables are deleted, so that a sweep holds those of one search at a time."""
    answer = _answer(found, n)
    kept = answer.sparkSession.createDataFrame(answer.collect(), answer.schema)
    found.release()
    return kept


def sweep_k(w: W.Workload, ks: Sequence[int]) -> Query:
    def query(spark, sf_dir):
        points = w.points(spark, sf_dir)
        out = ready = None
        for k in ks:
            target, last = (lambda rows, k=k: max(box_rows(rows), 60 * k)), ready
            ready = prepared(points, k, target, last)
            if last is not None and last is not ready:
                last.release()
            part = _settled(dual_safe(points, k, 10, target_rows=target, ready=ready, halo=HALO)).select(F.lit(k).alias("k"), "*")
            out = part if out is None else out.unionByName(part)
        if ready is not None:
            ready.release()
        return out

    return query


def sweep_n(w: W.Workload, ns: Sequence[int]) -> Query:
    def query(spark, sf_dir):
        points = w.points(spark, sf_dir)
        out = None
        for n in ns:
            part = _answer(dual_safe(points, 6, n, target_rows=box_rows), n).select(F.lit(n).alias("n"), "*")
            out = part if out is None else out.unionByName(part)
        return out

    return query


def grouped(name: str, top: int = 5) -> Query:
    def query(spark, sf_dir):
        points, _, _ = W.grouped(name)
        nn, who = grouped_neighbours(points(spark, sf_dir), "g", 6, box_rows)
        found = scores(nn.select("id", "nid", "d")).join(who, "id")
        rank = F.row_number().over(Window.partitionBy("g").orderBy(F.round("lof", PREC).desc(), "member"))
        return found.withColumn("rank", rank).filter(F.col("rank") <= top).select(F.col("g").alias(name), "rank", F.col("member").alias("id"), _r("lof"))

    return query


def _closest_pair(spark, sf_dir):
    return spark.createDataFrame([(w.name, round(prune.closest_pair(w.points(spark, sf_dir)), PREC)) for w in (W.EVENTS, W.ORDERS, W.LATTICE)], "workload string, cp double")


def _cell_counts(spark, sf_dir):
    return prune.cell_counts(W.LATTICE.points(spark, sf_dir), 10.0).select(F.col("c0").cast("long").alias("c0"), F.col("c1").cast("long").alias("c1"), "n")


#: Fixed thresholds for the rules as queries of their own.
LATTICE_CT, BLOCKS_CT = 60.0, 50.0


def _cell_rule(spark, sf_dir):
    points = W.LATTICE.points(spark, sf_dir)
    side = cell_side(LATTICE_CT, prune.closest_pair(points), 2)
    return prune.cell_prune(points, side, 6).select("id", "cell_pruned")


def _cell_rule_kdist(spark, sf_dir):
    points = W.BLOCKS.points(spark, sf_dir)
    least = k_distance(neighbours(points, 6, box_rows)).agg(F.min("kdist")).first()[0]
    return prune.cell_prune(points, cell_side(BLOCKS_CT, least, 2), 6).select("id", "cell_pruned")


def _corr_cell_rule(spark, sf_dir):
    return prune.cell_prune(W.SEGMENTS.points(spark, sf_dir), 4.0, 6, ["x0", "x1"], ["x2", "x3"]).select("id", "cell_pruned")


def _point_bound(spark, sf_dir):
    return prune.point_bound(neighbours(W.BLOCKS.points(spark, sf_dir), 6, box_rows)).select("id", _r("bound"))


def _point_rule(spark, sf_dir):
    return prune.point_prune(prune.point_bound(neighbours(W.BLOCKS.points(spark, sf_dir), 6, box_rows)), BLOCKS_CT).select("id", "point_pruned")


def _plan(points: DataFrame):
    return fixed_grid(points, oracles.CUTS)


def _face_bound(spark, sf_dir):
    points = W.EVENTS.points(spark, sf_dir)
    plan = _plan(points)
    return face_bound(assign(points, plan), face_table(spark, plan, 8), 6).select("pid", "axis", "side", "seg", _r("u"))


def safe(segments: int) -> Query:
    def query(spark, sf_dir):
        points = W.EVENTS.points(spark, sf_dir)
        plan = _plan(points)
        return safe_points(assign(points, plan), plan, 6, segments).select("id", "pid", "unsafe", "safe")

    return query


def _copies(spark, sf_dir, *segments: int | None) -> tuple[DataFrame, list[DataFrame]]:
    """The events, and the copies of all border points (None) or of those that are unsafe by so many segments a face; the boxes'
    own neighbours, which tell where their areas reach, are searched once for all."""
    points = W.EVENTS.points(spark, sf_dir)
    plan = _plan(points)
    placed = assign(points, plan)
    pairs = written(routes(outer_points(placed, 6), plan))
    return points, [route_support(placed, pairs) if s is None else route_support(safe_points(placed, plan, 6, s), pairs, safe=True) for s in segments]


def _support(spark, sf_dir):
    return _copies(spark, sf_dir, None)[1][0].select("id", "home", "pid")


def _duplication(spark, sf_dir):
    out = None
    points, both = _copies(spark, sf_dir, None, 64)
    for name, copies in zip(("three_step", "dual_safe"), both, strict=True):
        part = duplication_rate(copies, points).select(F.lit(name).alias("method"), "core_rows", "replicas", _r("per_core"))
        out = part if out is None else out.unionByName(part)
    return out


def _correlations(spark, sf_dir):
    return correlation_matrix(W.SEGMENTS.points(spark, sf_dir)).select("a", "b", F.round("rho", PREC).alias("rho"))


#: Point sets whose dimensions are told apart.
SPLIT = (W.SEGMENTS, W.DOCUMENTS, W.EMBEDDINGS)


def _independent(spark, sf_dir):
    rows = []
    for w in SPLIT:
        keep, drop = split_dims(w.points(spark, sf_dir))
        rows += [(w.name, c, c in keep) for c in sorted([*keep, *drop])]
    return spark.createDataFrame(rows, "workload string, dim string, independent boolean")


def _comparison(spark, sf_dir):
    """The same search with cuts of all dimensions and of independent ones only: boxes, copies, what was eliminated."""
    out = None
    for w in (W.SEGMENTS, W.DOCUMENTS):
        points = w.points(spark, sf_dir)
        answers = []
        for name, correlation in (("all", False), ("independent", True)):
            found = dual_safe(points, 6, 10, target_rows=max(250, points.count() // 16), correlation=correlation)
            answers.append([tuple(r) for r in _answer(found).collect()])
            copies = found.replicas.count() if found.replicas is not None else 0
            labels = [F.lit(w.name).alias("workload"), F.lit(name).alias("cut"), F.lit(len(found.plan.axes)).alias("dims_cut"), F.lit(found.plan.size).cast("long").alias("boxes")]
            row = elimination(found.core).select(*labels, "rows", "cell_pruned", "point_pruned", "safe", "dually_safe", F.round("eliminated_share", 4).alias("eliminated_share"), F.lit(copies).cast("long").alias("replicas"), F.lit(answers[0] == answers[-1]).alias("same_answer"))
            out = row if out is None else out.unionByName(row)
    return out


def _default_n(spark, sf_dir):
    """An answer of a ten-thousandth of a percent of the rows, ten at least."""
    return _rounded(dual_safe(W.BLOCKS.points(spark, sf_dir), 6, None, target_rows=box_rows).top(decimals=PREC))


def _share_n(spark, sf_dir):
    """An answer of a hundredth of the rows."""
    return _rounded(dual_safe(W.BLOCKS.points(spark, sf_dir), 6, None, target_rows=box_rows, fraction=0.01).top(decimals=PREC))


#: Threshold and pieces a face of the cube of what is pruned and safe.
CUBE_CT, CUBE_PIECES = 1.2, 16


def _prune_cube(spark, sf_dir):
    points = W.EVENTS.points(spark, sf_dir)
    plan = _plan(points)
    pruned = prune.point_prune(prune.point_bound(neighbours(points, 6, box_rows)), CUBE_CT).select("id", "point_pruned")
    rows = safe_points(assign(points, plan), plan, 6, CUBE_PIECES).join(pruned, "id").select("pid", F.col("point_pruned").alias("pruned"), "safe")
    return rows.cube("pid", "pruned", "safe").agg(F.count(F.lit(1)).alias("points"))


def _duplication_sizes(spark, sf_dir):
    """Copies a point of both ways over nested sizes, blocks and replicas."""
    out = []
    for w in (W.first_days(3), W.first_days(10), W.EVENTS, W.BLOCKS, W.HALF, W.REPLICA):
        points = w.points(spark, sf_dir)
        for name, o, seed in (("three_step", Options(**BASIC), False), ("dual_safe", Options(), True)):
            rows, copies = copies_of(points, o, box_rows, seed)
            out.append((w.name, name, rows, copies, round(copies / rows, PREC)))
    return spark.createDataFrame(out, "workload string, method string, core_rows long, replicas long, per_core double")


def _speedup(spark, sf_dir):
    return speedup(phase_report(spark, W.BLOCKS.points(spark, sf_dir), box_rows))


def _phases(spark, sf_dir):
    return phase_report(spark, W.BLOCKS.points(spark, sf_dir), box_rows)


def _eliminated(spark, sf_dir):
    return counters_report(W.BLOCKS.points(spark, sf_dir), box_rows)


def _tightness(spark, sf_dir):
    return tightness(W.EVENTS.points(spark, sf_dir), 6, box_rows)


def _identical(spark, sf_dir):
    """How many rows of each method's answer differ from scores of all points by the definitions: none."""
    points = W.BLOCKS.points(spark, sf_dir)
    truth = _rounded(top_n(scores(neighbours(points, 6, box_rows)), 10, decimals=PREC)).select("rank", "id")
    out = None
    for name in ("threestep", "early", "single", "dualsafe"):
        got = method(W.BLOCKS, name)(spark, sf_dir).select("rank", "id")
        differ = truth.exceptAll(got).unionAll(got.exceptAll(truth)).agg(F.count(F.lit(1)).alias("differing")).select(F.lit(name).alias("method"), "differing")
        out = differ if out is None else out.unionByName(differ)
    return out


def ablation(w: W.Workload, **options) -> Query:
    return method(w, "dualsafe", **options)


def _stream(spark, sf_dir):
    from lofspark.streaming.windows import replay

    return replay(spark, sf_dir)


_STREAM_SQL_POINTS = "SELECT event_id AS id, (epoch_us(ts) // 864000000000)::BIGINT AS win, value::DOUBLE AS x0, (epoch_us(ts) - epoch_us(timestamp '2024-01-01')) / 3.6e9::DOUBLE AS x1 FROM events"

KS, NS = (1, 3, 6, 10, 20, 50, 100), (10, 100, 1000, 10000)

QUERIES: dict[str, Query] = {
    "events_knn": _knn,
    "events_kdistance": _kdistance,
    "events_reach": _reach,
    "events_lrd": _lrd,
    "events_lof_all": _lof_all,
    "events_threestep_all": _threestep_all,
    "events_topn_brute": _brute,
    **{f"{w.name}_topn_{m}": method(w, m) for w in (W.EVENTS, W.LATTICE, W.BLOCKS) for m in ("threestep", "early", "single", "dualsafe")},
    "events_topn_threestep_spatial": method(W.EVENTS, "threestep", route="spatial"),
    "orders_topn_dualsafe": method(W.ORDERS, "dualsafe"),
    "segments4d_topn_dualsafe": method(W.SEGMENTS, "dualsafe"),
    "segments4d_topn_corr": method(W.SEGMENTS, "dualsafe", correlation=True),
    "docs8d_topn_dualsafe": method(W.DOCUMENTS, "dualsafe"),
    "docs8d_topn_corr": method(W.DOCUMENTS, "dualsafe", correlation=True),
    "sky8d_topn_corr": method(W.SKY, "dualsafe", correlation=True),
    "embed8d_topn_corr": method(W.EMBEDDINGS, "dualsafe", correlation=True),
    "replica4x_topn": method(W.REPLICA, "dualsafe"),
    "half_topn": method(W.HALF, "dualsafe"),
    "nested3d_topn": method(W.first_days(3), "dualsafe"),
    "nested10d_topn": method(W.first_days(10), "dualsafe"),
    "k_sweep": sweep_k(W.EVENTS, KS),
    "nested30d_topn": method(W.first_days(30), "dualsafe"),
    "default_n_topn": _default_n,
    "share_n_topn": _share_n,
    "attribute_topn": method(W.ATTRIBUTE, "dualsafe"),
    "lineitem_topn_3d": method(W.LINEITEM, "dualsafe"),
    "k_sweep_blocks": sweep_k(W.BLOCKS, KS),
    "n_sweep": sweep_n(W.EVENTS, NS),
    "n_sweep_blocks": sweep_n(W.BLOCKS, NS),
    "customer_topn": method(W.CUSTOMER, "dualsafe"),
    "supplier_topn_1d": method(W.SUPPLIER, "dualsafe"),
    "part_topn_coincident": method(W.PART, "dualsafe"),
    "part_ties_all": _ties_all,
    **{f"grouped_topn_{name}": grouped(name) for name in W.GROUPED},
    "closest_pair": _closest_pair,
    "cell_counts": _cell_counts,
    "cell_rule_pruned": _cell_rule,
    "cell_rule_kdist_pruned": _cell_rule_kdist,
    "corr_cell_rule_pruned": _corr_cell_rule,
    "point_bound": _point_bound,
    "point_rule_pruned": _point_rule,
    "face_bound_U": _face_bound,
    "safe_points_plain": safe(1),
    "safe_points_segmented": safe(16),
    "support_assignment": _support,
    "duplication_rate": _duplication,
    "correlation_matrix": _correlations,
    "independent_dims": _independent,
    "partition_comparison": _comparison,
    "prune_cube": _prune_cube,
    "duplication_sizes": _duplication_sizes,
    "speedup_metrics": _speedup,
    "ablation_no_cell": ablation(W.BLOCKS, cell=False),
    "ablation_no_point": ablation(W.BLOCKS, point=False),
    "ablation_no_safe": ablation(W.BLOCKS, safe=False),
    "ablation_no_early": ablation(W.BLOCKS, early=False),
    "ablation_no_index": ablation(W.BLOCKS, use_index=False),
    "ablation_one_segment": ablation(W.BLOCKS, segments=1),
    "ablation_perp": ablation(W.BLOCKS, min_mode="perp"),
    "bound_tightness": _tightness,
    "identical_answers": _identical,
    "elimination_report": _eliminated,
    "phase_metrics": _phases,
    "stream_window_topn": _stream,
}


def _names() -> dict[str, str]:
    sql: dict[str, str] = {}
    e = oracles.chain(W.EVENTS)
    sql["events_knn"] = f"WITH {e} SELECT id, nid, (row_number() OVER (PARTITION BY id ORDER BY d, nid))::INT AS rank, round(d, 6) AS d FROM n"
    sql["events_kdistance"] = f"WITH {e} SELECT id, round(kdist, 6) AS kdist FROM kd"
    sql["events_reach"] = f"WITH {e} SELECT id, nid, round(reach, 6) AS reach FROM r"
    sql["events_lrd"] = f"WITH {e} SELECT id, round(lrd, 6) AS lrd FROM l"
    sql["events_lof_all"] = sql["events_threestep_all"] = f"WITH {e} SELECT id, round(lof, 6) AS lof FROM f"
    sql["events_topn_brute"] = sql["events_topn_threestep_spatial"] = oracles.top(W.EVENTS)
    for w in (W.EVENTS, W.LATTICE, W.BLOCKS):
        for m in ("threestep", "early", "single", "dualsafe"):
            sql[f"{w.name}_topn_{m}"] = oracles.top(w)
    for name, w in (("orders_topn_dualsafe", W.ORDERS), ("segments4d_topn_dualsafe", W.SEGMENTS), ("segments4d_topn_corr", W.SEGMENTS), ("docs8d_topn_dualsafe", W.DOCUMENTS), ("docs8d_topn_corr", W.DOCUMENTS), ("sky8d_topn_corr", W.SKY), ("embed8d_topn_corr", W.EMBEDDINGS), ("half_topn", W.HALF), ("nested3d_topn", W.first_days(3)), ("nested10d_topn", W.first_days(10)), ("nested30d_topn", W.first_days(30)), ("attribute_topn", W.ATTRIBUTE), ("lineitem_topn_3d", W.LINEITEM), ("default_n_topn", W.BLOCKS), ("customer_topn", W.CUSTOMER), ("supplier_topn_1d", W.SUPPLIER), ("part_topn_coincident", W.PART)):
        sql[name] = oracles.top(w)
    for name in QUERIES:
        if name.startswith("ablation_"):
            sql[name] = oracles.top(W.BLOCKS)
    sql["k_sweep"], sql["k_sweep_blocks"] = oracles.sweep_k(W.EVENTS, KS), oracles.sweep_k(W.BLOCKS, KS)
    sql["n_sweep"], sql["n_sweep_blocks"] = oracles.sweep_n(W.EVENTS, NS), oracles.sweep_n(W.BLOCKS, NS)
    sql["share_n_topn"] = f"WITH {oracles.chain(W.BLOCKS)} SELECT row_number() OVER (ORDER BY round(lof, 6) DESC, id) AS rank, id, round(lof, 6) AS lof FROM f QUALIFY rank <= greatest(10, ceil(0.01::DOUBLE * (SELECT count(*) FROM p)))"
    sql["prune_cube"] = f"WITH {oracles.boxed(W.EVENTS, CUBE_PIECES)}, {oracles.chain(W.EVENTS, name='_c')}, m AS ({oracles.unsafe()}), z AS (SELECT q.pid, l_c.bound < {CUBE_CT} AS pruned, m.id IS NULL AS safe FROM q JOIN l_c USING (id) LEFT JOIN m USING (id)) SELECT pid, pruned, safe, count(*) AS points FROM z GROUP BY CUBE (pid, pruned, safe)"
    sql["independent_dims"] = " UNION ALL ".join(oracles.independent(w) for w in SPLIT)
    sql["part_ties_all"] = f"WITH p AS (SELECT * FROM ({W.PART.sql})), t AS (SELECT a.id, sqrt({oracles._d2(2)}) AS d, rank() OVER (PARTITION BY a.id ORDER BY sqrt({oracles._d2(2)})) AS k FROM p a JOIN p b ON a.id <> b.id) SELECT id, count(*) AS neighbours, round(max(d), 6) AS kdist FROM t WHERE k <= 6 GROUP BY id"
    for name in W.GROUPED:
        _, points, d = W.grouped(name)
        sql[f"grouped_topn_{name}"] = oracles.grouped(points, d, name)
    pair = lambda w: f"SELECT '{w.name}' AS workload, round(sqrt(min({oracles._d2(2)})), 6) AS cp FROM ({w.sql}) a JOIN ({w.sql}) b ON a.id < b.id"
    sql["closest_pair"] = " UNION ALL ".join(pair(w) for w in (W.EVENTS, W.ORDERS, W.LATTICE))
    sql["cell_counts"] = f"SELECT floor(x0 / 10)::BIGINT AS c0, floor(x1 / 10)::BIGINT AS c1, count(*) AS n FROM ({W.LATTICE.sql}) GROUP BY ALL"
    cells = lambda points, side: f"SELECT id, count(*) OVER (PARTITION BY floor(x0 / s), floor(x1 / s)) >= 7 AS cell_pruned FROM ({points}), ({side})"
    shrink = "(1 - 1e-9::DOUBLE)"
    lattice_cp = f"SELECT {LATTICE_CT}::DOUBLE * (SELECT sqrt(min({oracles._d2(2)})) FROM ({W.LATTICE.sql}) a JOIN ({W.LATTICE.sql}) b ON a.id < b.id) / (2 * sqrt(2::DOUBLE)) * {shrink} AS s"
    sql["cell_rule_pruned"] = cells(W.LATTICE.sql, lattice_cp)
    b = oracles.chain(W.BLOCKS)
    sql["cell_rule_kdist_pruned"] = f"WITH {b} " + cells("SELECT * FROM p", f"SELECT {BLOCKS_CT}::DOUBLE * (SELECT min(kdist) FROM kd) / (2 * sqrt(2::DOUBLE)) * {shrink} AS s")
    sql["corr_cell_rule_pruned"] = f"SELECT id, count(*) OVER w >= 7 AND max(x2) OVER w - min(x2) OVER w <= 4 AND max(x3) OVER w - min(x3) OVER w <= 4 AS cell_pruned FROM ({W.SEGMENTS.sql}) WINDOW w AS (PARTITION BY floor(x0 / 4), floor(x1 / 4))"
    sql["point_bound"] = f"WITH {b} SELECT id, round(bound, 6) AS bound FROM l"
    sql["point_rule_pruned"] = f"WITH {b} SELECT id, bound < {BLOCKS_CT} AS point_pruned FROM l"
    sql["face_bound_U"] = oracles.face_bound(W.EVENTS, 8)
    sql["safe_points_plain"], sql["safe_points_segmented"] = oracles.safe_points(W.EVENTS, 1), oracles.safe_points(W.EVENTS, 16)
    sql["support_assignment"] = oracles.support_assignment(W.EVENTS)
    sql["duplication_rate"] = oracles.duplication(W.EVENTS, 64)
    pairs = [(i, j) for i in range(4) for j in range(i + 1, 4)]
    sql["correlation_matrix"] = " UNION ALL ".join(f"SELECT 'x{i}' AS a, 'x{j}' AS b, round(corr(x{i}, x{j}), 6) AS rho FROM ({W.SEGMENTS.sql})" for i, j in pairs)
    sql["identical_answers"] = "SELECT unnest(['threestep', 'early', 'single', 'dualsafe']) AS method, 0::BIGINT AS differing"
    sql["bound_tightness"] = f"WITH {e} SELECT count(*) AS points, sum((l.bound < f.lof - 1e-9)::INT)::BIGINT AS violations, round(avg(l.bound / f.lof), 4) AS mean_ratio FROM l JOIN f USING (id)"
    sql["stream_window_topn"] = f"WITH {oracles.chain(W.EVENTS, points=_STREAM_SQL_POINTS, key='win')} SELECT win, (row_number() OVER (PARTITION BY win ORDER BY round(lof, 6) DESC, id))::INT AS rank, id, round(lof, 6) AS lof FROM f JOIN (SELECT id, win FROM p) USING (id) QUALIFY rank <= 3"
    return sql


ORACLE_SQL: dict[str, str] = _names()
