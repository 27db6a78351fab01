"""The distributed search: core phase, support phase, densities, scores, top-N.

The three baselines and the dual-safe method are the same plan with different options, so what they cost can be compared:

* three-step pipeline: no pruning, no early finish, every border point is copied;
* early-finish pipeline: scores that are final inside a box leave at once;
* single-node pruner: one box, with cell and point pruning (bounded by ``max_rows``);
* dual-safe: pruning in every box, and only points that are unsafe towards a box are copied to it.
"""

from __future__ import annotations

import gc
import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lofspark.functions import kernels, tables
from lofspark.functions.tables import array2d, coords, matrix, remove, shuffled_bytes, written
from lofspark.operators.core import FINISHED, RETAINED, BoxState, Options, core_phase, counters, inside, lowered, support_phase
from lofspark.operators.correlation import hull_lines, split_sample
from lofspark.operators.halo import margins, with_halo
from lofspark.operators.partitioning import GridPlan, Rows, assign, by_box, plan_grid, sample_of, size_and_extent
from lofspark.operators.prune import quotient
from lofspark.operators.semantics import inverse, least_size, nth_score, ratio, top_n
from lofspark.operators.support import route_support, routes

INF = float("inf")


@dataclass
class Search:
    """A finished search: the scores that were kept, its tables, and what each phase took (seconds, shuffled bytes).

    ``best`` has the ``n`` largest scores and those that might tie with them; the answer is ranked from it.
    """

    scored: DataFrame
    core: DataFrame
    replicas: DataFrame | None
    plan: GridPlan
    ct: float
    n: int
    best: DataFrame
    phases: list[tuple[str, float, int | None]] = field(default_factory=list)
    paths: list[str] = field(default_factory=list)

    def release(self) -> None:
        """Delete the tables of this search; its DataFrames can't be read after that."""
        remove(self.core.sparkSession, self.paths)
        gc.collect()
        self.core.sparkSession._jvm.System.gc()  # Spark deletes shuffles when nothing refers to them any more

    def top(self, n: int | None = None, decimals: int | None = None) -> DataFrame:
        """The n largest scores with their rank, by default as many as were asked for."""
        n = self.n if n is None else n
        return top_n(self.best if n <= self.n else self.scored, n, decimals=decimals)


class _Clock:
    def __init__(self, spark):
        self.phases: list[tuple[str, float, int | None]] = []
        self.spark, self.at, self.bytes = spark, time.perf_counter(), shuffled_bytes(spark)

    def lap(self, phase: str) -> None:
        now, moved = time.perf_counter(), shuffled_bytes(self.spark)
        self.phases.append((phase, now - self.at, None if moved is None else moved - self.bytes))
        self.at, self.bytes = time.perf_counter(), moved


def _exploded(rows: DataFrame, *lists: str) -> DataFrame:
    names = ["nid", "nd", *lists]
    return rows.select("id", F.explode(F.arrays_zip(*names)).alias("e")).select("id", *[F.col(f"e.{n}").alias(n) for n in names])


def densities(rows: DataFrame, known: DataFrame) -> DataFrame:
    """(id, lrd, bound) of ``rows``; what they lack of neighbours comes from ``known`` (id, kdist, nn1) by id."""
    each = _exploded(rows, "n_kdist", "n_nn1")
    have = each.filter(~F.isnan("n_kdist")).select("id", F.greatest("nd", "n_kdist").alias("reach"), F.col("n_nn1").alias("nn1"))
    far = known.select(F.col("id").alias("nid"), "kdist", "nn1")
    got = each.filter(F.isnan("n_kdist")).select("id", "nid", "nd").join(far, "nid").select("id", F.greatest("nd", "kdist").alias("reach"), "nn1")
    both = have.unionByName(got).groupBy("id").agg(F.avg("reach").alias("mean"), F.max("reach").alias("most"), F.min("nn1").alias("least"))
    return both.select("id", inverse(F.col("mean")).alias("lrd"), quotient(F.col("most"), F.col("least")).alias("bound"))


def factors(rows: DataFrame, density: DataFrame) -> DataFrame:
    """(id, lof) of ``rows`` (id, lists, lrd); neighbours' densities that aren't in the row come by id."""
    each = _exploded(rows.select("id", "nid", "nd", "n_lrd"), "n_lrd").select("id", "nid", "n_lrd")
    have = each.filter(~F.isnan("n_lrd")).select("id", F.col("n_lrd").alias("theirs"))
    far = density.select(F.col("id").alias("nid"), F.col("lrd").alias("theirs"))
    got = each.filter(F.isnan("n_lrd")).select("id", "nid").join(far, "nid").select("id", "theirs")
    own = rows.select("id", F.col("lrd").alias("own"))
    return have.unionByName(got).join(own, "id").groupBy("id").agg(F.avg(ratio(F.col("theirs"), F.col("own"))).alias("lof"))


#: Answer sizes up to which candidates are scored on the driver; more are scored where they are.
FEW = 2_000


def seed_threshold(assigned: DataFrame, plan: GridPlan, o: Options, rows: int, boxes: int = 16) -> float:
    """A lower bound of the N-th score: the N-th largest of some exact scores, from the boxes of the largest area.

    For a small N, in each box the points with the fewest others around them are candidates, of which those of the largest
    scores by local neighbours go on.  Some of these scores are final inside their box; if they don't make a threshold near
    the guess, the others' exact scores take three bounded neighbour queries, each to the boxes that its balls touch.  For a large N those scores are taken that are final inside a box, of boxes with several times N points.
    """
    lo, hi = plan.bounds()
    ends = np.array(plan.extent)
    sides = np.minimum(hi, ends[:, 1]) - np.maximum(lo, ends[:, 0])
    area = np.prod(np.maximum(sides[:, list(plan.axes)], 0.0), axis=1)
    if o.n > FEW:
        boxes = max(boxes, -(-6 * o.n * plan.size // max(rows, 1)))
    chosen = np.argsort(-area, kind="stable")[:boxes].tolist()
    part = assigned if len(chosen) == plan.size else assigned.filter(F.col("pid").isin(chosen))
    if o.n > FEW:
        done = written(core_phase(part, plan, Options(k=o.k, n=o.n, **{**BASIC, "early": True})).filter(F.col("kind") == FINISHED).select("lof"))
        return nth_score(done, o.n)
    take = o.n + max(8, o.n // 2)
    d, xs = plan.dims, coords(assigned)
    shared = assigned.sparkSession.sparkContext.broadcast(plan)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        box = shared.value.box(key[0].as_py())
        state = BoxState(table.column("id").to_numpy(), matrix(table, xs), o.k)
        some = kernels.sparsest(state.x, 4 * take, o.k)
        state.ensure(some)
        state.ensure(state.around(some))
        near = state.around(some)
        state.ensure(state.around(near))
        reach = np.maximum(state.nd, np.where(state.nn >= 0, state.kdist[state.nn], INF))
        lrd = kernels.divide(np.ones(len(reach)), reach.mean(axis=1))
        guess = kernels.divide(lrd[state.nn[some]], lrd[some][:, None]).mean(axis=1)
        guess[~np.isfinite(guess)] = 0.0
        final = state.have & inside(state.x, state.kdist, box.lo, box.hi)
        settled = final & np.all(np.where(state.nn >= 0, final[state.nn], False), axis=1)
        exact = settled[some] & np.all(np.where(state.nn[some] >= 0, settled[state.nn[some]], False), axis=1)
        order = np.argsort(-guess, kind="stable")[:take]
        at = some[order]
        return pa.table({"id": pa.array(state.ids[at]), "x": array2d(state.x[at], pa.float64()), "kdist": pa.array(state.kdist[at]), "guess": pa.array(guess[order]), "exact": pa.array(exact[order])})

    found = by_box(part.select("pid", "id", *xs), len(chosen)).groupBy("pid").applyInArrow(run, "id long, x array<double>, kdist double, guess double, exact boolean").orderBy(F.desc("guess"), "id").limit(take).collect()
    if len(found) < o.n:
        return 0.0
    known = [r["guess"] for r in found if r["exact"]]
    if len(known) >= o.n and sorted(known)[-o.n] >= 0.7 * sorted(r["guess"] for r in found)[-o.n]:
        return float(sorted(known)[-o.n])
    left = [r for r in found if not r["exact"]]
    ids, x = np.array([r["id"] for r in left], dtype=np.int64), np.array([r["x"] for r in left]).reshape(-1, d)
    exact = exact_scores(assigned, plan, ids, x, np.array([r["kdist"] for r in left]), o.k)
    return float(np.sort(np.concatenate([known, exact]))[-o.n])


def nearest_of(assigned: DataFrame, plan: GridPlan, ids: np.ndarray, x: np.ndarray, radius: np.ndarray, k: int, wide: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Exact neighbours (ids, coordinates, distances) of a bounded set of queries that lie within ``radius`` of each.

    Only boxes that a query's ball touches are read; each searches its own points, and the lists are merged.  A ``wide`` radius
    is narrowed first: the k-th distance inside a query's own box bounds its ball, which then touches few other boxes.
    """
    d = plan.dims
    parts: list[tuple[np.ndarray, ...]] = []
    done: list[int | None] = [None] * len(ids)
    if wide and plan.size > 1:
        home: dict[int, list[int]] = {}
        for q, at in enumerate(x):
            done[q] = plan.touching(at, at)[0]
            home.setdefault(done[q], []).append(q)
        parts.append(_search_boxes(assigned, home, ids, x, radius, k, d))
        q, _, nd, _ = parts[0]
        full = np.flatnonzero(np.bincount(q, minlength=len(ids)) >= k)
        most = np.zeros(len(ids))
        np.maximum.at(most, q, nd)
        radius = radius.copy()
        radius[full] = np.minimum(radius[full], most[full] * (1 + 1e-9) + 1e-300)
    asked: dict[int, list[int]] = {}
    for q, (at, r) in enumerate(zip(x, radius.tolist(), strict=True)):
        for pid in plan.touching(at - r, at + r):
            if pid == done[q]:
                continue
            box = plan.box(pid)
            gap = np.maximum(np.maximum(np.array(box.lo) - at, at - np.array(box.hi)), 0.0)
            if (gap * gap).sum() <= r * r * (1 + 1e-9):
                asked.setdefault(pid, []).append(q)
    if asked:
        parts.append(_search_boxes(assigned, asked, ids, x, radius, k, d))
    q, nid, nd, nx = (np.concatenate(c) for c in zip(*parts, strict=True))
    order = np.lexsort((nid, nd, q))
    q, nid, nd, nx = q[order], nid[order], nd[order], nx[order]
    first = np.searchsorted(q, np.arange(len(ids)))
    at = first[:, None] + np.arange(k)[None, :]
    return nid[at], nx[at], nd[at]


def _search_boxes(assigned: DataFrame, asked: dict[int, list[int]], ids: np.ndarray, x: np.ndarray, radius: np.ndarray, k: int, d: int) -> tuple[np.ndarray, ...]:
    """(query, id, distance, coordinates) of the up to k nearest points that each of the boxes has for the queries asked of it."""
    touched = {pid: np.array(q) for pid, q in asked.items()}
    shared = assigned.sparkSession.sparkContext.broadcast((touched, ids, x, radius))
    xs = coords(assigned)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        where, qid, qx, qr = shared.value
        hit = where[key[0].as_py()]
        own, y = table.column("id").to_numpy(), matrix(table, xs)
        nid, nd = kernels.Index(own, y).search(qid[hit], qx[hit], k, qr[hit])
        order = np.argsort(own, kind="stable")
        row, rank = np.nonzero(nid >= 0)
        at = order[np.searchsorted(own[order], nid[row, rank])]
        return pa.table({"q": pa.array(hit[row]), "nid": pa.array(nid[row, rank]), "d": pa.array(nd[row, rank]), "x": array2d(y[at], pa.float64())})

    part = assigned.select("pid", "id", *xs).filter(F.col("pid").isin(list(touched)))
    found = by_box(part, len(touched)).groupBy("pid").applyInArrow(run, "q long, nid long, d double, x array<double>").toArrow().combine_chunks()
    nx = found.column("x").combine_chunks()
    return *(found.column(c).to_numpy() for c in ("q", "nid", "d")), nx.flatten().to_numpy(zero_copy_only=False).reshape(-1, d)


def exact_scores(assigned: DataFrame, plan: GridPlan, ids: np.ndarray, x: np.ndarray, radius: np.ndarray, k: int) -> np.ndarray:
    """Exact scores of a bounded set of points; ``radius`` is at least each one's k-distance."""

    def hop(x: np.ndarray, nid: np.ndarray, nx: np.ndarray, nd: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The neighbours as queries: the ball of a neighbour that holds the asking point's list."""
        flat, first = np.unique(nid.ravel(), return_index=True)
        wide = (nd + nd[:, -1:]).ravel()
        least = np.full(len(flat), INF)
        np.minimum.at(least, np.searchsorted(flat, nid.ravel()), wide)
        return flat, nx.reshape(-1, x.shape[1])[first], least * (1 + 1e-9) + 1e-300

    lists: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    qid, qx, qr = ids, x, radius
    for turn in range(3):
        nid, nx, nd = nearest_of(assigned, plan, qid, qx, qr, k, wide=turn > 0)
        for i, a, b in zip(qid.tolist(), nid, nd, strict=True):
            lists[i] = (a, b)
        nxt, nxt_x, nxt_r = hop(qx, nid, nx, nd)
        new = np.array([i not in lists for i in nxt.tolist()], dtype=bool)
        qid, qx, qr = nxt[new], nxt_x[new], nxt_r[new]
        if not len(qid):
            break

    def density(i: int) -> float:
        nid, nd = lists[i]
        mean = float(np.mean([max(d, lists[j][1][-1]) for j, d in zip(nid.tolist(), nd, strict=True)]))
        return INF if mean == 0 else 1 / mean

    out = []
    for i in ids.tolist():
        own = density(i)
        theirs = np.array([density(j) for j in lists[i][0].tolist()])
        out.append(float(kernels.divide(theirs, np.full(len(theirs), own)).mean()))
    return np.array(out)


@dataclass
class _Copied:
    """What the phases up to the copies of border points made."""

    o: Options
    plan: GridPlan
    rows: int
    core: DataFrame
    replicas: DataFrame | None
    ct: float
    clock: _Clock
    paths: list[str]
    margin: np.ndarray | None = None


@dataclass
class Prepared:
    """What searches of the same points and boxes share: number and extent, sample, plan and the points with their boxes."""

    size: tuple
    sample: np.ndarray
    plan: GridPlan
    assigned: DataFrame
    paths: list[str]

    def release(self) -> None:
        """Delete the points' table."""
        self.paths, done = [], self.paths
        if done:
            tables.remove(self.assigned.sparkSession, done)


def prepared(points: DataFrame, k: int, target_rows: Rows, given: Prepared | None = None) -> Prepared:
    """The preprocessing of a search of its own; ``given`` is of the same points, and returned if its plan is the same."""
    size = given.size if given else size_and_extent(points)
    sample = given.sample if given else sample_of(points, size[0])
    plan = plan_grid(points, None, target_rows, k, size, sample)
    if given and plan == given.plan:
        return given
    paths: list[str] = []
    return Prepared(size, sample, plan, written(assign(points, plan), paths), paths)


def _copied(points: DataFrame, o: Options, plan: GridPlan | None, target_rows: Rows, seed: bool, tau: float | None = None, fraction: float = 1e-6, whole: bool = False, ready: Prepared | None = None) -> _Copied:
    """Plan, threshold, core phase and the copies that boxes need, as in ``search``.

    Preprocessing reads the points for their number and extent, for a sample that the plan, the split of dimensions and
    the hulls' slopes come from, and, if some dimensions aren't cut, for the hulls.
    """
    clock = _Clock(points.sparkSession)
    size = ready.size if ready else size_and_extent(points)
    rows = size[0]
    if rows <= o.k:
        raise ValueError(f"{rows} points have no {o.k} neighbours each")
    o = o if o.n else o.without(n=least_size(rows, fraction))
    d, sample = len(coords(points)), ready.sample if ready else None
    plan = ready.plan if ready else plan
    if whole:
        plan = GridPlan(d, (), (), size[1])
    if sample is None and (plan is None or (o.safe and len(plan.axes) < d and plan.axes) or (o.halo and plan.axes)):
        sample = sample_of(points, rows)
    if plan is None:
        dims = None if tau is None else split_sample(sample, tau)
        o = o if dims is None else o.without(cell_dims=dims)
        plan = plan_grid(points, dims, target_rows, o.k, size, sample)
    paths: list[str] = []
    assigned = ready.assigned if ready else assign(points, plan)
    if plan.size > 1 and not ready:  # the seed and the core phase read it several times
        assigned = written(assigned, paths)
    lines = hull_lines(points, plan, sample) if o.safe and plan.axes and len(plan.axes) < d else None
    clock.lap("preprocessing")
    if seed and (o.cell or o.point) and o.ct == 0.0 and plan.size > 1:
        o = o.without(ct=lowered(seed_threshold(assigned, plan, o, rows)))
        clock.lap("seed threshold")
    margin = margins(plan, sample, rows, o.k, o.halo) if o.halo and plan.size > 1 else None
    core = written(core_phase(assigned if margin is None else with_halo(assigned, plan, margin), plan, o, lines, margin), paths)
    retained, finished = _kinds(core)
    best = [o.ct, core.agg(F.max("ct").alias("ct")).first()["ct"] or 0.0]
    if o.cell or o.point:
        best.append(lowered(nth_score(finished, o.n)))
    ct = max(best)
    clock.lap("core kNN")
    pairs = written(routes(retained.filter(~F.col("final")), plan), paths)
    met = pairs.count()
    replicas = route_support(retained.select("pid", "id", *coords(points), "unsafe"), pairs, o.safe, met) if met else None
    return _Copied(o, plan, rows, core, replicas, ct, clock, paths, margin)


def _kinds(core: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Retained rows and finished scores of the core phase."""
    return core.filter(F.col("kind") == RETAINED), core.filter(F.col("kind") == FINISHED).select("id", "lof")


def copies_of(points: DataFrame, o: Options, target_rows: Rows = 2_000_000, seed: bool = True) -> tuple[int, int]:
    """Points and the copies that a search of these options makes of them; nothing that comes after the copies is worked out."""
    found = _copied(points, o, None, target_rows, seed)
    copies = found.replicas.count() if found.replicas is not None else 0
    remove(points.sparkSession, found.paths)
    return found.rows, copies


def search(
    points: DataFrame,
    o: Options,
    plan: GridPlan | None = None,
    target_rows: Rows = 2_000_000,
    seed: bool = True,
    tau: float | None = None,
    route: str = "id",
    fraction: float = 1e-6,
    whole: bool = False,
    ready: Prepared | None = None,
) -> Search:
    """Run the plan.  points: id and x0.. (no nulls).  Every phase's result is a table in the shared folder.

    ``o.n`` of 0 stands for ``fraction`` of the rows.  ``tau``: only dimensions that are correlated with no kept one by this much
    or more are cut.  ``whole``: one box.  ``ready``: the preprocessing, if searches share it.
    """
    found = _copied(points, o, plan, target_rows, seed, tau, fraction, whole, ready)
    o, plan, core, replicas, ct, clock, paths = found.o, found.plan, found.core, found.replicas, found.ct, found.clock, found.paths
    retained, finished = _kinds(core)
    after = retained
    if replicas is not None:
        after = retained.filter("final").unionByName(support_phase(retained.filter(~F.col("final")), replicas, o.k, None if found.margin is None else (plan, found.margin)))
    after = written(after.drop("kind", "ct", "counters"), paths)
    clock.lap("support kNN")
    waits = after.filter("need_lof")
    asked = waits.select("id").union(waits.select(F.explode(F.filter(F.arrays_zip("nid", "n_lrd"), lambda e: F.isnan(e["n_lrd"]))).alias("e")).select(F.col("e.nid"))).distinct()
    open_lrd = after.filter(F.isnan("lrd")).join(asked, "id", "left_semi")
    spatial = route == "spatial" and replicas is not None
    if spatial:
        pairs = written(routes(after, plan), paths)
        lrds = _spatial(open_lrd, after.select("pid", "id", *coords(points), "unsafe", F.col("kdist").alias("value"), "nn1"), pairs, o, "density")
    else:
        lrds = densities(open_lrd, after)
    lrds = written(lrds, paths)
    clock.lap("LRD")
    new = lrds.select("id", F.col("lrd").alias("new_lrd"), "bound")
    ready = waits.join(new, "id", "left").withColumn("lrd", F.coalesce("new_lrd", "lrd"))
    if o.point:
        ready = ready.filter(F.col("bound").isNull() | (F.col("bound") >= ct))
    density = lrds.select("id", "lrd").unionByName(after.filter(~F.isnan("lrd")).select("id", "lrd"))
    if spatial:
        placed = after.select("pid", "id", *coords(points), "unsafe", "nn1").join(density.withColumnRenamed("lrd", "value"), "id")
        lofs = _spatial(ready, placed, pairs, o, "factor")
    else:
        lofs = factors(ready, density)
    scored = written(finished.unionByName(lofs), paths)
    clock.lap("LOF")
    floor = lowered(nth_score(scored, o.n))
    top = written(scored.filter(F.col("lof") >= floor) if floor > 0 else scored, paths)
    clock.lap("top-N")
    return Search(scored, core, replicas, plan, ct, o.n, top, clock.phases, paths)


def neighbours(points: DataFrame, k: int, target_rows: Rows = 2_000_000, ties: str = "exact") -> DataFrame:
    """(id, nid, d, rank) of every point: the core and support phases without pruning, so any number of rows.

    ``ties="all"`` keeps every tie of the k-th distance; equal distances then have equal ranks.
    """
    plan = plan_grid(points, None, target_rows, k)
    assigned, xs = assign(points, plan), coords(points)
    core = written(core_phase(assigned, plan, Options(k=k, **BASIC)))
    after = core.filter(F.col("kind") == RETAINED)
    opened = after.filter(~F.col("final"))
    pairs = written(routes(opened, plan))
    if met := pairs.count():
        replicas = route_support(after.select("pid", "id", *xs), pairs, count=met)
        after = after.filter("final").unionByName(support_phase(opened, replicas, k))
    after = written(after.select("pid", "id", *xs, "nid", "nd", "kdist"))
    if ties == "all":
        return written(_tied(after, plan, k))
    each = after.select("id", F.posexplode(F.arrays_zip("nid", "nd")).alias("at", "e"))
    return each.select("id", F.col("e.nid").alias("nid"), F.col("e.nd").alias("d"), (F.col("at") + 1).cast("int").alias("rank")).filter("nid >= 0")


#: Groups of one call at most; their keys are listed on the driver.
MAX_GROUPS = 100_000


def grouped_neighbours(points: DataFrame, key: str, k: int, target_rows: Rows = 2_000_000) -> tuple[DataFrame, DataFrame]:
    """Neighbours within groups, each a problem of its own, in one plan of any number of rows.

    points: id (unique in its group), ``key``, x0...  Returns (id, nid, d, rank) with ids of their own, and (id, member,
    key) that tells whose they are.  Groups are set so far apart along one more dimension that the plan cuts between
    them and no point reaches another group; one of k rows or fewer gives what neighbours it has.
    """
    spark, xs = points.sparkSession, coords(points)
    keys = [r[0] for r in points.select(key).distinct().limit(MAX_GROUPS + 1).collect()]
    if len(keys) > MAX_GROUPS:
        raise ValueError(f"more than {MAX_GROUPS} groups")
    _, extent = size_and_extent(points)
    apart = 4.0 * (1.0 + sum(hi - lo for lo, hi in extent))
    n = max(1, len(keys))
    kind = points.schema[key].dataType.simpleString()
    codes = spark.createDataFrame(list(zip(sorted(keys), range(n), strict=False)), f"_key {kind}, _code long")
    coded = points.join(F.broadcast(codes), F.col(key) == F.col("_key"))
    coded = coded.select((F.col("id") * n + F.col("_code")).alias("id"), F.col("id").alias("member"), F.col(key), (F.col("_code") * F.lit(apart)).alias("x0"), *[F.col(c).alias(f"x{j + 1}") for j, c in enumerate(xs)])
    coded = written(coded)
    nn = neighbours(coded.drop("member", key), k, target_rows).filter(F.pmod("id", F.lit(n)) == F.pmod("nid", F.lit(n)))
    return nn, coded.select("id", "member", key)


def _tied(after: DataFrame, plan: GridPlan, k: int, chunk: int = 1 << 16) -> DataFrame:
    """All points within each point's k-distance, from the index of its box and of the copies that its balls reach."""
    xs, pad = coords(after), 1 + 1e-9
    pairs = written(routes(after.withColumn("kdist", F.col("kdist") * pad), plan))
    copies = route_support(after.select("pid", "id", *xs), pairs).select(*[F.col(c).alias(f"r_{c}") for c in ("pid", "id", *xs)])

    def run(own: pa.Table, there: pa.Table) -> pa.Table:
        ids, x, kdist = own.column("id").to_numpy(), matrix(own, xs), own.column("kdist").to_numpy()
        pool = np.concatenate([ids, there.column("r_id").to_numpy()])
        index = kernels.Index(pool, np.concatenate([x, matrix(there, [f"r_{c}" for c in xs])]))
        parts = [pa.table({"id": pa.array([], pa.int64()), "nid": pa.array([], pa.int64()), "d": pa.array([], pa.float64()), "rank": pa.array([], pa.int32())})]
        for lo in range(0, len(ids), chunk):
            todo, width = np.arange(lo, min(lo + chunk, len(ids))), 2 * k
            while len(todo):
                nid, nd = index.search(ids[todo], x[todo], width, kdist[todo] * pad)
                hit = (nid >= 0) & (nd <= kdist[todo][:, None])
                whole = ~hit[:, -1] if width < len(pool) else np.ones(len(todo), dtype=bool)  # else there may be more ties
                first = np.zeros(nd.shape, dtype=np.int64)
                first[:, 1:] = np.where(nd[:, 1:] != nd[:, :-1], np.arange(1, nd.shape[1])[None, :], 0)
                rank = np.maximum.accumulate(first, axis=1).astype(np.int32) + 1
                row, at = np.nonzero(hit & whole[:, None])
                parts.append(pa.table({"id": pa.array(ids[todo][row]), "nid": pa.array(nid[row, at]), "d": pa.array(nd[row, at]), "rank": pa.array(rank[row, at])}))
                todo, width = todo[~whole], 2 * width
        return pa.concat_tables(parts)

    return after.select("pid", "id", *xs, "kdist").groupBy("pid").cogroup(copies.groupBy("r_pid")).applyInArrow(run, "id long, nid long, d double, rank int")


def _spatial(rows: DataFrame, values: DataFrame, pairs: DataFrame, o: Options, what: str) -> DataFrame:
    """Densities or factors with neighbours' values redistributed by space instead of by id: each box gets its own
    points' values and those of its supporting area, and looks them up."""
    copies = route_support(values, pairs, safe=o.safe).select("pid", "id", "value", "nn1")
    given = values.select("pid", "id", "value", "nn1").unionByName(copies).select(F.col("pid").alias("r_pid"), F.col("id").alias("r_id"), F.col("value").alias("r_value"), F.col("nn1").alias("r_nn1"))
    known_name = "n_kdist" if what == "density" else "n_lrd"
    k = o.k

    def run(own: pa.Table, there: pa.Table) -> pa.Table:
        ids = own.column("id").to_numpy()
        if not len(ids):
            return pa.table({"id": pa.array([], pa.int64()), "a": pa.array([], pa.float64()), "b": pa.array([], pa.float64())})
        part = {n: np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in own.column(n).chunks]).reshape(len(ids), k) for n in ("nid", "nd", known_name, "n_nn1")}
        key = there.column("r_id").to_numpy()
        order = np.argsort(key, kind="stable")
        at = order[np.minimum(np.searchsorted(key[order], part["nid"]), len(key) - 1)]
        hit = key[at] == part["nid"]
        value = np.where(np.isnan(part[known_name]) & hit, there.column("r_value").to_numpy()[at], part[known_name])
        nn1 = np.where(np.isnan(part["n_nn1"]) & hit, there.column("r_nn1").to_numpy()[at], part["n_nn1"])
        if what == "density":
            reach = np.maximum(part["nd"], value)
            a, b = kernels.divide(np.ones(len(ids)), reach.mean(axis=1)), kernels.divide(reach.max(axis=1), nn1.min(axis=1))
        else:
            own_lrd = own.column("lrd").to_numpy()
            a = kernels.divide(value, own_lrd[:, None]).mean(axis=1)
            b = a
        return pa.table({"id": pa.array(ids), "a": pa.array(a), "b": pa.array(b)})

    out = rows.select("pid", "id", "nid", "nd", known_name, "n_nn1", "lrd").groupBy("pid").cogroup(given.groupBy("r_pid")).applyInArrow(run, "id long, a double, b double")
    if what == "density":
        return out.select("id", F.col("a").alias("lrd"), F.col("b").alias("bound"))
    return out.select("id", F.col("a").alias("lof"))


BASIC = {"cell": False, "point": False, "safe": False, "early": False, "all_scores": True}


def three_step(points: DataFrame, k: int = 6, plan: GridPlan | None = None, target_rows: Rows = 2_000_000, route: str = "id", n: int | None = 10, fraction: float = 1e-6) -> Search:
    """Baseline: scores of all points in three redistribution steps."""
    return search(points, Options(k=k, n=n or 0, **BASIC), plan, target_rows, seed=False, route=route, fraction=fraction)


def early_finish(points: DataFrame, k: int = 6, plan: GridPlan | None = None, target_rows: Rows = 2_000_000, n: int | None = 10, fraction: float = 1e-6) -> Search:
    """Baseline: the same, but a score that is final inside its box is finished at once."""
    return search(points, Options(k=k, n=n or 0, **{**BASIC, "early": True}), plan, target_rows, seed=False, fraction=fraction)


#: Rows that the single-node pruner holds in one box; more are cut into boxes of about so many.
WHOLE_ROWS = 500_000


def single_node(points: DataFrame, k: int = 6, n: int | None = 10, max_rows: int | None = None, fraction: float = 1e-6, **options) -> Search:
    """Baseline: one box with cell and point pruning and no seed.

    What one process can't hold at once is cut into boxes of about ``WHOLE_ROWS``, which the cores of a machine work off one
    after another, each with the same rules; the answer stays exact.  ``max_rows``: refuse more than so many.
    """
    rows = points.count()
    if max_rows is not None and rows > max_rows:
        raise ValueError(f"{rows} rows are more than {max_rows}")
    return search(points, Options(k=k, n=n or 0, **options), target_rows=WHOLE_ROWS, seed=False, fraction=fraction, whole=rows <= WHOLE_ROWS)


def dual_safe(
    points: DataFrame,
    k: int = 6,
    n: int | None = 10,
    plan: GridPlan | None = None,
    target_rows: Rows = 2_000_000,
    correlation: bool = False,
    tau: float = 0.8,
    threshold: float | None = None,
    fraction: float = 1e-6,
    ready: Prepared | None = None,
    **options,
) -> Search:
    """The proposed method; with ``correlation`` only independent attributes are cut and the others checked.

    ``n`` None: ``fraction`` of the rows, at least ten.
    """
    o = Options(k=k, n=n or 0, ct=threshold or 0.0, **options)
    return search(points, o, plan, target_rows, tau=tau if correlation else None, fraction=fraction, ready=ready)


def elimination(core: DataFrame) -> DataFrame:
    """(rows, retained, eliminated_share, and all counters summed) after the core phase."""
    c = counters(core)
    names = [n for n in c.columns if n not in ("pid", "ct")]
    return c.agg(*[F.sum(n).alias(n) for n in names]).withColumn("eliminated_share", 1 - F.col("retained") / F.col("rows"))
