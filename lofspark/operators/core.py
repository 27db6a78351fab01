"""The core phase: everything that can be decided inside one box.

Kernel contract.  Input are all points of one box.  Faces come first, from coordinates alone.  With a threshold, crowded
cells are pruned before any search.  What is left, and what a foreign point may need, is searched; k-distances of its
neighbours and theirs follow on demand.  A neighbour list is final if its ball lies inside the box.  Finished scores raise
the threshold; the point rule prunes where the bound is final.  A point leaves if it is pruned (or has its score), no foreign
point can need it, and no kept point still waits for it; what kept points need of final neighbours is written into
their rows.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lofspark.functions import kernels
from lofspark.functions.geometry import cell_side
from lofspark.functions.tables import array2d, coords, matrix
from lofspark.operators.halo import region, within
from lofspark.operators.partitioning import Box, GridPlan, by_box

INF = np.inf

RETAINED, FINISHED, COUNTED = 0, 1, 2


def lowered(score: float) -> float:
    """A threshold a little below a score, so that neither rounding nor a ranking by six decimals prunes a tie."""
    return max(0.0, score * (1 - 1e-7) - 1e-6)

#: Columns of a counters row, in order.
COUNTERS = ("rows", "searched", "distances", "cell_pruned", "point_pruned", "safe", "dually_safe", "finished", "retained", "open", "pieces")


@dataclass(frozen=True)
class Options:
    """What a method uses: the dual-safe search has all of it, a baseline some."""

    k: int = 6
    n: int = 10
    ct: float = 0.0
    cell: bool = True
    point: bool = True
    safe: bool = True
    early: bool = True
    segments: int | str = "auto"
    use_index: bool = True
    min_mode: str = "clamped"
    all_scores: bool = False
    cell_dims: tuple[int, ...] | None = None  # independent ones; the others are checked by their extent
    cp: float | None = None  # a global closest-pair distance, if known
    halo: float = 0.0  # margin of a box in typical k-distances, and the rules that it makes worth while

    def without(self, **changes) -> Options:
        return replace(self, **changes)


def schema(d: int) -> str:
    xs = ", ".join(f"x{j} double" for j in range(d))
    lists = "nid array<long>, nd array<double>, n_kdist array<double>, n_nn1 array<double>, n_lrd array<double>"
    return f"kind int, pid int, id long, {xs}, {lists}, kdist double, nn1 double, lrd double, lof double, final boolean, unsafe long, need_lof boolean, ct double, counters array<long>"


class BoxState:
    """Points of one box with lazily searched neighbour lists (local, in terms of rows of the box)."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, k: int):
        self.ids, self.x, self.k = ids, x, k
        self.index = kernels.Index(ids, x)
        m = len(ids)
        self.have = np.zeros(m, dtype=bool)
        self.nn = np.full((m, k), -1, dtype=np.int64)
        self.nd = np.full((m, k), INF)
        self.kdist, self.nn1 = np.full(m, np.nan), np.full(m, np.nan)
        self.order = np.argsort(ids, kind="stable")

    def ensure(self, rows: np.ndarray) -> None:
        rows = rows[~self.have[rows]]
        if not len(rows):
            return
        nid, nd = self.index.search(self.ids[rows], self.x[rows], self.k)
        place = self.order[np.minimum(np.searchsorted(self.ids[self.order], nid), len(self.ids) - 1)]
        self.nn[rows] = np.where(nid >= 0, place, -1)
        self.nd[rows], self.kdist[rows], self.nn1[rows] = nd, nd[:, -1], nd[:, 0]
        self.have[rows] = True

    def around(self, rows: np.ndarray) -> np.ndarray:
        near = np.unique(self.nn[rows])
        return near[near >= 0]


def inside(x: np.ndarray, radius: np.ndarray, lo: Sequence[float], hi: Sequence[float]) -> np.ndarray:
    """Whether no foreign point can be within the ball; boxes are half open, the lower side belongs to the box."""
    ok = np.isfinite(radius)
    for j in range(x.shape[1]):
        if np.isfinite(lo[j]):
            ok &= radius <= x[:, j] - lo[j]
        if np.isfinite(hi[j]):
            ok &= radius < hi[j] - x[:, j]
    return ok


def crowded(x: np.ndarray, lo: Sequence[float], hi: Sequence[float], ct: float, cp: float, k: int, cell_dims: Sequence[int], margin: bool) -> np.ndarray:
    """The cell rule; with ``margin`` only for points all of whose concerned neighbours lie in the box."""
    d = x.shape[1]
    out = np.zeros(len(x), dtype=bool)
    if not (ct > 0 and 0 < cp < INF) or len(x) <= k:
        return out
    side = cell_side(ct, cp, d)
    code = np.floor(x[:, list(cell_dims)] / side)
    _, cell, count = np.unique(code, axis=0, return_inverse=True, return_counts=True)
    cell = cell.ravel()
    full = count >= k + 1
    for j in (j for j in range(d) if j not in cell_dims):
        most, least = np.full(len(count), -INF), np.full(len(count), INF)
        np.maximum.at(most, cell, x[:, j])
        np.minimum.at(least, cell, x[:, j])
        full &= most - least <= side
    out = full[cell]
    if margin:
        need = 1.5 * ct * cp
        for j in range(d):
            if np.isfinite(lo[j]):
                out &= x[:, j] - lo[j] > need
            if np.isfinite(hi[j]):
                out &= hi[j] - x[:, j] > need
    return out


def mean_bound(mean: np.ndarray, nd: np.ndarray, nn: np.ndarray) -> np.ndarray:
    """An upper bound of scores: the mean reachability times the mean of the inverses of the neighbours' mean distances, as no
    reachability is less than its distance; of zero reachability the score is 1 at most."""
    part, at = np.unique(nn, return_inverse=True)
    inverses = kernels.divide(np.ones(len(part)), nd[part].mean(axis=1))[at.reshape(nn.shape)]
    with np.errstate(invalid="ignore"):
        return np.where(mean == 0, 1.0, mean * inverses.mean(axis=1))


def core_box(ids: np.ndarray, x: np.ndarray, box: Box, within: Sequence[tuple[float, float]], axes: Sequence[int], o: Options, lines: Sequence[kernels.Line] | None = None, own: np.ndarray | None = None, margin: float = 0.0) -> tuple[BoxState, dict]:
    """``own``: which points are the box's; the others are all foreign ones within ``margin`` of it."""
    k, d, m = o.k, x.shape[1], len(ids)
    own = np.ones(m, dtype=bool) if own is None else own
    mine = x if own.all() else x[own]
    lo, hi = tuple(e - margin for e in box.lo), tuple(e + margin for e in box.hi)
    inner = [(j, s) for j in axes for s, e in enumerate((box.lo[j], box.hi[j])) if np.isfinite(e)]
    every = np.int64(sum(1 << (2 * j + s) for j, s in inner))
    pieces = 0
    if o.safe and inner:
        if o.segments == "auto":
            marked, pieces = kernels.unsafe_auto(mine, k, box.lo, box.hi, within, axes, o.use_index, o.min_mode, lines, patient=o.halo > 0)
        else:
            marked = kernels.unsafe_mask(mine, k, box.lo, box.hi, within, axes, int(o.segments), o.use_index, o.min_mode, lines)
            pieces = sum(len(f[2]) for f in kernels.faces(box.lo, box.hi, within, axes, int(o.segments), lines))
    else:
        marked = np.full(len(mine), every, dtype=np.int64)
    unsafe = np.zeros(m, dtype=np.int64)
    unsafe[own] = marked
    cell_dims = o.cell_dims if o.cell_dims is not None else tuple(range(d))
    cp = kernels.closest_pair(x) if o.cell and o.ct > 0 else INF

    def cells(ct: float) -> np.ndarray:
        out = crowded(x, lo, hi, ct, cp, k, cell_dims, margin=bool(inner))
        if o.cp is not None:
            out |= crowded(x, lo, hi, ct, o.cp, k, cell_dims, margin=False)
        if o.halo:
            out |= kernels.sparse_scores(x, np.array(lo), np.array(hi), ct, k)
        return out

    cell = cells(o.ct) if o.cell else np.zeros(m, dtype=bool)
    state = BoxState(ids, x, k)
    wanted = np.flatnonzero(own & (~cell | (unsafe != 0)))
    state.ensure(wanted)
    first = state.around(wanted)
    state.ensure(first)
    # a pruned point that is needed elsewhere gives its density, which takes one step less than a score
    state.ensure(state.around(state.around(np.flatnonzero(own & ~cell)) if o.halo else first))
    final = state.have & inside(x, state.kdist, lo, hi)
    nn, none, at = state.nn, np.zeros(m, dtype=bool), np.flatnonzero(state.have)
    near = nn[at]
    there = near >= 0
    reach = np.maximum(state.nd[at], np.where(there, state.kdist[near], np.nan))
    mean, most, least = np.full(m, np.nan), np.full(m, np.nan), np.full(m, np.nan)
    mean[at], most[at], least[at] = reach.mean(axis=1), reach.max(axis=1), np.where(there, state.nn1[near], np.nan).min(axis=1)
    lrd, lof = np.full(m, np.nan), np.full(m, np.nan)
    settled = scored = none
    ct, bound = o.ct, np.full(m, INF)
    neighbours_final = none.copy()
    neighbours_final[at] = np.all(there & final[near], axis=1)
    if o.early:
        settled = final & neighbours_final
        lrd[settled] = kernels.divide(np.ones(int(settled.sum())), mean[settled])
        scored = none.copy()
        scored[at] = np.all(there & settled[near], axis=1)
        scored &= settled & own
        lof[scored] = kernels.divide(lrd[nn[scored]], lrd[scored][:, None]).mean(axis=1)
        top = lof[scored]
        if len(top) >= o.n:
            ct = max(ct, lowered(float(np.partition(top, len(top) - o.n)[len(top) - o.n])))
        if o.cell and ct > o.ct:
            cp = kernels.closest_pair(x) if not np.isfinite(cp) else cp
            cell |= cells(ct)
    point = none
    if o.point:
        known = final & neighbours_final
        bound[known] = kernels.divide(most[known], least[known])
        bound[np.isnan(bound)] = INF
        if o.halo:
            bound[known] = np.minimum(bound[known], mean_bound(mean[known], state.nd, nn[known]))
        point = known & (bound < ct)
    pruned = cell | point
    waits = own & ~pruned & ~scored  # their scores are still to be found
    abroad = unsafe != 0
    need_lrd = waits | abroad
    need_lrd[state.around(np.flatnonzero(waits))] = True
    need_lrd &= ~settled
    need_kdist = none.copy()
    need_kdist[state.around(np.flatnonzero(need_lrd))] = True
    kept = own & (waits | abroad | need_lrd | (need_kdist & ~final))
    show = scored & ~pruned if not o.all_scores else scored.copy()
    if not o.all_scores and ct > 0:
        show &= lof >= ct
    counters = dict(zip(COUNTERS, (len(mine), int(state.have.sum()), state.index.evaluated, int((cell & own).sum()), int((point & ~cell & own).sum()), int((~abroad & own).sum()), int((pruned & ~abroad & own).sum()), int(scored.sum()), int(kept.sum()), int((kept & ~final).sum()), pieces), strict=True))
    return state, {"kept": kept, "show": show, "final": final, "unsafe": unsafe, "waits": waits, "lrd": lrd, "lof": lof, "settled": settled, "ct": ct, "cell": cell, "point": point, "bound": bound, "brief": settled & ~waits & bool(o.halo), "counters": counters}


def _table(pid: int, state: BoxState, r: dict, d: int) -> pa.Table:
    k = state.k
    kept, show = np.flatnonzero(r["kept"] & ~r["brief"]), np.flatnonzero(r["show"])
    brief = np.flatnonzero(r["kept"] & r["brief"])  # their density is known, so nothing asks for their lists
    nn = state.nn[kept]
    known = np.where(nn >= 0, r["final"][nn], False)
    lists = {
        "nid": array2d(np.where(nn >= 0, state.ids[nn], -1), pa.int64()),
        "nd": array2d(state.nd[kept], pa.float64()),
        "n_kdist": array2d(np.where(known, state.kdist[nn], np.nan), pa.float64()),
        "n_nn1": array2d(np.where(known, state.nn1[nn], np.nan), pa.float64()),
        "n_lrd": array2d(np.where(nn >= 0, r["lrd"][nn], np.nan), pa.float64()),
    }
    empty = {name: array2d(np.zeros((0, k)), pa.int64() if name == "nid" else pa.float64()) for name in lists}

    def rows(kind: int, at: np.ndarray, filled: dict) -> list[pa.Array]:
        n = len(at)
        blank = [pa.nulls(n, v.type) for v in empty.values()]
        return [
            pa.array(np.full(n, kind, dtype=np.int32)),
            pa.array(np.full(n, pid, dtype=np.int32)),
            pa.array(state.ids[at]),
            *[pa.array(state.x[at, j]) for j in range(d)],
            *(filled.values() if filled else blank),
            pa.array(state.kdist[at]),
            pa.array(state.nn1[at]),
            pa.array(r["lrd"][at]),
            pa.array(r["lof"][at]),
            pa.array(r["final"][at]),
            pa.array(r["unsafe"][at]),
            pa.array(r["waits"][at]),
            pa.nulls(n, pa.float64()),
            pa.nulls(n, pa.list_(pa.int64())),
        ]

    names = ["kind", "pid", "id", *[f"x{j}" for j in range(d)], *lists, "kdist", "nn1", "lrd", "lof", "final", "unsafe", "need_lof", "ct", "counters"]
    parts = [pa.table(rows(RETAINED, kept, lists), names=names), pa.table(rows(RETAINED, brief, {}), names=names), pa.table(rows(FINISHED, show, {}), names=names)]
    count = [pa.array([COUNTED], pa.int32()), pa.array([pid], pa.int32()), *[pa.nulls(1, parts[0].schema.field(n).type) for n in names[2:-2]], pa.array([r["ct"]]), pa.array([[r["counters"][c] for c in COUNTERS]], pa.list_(pa.int64()))]
    return pa.concat_tables([*parts, pa.table(count, names=names)])


def core_phase(assigned: DataFrame, plan: GridPlan, o: Options, lines: Sequence[kernels.Line] | None = None, margin: np.ndarray | None = None) -> DataFrame:
    """One shuffle by box, then the kernel.  Rows of three kinds: retained points, finished scores, counters.

    ``margin``: of each box, if ``assigned`` has the points within it beside the box's ``own``.
    """
    d = len(coords(assigned))
    shared = assigned.sparkSession.sparkContext.broadcast((plan, margin))

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        (known, wide), pid = shared.value, key[0].as_py()
        halo = () if wide is None else (table.column("own").to_numpy(), float(wide[pid]))
        state, result = core_box(table.column("id").to_numpy(), matrix(table, [f"x{j}" for j in range(d)]), known.box(pid), known.extent, known.axes, o, lines, *halo)
        return _table(pid, state, result, d)

    placed = assigned.select("pid", "id", *[f"x{j}" for j in range(d)], *([] if margin is None else ["own"]))
    return by_box(placed, plan.size).groupBy("pid").applyInArrow(run, schema(d))


def support_phase(opened: DataFrame, replicas: DataFrame, k: int, halo: tuple[GridPlan, np.ndarray] | None = None) -> DataFrame:
    """Final neighbour lists of retained points whose balls leave their box.

    The copies that reached the box are searched within each point's local k-distance, and the two lists merged; what was
    known of local neighbours is kept.  ``halo``: plan and margins, if the lists have what lies within these.
    """
    d = len(coords(opened))
    xs = [f"x{j}" for j in range(d)]
    names = opened.columns
    shared = None if halo is None else opened.sparkSession.sparkContext.broadcast(halo)

    def run(own: pa.Table, copies: pa.Table) -> pa.Table:
        if not own.num_rows:
            return own
        lists = {n: np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in own.column(n).chunks]).reshape(own.num_rows, k) for n in ("nid", "nd", "n_kdist", "n_nn1", "n_lrd")}
        ids, x = own.column("id").to_numpy(), matrix(own, xs)
        there, y = copies.column("r_id").to_numpy(), matrix(copies, [f"r_{c}" for c in xs])
        if shared is not None:
            new = ~within(y, *region(*shared.value, own.column("pid")[0].as_py()))
            there, y = there[new], y[new]
        found = kernels.Index(there, y)
        more_id, more_d = found.search(ids, x, k, own.column("kdist").to_numpy())
        nid, nd, order = kernels.merge(lists["nid"], lists["nd"], more_id, more_d)
        out = {"nid": nid, "nd": nd}
        unknown = np.full_like(more_d, np.nan)
        for n in ("n_kdist", "n_nn1", "n_lrd"):
            out[n] = np.concatenate([lists[n], unknown], axis=1).ravel()[order]
        columns = {n: own.column(n) for n in names}
        columns |= {n: array2d(v, pa.int64() if n == "nid" else pa.float64()) for n, v in out.items()}
        columns |= {"kdist": pa.array(out["nd"][:, -1]), "nn1": pa.array(out["nd"][:, 0]), "final": pa.array(np.ones(len(ids), dtype=bool))}
        return pa.table(columns)

    copied = replicas.select(*[F.col(c).alias(f"r_{c}") for c in ("pid", "id", *xs)])
    return opened.groupBy("pid").cogroup(copied.groupBy("r_pid")).applyInArrow(run, opened.schema)


def counters(core: DataFrame) -> DataFrame:
    """(pid, ct, one column a counter) of every box."""
    return core.filter(F.col("kind") == COUNTED).select("pid", "ct", *[F.col("counters")[i].alias(c) for i, c in enumerate(COUNTERS)])
