"""Grid plans: axis-parallel half-open boxes of about equal counts, and the assignment of points to them.

A plan cuts one dimension after another; each slab gets its own cuts of the next one.  It is one row a box: the only thing
that is broadcast.  More than ``MAX_BOXES`` boxes are refused with an error, never made larger than was asked.
"""

from __future__ import annotations

import math
from bisect import bisect_left, bisect_right
from collections.abc import Callable, Mapping, Sequence
from dataclasses import dataclass
from functools import cached_property
from itertools import accumulate

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lofspark.functions.tables import coords, matrix

INF = float("inf")
MAX_BOXES = 4_000_000
MAX_LITERALS = 64
#: Rows of the sample that cuts are made from, and how many a box needs of it; larger plans take percentiles of all rows.
SAMPLE_ROWS, SAMPLE_PER_BOX = 500_000, 100


#: Rows of a box, as they are or by the number of all rows.
Rows = int | Callable[[int], int]


@dataclass(frozen=True)
class Box:
    pid: int
    lo: tuple[float, ...]
    hi: tuple[float, ...]


@dataclass(frozen=True)
class GridPlan:
    """Boxes over all dimensions; sides that are no cut are infinite.  ``levels`` holds, for each cut dimension in turn, the
    cuts of every slab so far."""

    dims: int
    axes: tuple[int, ...]
    levels: tuple[tuple[tuple[float, ...], ...], ...]
    extent: tuple[tuple[float, float], ...]

    def __post_init__(self):
        if self.size > MAX_BOXES:
            raise ValueError(f"more than {MAX_BOXES} boxes; raise the rows a box")

    @cached_property
    def boxes(self) -> list[Box]:
        out = [((-INF,) * self.dims, (INF,) * self.dims)]
        for axis, slabs in zip(self.axes, self.levels, strict=True):
            nxt = []
            for (lo, hi), cuts in zip(out, slabs, strict=True):
                edges = [-INF, *cuts, INF]
                for a, b in zip(edges[:-1], edges[1:], strict=True):
                    nxt.append(((*lo[:axis], a, *lo[axis + 1 :]), (*hi[:axis], b, *hi[axis + 1 :])))
            out = nxt
        return [Box(i, lo, hi) for i, (lo, hi) in enumerate(out)]

    def __reduce__(self):
        return GridPlan, (self.dims, self.axes, self.levels, self.extent)  # without what was worked out from them

    @cached_property
    def size(self) -> int:
        """How many boxes there are."""
        return sum(len(cuts) + 1 for cuts in self.levels[-1]) if self.levels else 1

    def box(self, pid: int) -> Box:
        """One box, by a walk up the cuts."""
        lo, hi = [-INF] * self.dims, [INF] * self.dims
        at = pid
        for axis, level, base in zip(reversed(self.axes), reversed(self.levels), reversed(self._bases), strict=True):
            slab = bisect_right(base, at) - 1
            cut = at - base[slab]
            cuts = level[slab]
            lo[axis] = cuts[cut - 1] if cut else -INF
            hi[axis] = cuts[cut] if cut < len(cuts) else INF
            at = slab
        return Box(pid, tuple(lo), tuple(hi))

    def bounds(self) -> tuple[np.ndarray, np.ndarray]:
        """The sides of all boxes, a row a box."""
        lo, hi = np.full((1, self.dims), -INF), np.full((1, self.dims), INF)
        for axis, level in zip(self.axes, self.levels, strict=True):
            n = np.array([len(cuts) + 1 for cuts in level])
            lo, hi = np.repeat(lo, n, axis=0), np.repeat(hi, n, axis=0)
            lo[:, axis] = np.concatenate([np.concatenate([[-INF], cuts]) for cuts in level])
            hi[:, axis] = np.concatenate([np.concatenate([cuts, [INF]]) for cuts in level])
        return lo, hi

    def touching(self, lo: Sequence[float], hi: Sequence[float]) -> list[int]:
        """The boxes that a closed box meets, by a walk down the cuts: the work is a bisection a level and slab met."""
        slabs = [0]
        for axis, level, base in zip(self.axes, self.levels, self._bases, strict=True):
            nxt: list[int] = []
            for slab in slabs:
                cuts = level[slab]
                nxt += range(base[slab] + bisect_left(cuts, lo[axis]), base[slab] + bisect_right(cuts, hi[axis]) + 1)
            slabs = nxt
        return slabs

    @cached_property
    def _bases(self) -> list[list[int]]:
        """For each level the number of the first part of every slab."""
        return [list(accumulate((len(cuts) + 1 for cuts in level[:-1]), initial=0)) for level in self.levels]

    def frame(self, spark) -> DataFrame:
        """(pid, lo, hi) as a table."""
        return spark.createDataFrame([(b.pid, list(b.lo), list(b.hi)) for b in self.boxes], "pid int, lo array<double>, hi array<double>")


def extent_of(points: DataFrame) -> tuple[tuple[float, float], ...]:
    """Least and largest value of every coordinate, in one scan."""
    return size_and_extent(points)[1]


def size_and_extent(points: DataFrame) -> tuple[int, tuple[tuple[float, float], ...]]:
    """Rows, and least and largest value of every coordinate, in one scan."""
    xs = coords(points)
    row = points.agg(F.count(F.lit(1)).alias("n"), *[f(c).alias(f"{f.__name__}_{c}") for c in xs for f in (F.min, F.max)]).first()
    return int(row["n"]), tuple((float(row[f"min_{c}"] or 0.0), float(row[f"max_{c}"] or 0.0)) for c in xs)


def fixed_grid(points: DataFrame, cuts: Mapping[int, Sequence[float]]) -> GridPlan:
    """A plan with the given cuts of the given dimensions."""
    levels, slabs = [], 1
    for axis in cuts:
        levels.append(tuple(tuple(float(c) for c in cuts[axis]) for _ in range(slabs)))
        slabs *= len(cuts[axis]) + 1
    return GridPlan(len(coords(points)), tuple(cuts), tuple(levels), extent_of(points))


def parts_per_axis(boxes: int, axes: int, spread: Sequence[float] | None = None) -> list[int]:
    """How many slabs each dimension in turn is cut into, so that the product is about ``boxes`` or more.

    With ``spread`` a dimension gets slabs in proportion to it, so that boxes are about as long as wide: a ball leaves a box
    through its nearest face, and a dimension that is narrow beside the others isn't worth a cut.
    """
    wide = list(range(axes))
    if spread is not None:
        while True:
            unit = (boxes / math.prod(spread[j] for j in wide)) ** (1 / len(wide)) if wide and all(spread[j] > 0 for j in wide) else 0.0
            narrow = [j for j in wide if spread[j] * unit < 1]
            if not narrow or len(wide) == 1:
                break
            wide.remove(min(narrow, key=lambda j: spread[j]))
    share = [1.0 if spread is None else spread[j] for j in range(axes)]
    out, left = [1] * axes, boxes
    for i, j in enumerate(wide):
        rest = wide[i:]
        mean = math.prod(share[r] for r in rest) ** (1 / len(rest)) if all(share[r] > 0 for r in rest) else 1.0
        g = left ** (1 / len(rest)) * (share[j] / mean if share[j] > 0 else 1.0)
        out[j] = max(1, min(left, math.ceil(g - 1e-9) if spread is None or len(rest) == 1 else round(g)))
        left = math.ceil(left / out[j])
    return out


def slabs_per_axis(boxes: int, spread: Sequence[float], values: Sequence[int]) -> list[int]:
    """``parts_per_axis``, but a dimension of few values has no more slabs than those, and the others share what is left."""
    out = parts_per_axis(boxes, len(spread), spread)
    few = [j for j, g in enumerate(out) if g > values[j]]
    if not few:
        return out
    rest = [j for j in range(len(spread)) if j not in few]
    for j in few:
        out[j] = values[j]
    left = -(-boxes // math.prod(values[j] for j in few))
    if rest:
        for j, g in zip(rest, slabs_per_axis(left, [spread[j] for j in rest], [values[j] for j in rest]), strict=True):
            out[j] = g
    return out


def sample_of(points: DataFrame, n: int, rows: int = SAMPLE_ROWS) -> np.ndarray:
    """About ``rows`` of the ``n`` points, on the driver."""
    xs = coords(points)
    part = points.select(*xs) if n <= rows else points.select(*xs).sample(fraction=rows / n, seed=1)
    return matrix(part.toArrow(), xs)


def least_box(k: int) -> int:
    """A box must stay large beside k, or nearly all its points lie near a face."""
    return max(10 * k, 1)


#: Neighbour list entries of a box at most: rows times k.  A box's arrays are dense, so a larger k gets smaller boxes.
BOX_ENTRIES = 16_000_000


def plan_grid(points: DataFrame, dims: Sequence[int] | None = None, target_rows: Rows = 2_000_000, k: int = 6, size: tuple | None = None, sample: np.ndarray | None = None) -> GridPlan:
    """Equi-count boxes of about ``target_rows`` (fewer if k is large), but never so small that a box could lack neighbours.
    ``target_rows`` may follow from the number of rows; a dimension gets no more slabs than it has values in the sample.

    Cuts are quantiles of one sample; a plan too large for it takes one scan a cut dimension, with approximate percentiles
    of the values within each slab.  ``size`` and ``sample``: what ``size_and_extent`` and ``sample_of`` gave.
    """
    xs = coords(points)
    axes = tuple(range(len(xs)) if dims is None else dims)
    n, extent = size or size_and_extent(points)
    target = target_rows(n) if callable(target_rows) else target_rows
    rows = max(min(target, BOX_ENTRIES // k), least_box(k))
    boxes = max(1, n // rows)
    if boxes > MAX_BOXES:
        raise ValueError(f"{boxes} boxes are more than {MAX_BOXES}; raise the rows a box")
    plan = GridPlan(len(xs), (), (), extent)
    if boxes == 1 or not axes:
        return plan
    sample = sample_of(points, n) if sample is None else sample
    spread = sample[:, list(axes)].std(axis=0).tolist() if len(sample) else [0.0] * len(axes)
    values = [len(np.unique(sample[:, a])) for a in axes] if len(sample) else [1] * len(axes)
    used = [(a, g) for a, g in zip(axes, slabs_per_axis(boxes, spread, values), strict=True) if g > 1]
    if boxes * SAMPLE_PER_BOX <= SAMPLE_ROWS:
        return _plan_from(sample, used, plan)
    for axis, g in used:
        placed = assign(points, plan)
        found = placed.groupBy("pid").agg(F.percentile_approx(f"x{axis}", [i / g for i in range(1, g)], 10_000).alias("cuts")).collect()
        cuts = {r["pid"]: tuple(float(c) for c in np.unique(r["cuts"])) for r in found}
        level = tuple(cuts.get(pid, ()) for pid in range(plan.size))
        plan = GridPlan(len(xs), (*plan.axes, axis), (*plan.levels, level), plan.extent)
    return plan


def _plan_from(sample: np.ndarray, used: Sequence[tuple[int, int]], plan: GridPlan) -> GridPlan:
    slabs = [sample]
    for axis, g in used:
        level, nxt = [], []
        for part in slabs:
            x = np.sort(part[:, axis])
            cuts = np.unique(x[(len(x) * np.arange(1, g)) // g]) if len(x) else x
            level.append(tuple(cuts.tolist()))
            into = np.searchsorted(cuts, part[:, axis], side="right")
            order = np.argsort(into, kind="stable")
            edges = np.searchsorted(into[order], np.arange(len(cuts) + 2))
            nxt += [part[order[a:b]] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        slabs = nxt
        plan = GridPlan(plan.dims, (*plan.axes, axis), (*plan.levels, tuple(level)), plan.extent)
    return plan


def _slab(cuts: Column, axis: int) -> Column:
    """How many of the cuts are at or below the coordinate."""
    return F.size(F.filter(cuts, lambda c: c <= F.col(f"x{axis}")))


def assign(points: DataFrame, plan: GridPlan) -> DataFrame:
    """Points with ``pid``: a narrow step.  Few cuts are constants of a column expression; many are broadcast to a kernel that
    searches them by bisection (a plan's size is checked when it is made)."""
    if sum(len(cuts) for slabs in plan.levels for cuts in slabs) > MAX_LITERALS:
        return _assign_many(points, plan)
    pid = F.lit(0)
    for axis, slabs in zip(plan.axes, plan.levels, strict=True):
        bases = [int(b) for b in np.cumsum([0, *[len(c) + 1 for c in slabs[:-1]]])]
        cuts = F.array(*[F.array(*[F.lit(c) for c in some]).cast("array<double>") for some in slabs])
        base = F.array(*[F.lit(b) for b in bases])
        pid = base[pid] + _slab(cuts[pid], axis)
    return points.withColumn("pid", pid)


def numbers(levels: Sequence, columns: Sequence[np.ndarray], rows: int) -> np.ndarray:
    """The box of each of so many rows, by bisection; ``columns``: the coordinates of the cut dimensions."""
    pid = np.zeros(rows, dtype=np.int64)
    for slabs, x in zip(levels, columns, strict=True):
        bases = np.cumsum([0, *[len(c) + 1 for c in slabs[:-1]]])
        order = np.argsort(pid, kind="stable")
        out = np.empty_like(pid)
        edges = np.searchsorted(pid[order], np.arange(len(slabs) + 1))
        for slab in np.flatnonzero(np.diff(edges)):
            at = order[edges[slab] : edges[slab + 1]]
            out[at] = bases[slab] + np.searchsorted(slabs[slab], x[at], side="right")
        pid = out
    return pid


#: Partitions of a shuffle by box at most.
MAX_PARTS = 4_096


def by_box(assigned: DataFrame, boxes: int) -> DataFrame:
    """Shuffled by ``pid`` into about a box a task.  Boxes are few bytes and much work, so by bytes adaptive execution would put many into one task."""
    return assigned.repartition(max(1, min(boxes, MAX_PARTS)), "pid")


def _assign_many(points: DataFrame, plan: GridPlan) -> DataFrame:
    import pyarrow as pa
    from pyspark.sql import types as T

    shared = points.sparkSession.sparkContext.broadcast((plan.axes, plan.levels))
    schema = T.StructType([*points.schema.fields, T.StructField("pid", T.IntegerType())])

    def run(batches):
        axes, levels = shared.value
        for batch in batches:
            pid = numbers(levels, [batch.column(f"x{axis}").to_numpy(zero_copy_only=False) for axis in axes], batch.num_rows)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(pid.astype(np.int32))], names=schema.fieldNames())

    return points.mapInArrow(run, schema)
