"""Halos: a box's task also gets the foreign points within a margin around it, so that lists, densities and scores near its
faces are final where they are and few points are left to the phases after the core.

A margin is a multiple of the k-distance that is typical of the box, by the density of a sample.  It is a matter of cost only: a ball that leaves
the margin is open as one that leaves a box without one.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lofspark.functions import kernels
from lofspark.functions.tables import coords, matrix
from lofspark.operators.partitioning import GridPlan, numbers

#: Boxes up to which the driver looks up who is next to whom; plans of more have no halos.
MAX_HALOS = 100_000
#: How much larger a box may get, by the extent of its sample.
MOST_GROWTH = 3.0


def margins(plan: GridPlan, sample: np.ndarray, rows: int, k: int, times: float) -> np.ndarray:
    """The margin of each box: so many typical k-distances; 0 where that would make it much larger."""
    out = np.zeros(plan.size)
    if plan.size > MAX_HALOS or not len(sample):
        return out
    d, each = plan.dims, rows / len(sample)
    ball = math.pi ** (d / 2) / math.gamma(d / 2 + 1)
    pid = numbers(plan.levels, [sample[:, a] for a in plan.axes], len(sample))
    order = np.argsort(pid, kind="stable")
    edges = np.searchsorted(pid[order], np.arange(plan.size + 1))
    for box in range(plan.size):
        x = sample[order[edges[box] : edges[box + 1]]]
        if len(x) < 16:
            continue
        parts = [x[at] for at in kernels.leaves(x, 64)]
        volume = [float(np.prod(p.max(axis=0) - p.min(axis=0))) / (len(p) * each) for p in parts]
        margin = times * ((k + 1) * float(np.median(volume)) / ball) ** (1 / d)
        sides = np.median([p.max(axis=0) - p.min(axis=0) for p in parts], axis=0) * max(1.0, len(parts) ** (1 / d))
        if np.prod(1 + 2 * margin / np.maximum(sides[list(plan.axes)], 1e-300)) <= MOST_GROWTH:
            out[box] = margin
    return out


def region(plan: GridPlan, margin: np.ndarray, pid: int) -> tuple[np.ndarray, np.ndarray]:
    """The sides of a box with its margin."""
    box = plan.box(pid)
    return np.array(box.lo) - margin[pid], np.array(box.hi) + margin[pid]


def within(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Which points lie in a half-open region."""
    return np.all((x >= lo) & (x < hi), axis=1)


def with_halo(assigned: DataFrame, plan: GridPlan, margin: np.ndarray) -> DataFrame:
    """(pid, id, x0.., own): the points, and a copy of each for every other box whose margin it lies in; a narrow step."""
    xs = coords(assigned)
    near: dict[int, list[int]] = {}
    for target in np.flatnonzero(margin > 0).tolist():
        for home in plan.touching(*region(plan, margin, target)):
            if home != target:
                near.setdefault(home, []).append(target)
    shared = assigned.sparkSession.sparkContext.broadcast((plan, margin, near))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, wide, reached = shared.value
        for batch in batches:
            yield batch
            home, x = batch.column("pid").to_numpy(), matrix(batch, xs)
            order = np.argsort(home, kind="stable")
            found, cuts = np.unique(home[order], return_index=True)
            at, to = [], []
            for pid, some in zip(found.tolist(), np.split(order, cuts[1:]), strict=True):
                for target in reached.get(pid, ()):
                    hit = some[within(x[some], *region(known, wide, target))]
                    at.append(hit)
                    to.append(np.full(len(hit), target, dtype=np.int32))
            if at and sum(map(len, at)):
                rows = np.concatenate(at)
                taken = batch.take(pa.array(rows))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(to)), *[taken.column(c) for c in ("id", *xs)], pa.array(np.zeros(len(rows), dtype=bool))], schema=batch.schema)

    placed = assigned.select("pid", "id", *xs, F.lit(True).alias("own"))
    return placed.mapInArrow(run, f"pid int, id long, {', '.join(f'{c} double' for c in xs)}, own boolean")
