"""Which attributes to cut: a set of mutually independent ones; the others are only checked or carried along."""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lofspark.functions.kernels import Line
from lofspark.functions.tables import coords, matrix
from lofspark.operators.partitioning import GridPlan


def correlation_matrix(points: DataFrame, dims: Sequence[str] | None = None) -> DataFrame:
    """(a, b, rho) for each pair of attributes, a before b, from one aggregate over all points."""
    dims = list(dims or coords(points))
    pairs = [(a, b) for i, a in enumerate(dims) for b in dims[i + 1 :]]
    if not pairs:
        return points.sparkSession.createDataFrame([], "a string, b string, rho double")
    one = points.agg(*[F.corr(a, b).alias(f"r{i}") for i, (a, b) in enumerate(pairs)])
    cells = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(f"r{i}").alias("rho")) for i, (a, b) in enumerate(pairs)])
    return one.select(F.explode(cells).alias("c")).select("c.a", "c.b", "c.rho")


def split_dims(points: DataFrame, tau: float = 0.8, dims: Sequence[str] | None = None, sample: float | None = None) -> tuple[list[str], list[str]]:
    """(independent, correlated): greedily the attribute of largest spread is kept, for it counts most in a distance, and whatever
    correlates with it by |rho| >= tau is set aside.  The answer of a search never depends on the split, only its cost."""
    dims = list(dims or coords(points))
    source = points if sample is None else points.sample(fraction=sample, seed=1)
    rho = {(r["a"], r["b"]): abs(r["rho"] or 0.0) for r in correlation_matrix(source, dims).collect()}
    spread = source.agg(*[F.stddev_pop(c).alias(c) for c in dims]).first()
    keep = _kept(len(dims), lambda i, j: rho[dims[i], dims[j]], [spread[c] or 0.0 for c in dims], tau)
    return [c for j, c in enumerate(dims) if j in keep], [c for j, c in enumerate(dims) if j not in keep]


def split_sample(x: np.ndarray, tau: float = 0.8) -> tuple[int, ...]:
    """The independent dimensions of a sample on the driver, by the same rule."""
    d = x.shape[1]
    if len(x) < 2:
        return tuple(range(d))
    sd = x.std(axis=0)
    with np.errstate(divide="ignore", invalid="ignore"):
        rho = np.abs(np.nan_to_num(np.cov(x.T, ddof=0).reshape(d, d) / np.outer(sd, sd)))
    return tuple(sorted(_kept(d, lambda i, j: float(rho[i, j]), sd.tolist(), tau)))


def _kept(d: int, rho: Callable[[int, int], float], spread: Sequence[float], tau: float) -> set[int]:
    left, keep = sorted(range(d), key=lambda j: (-spread[j], j)), set()
    while left:
        head = left.pop(0)
        keep.add(head)
        left = [j for j in left if rho(min(head, j), max(head, j)) < tau]
    return keep


def hull_slopes(x: np.ndarray, at: Sequence[float]) -> list[float]:
    """Slopes of the edges, above and below the places ``at``, of the convex hull of points (a row each: place, value)."""
    x = x[np.lexsort((x[:, 1], x[:, 0]))]
    parts = np.array_split(np.arange(len(x)), min(len(x), 256))
    out = set()
    for sign in (1.0, -1.0):
        # the highest point of each of a few stretches, and both ends
        top = x[sorted({0, len(x) - 1, *(int(p[np.argmax(sign * x[p, 1])]) for p in parts)})]
        edge: list[tuple[float, float]] = []
        for p, v in zip(top[:, 0].tolist(), (sign * top[:, 1]).tolist(), strict=True):
            while len(edge) > 1 and (edge[-1][0] - edge[-2][0]) * (v - edge[-2][1]) <= (edge[-1][1] - edge[-2][1]) * (p - edge[-2][0]):
                edge.pop()
            edge.append((p, v))
        places = [e[0] for e in edge]
        for c in at:
            j = min(max(bisect_right(places, c), 1), len(edge) - 1)
            if j >= 1 and edge[j][0] > edge[j - 1][0]:
                out.add(sign * (edge[j][1] - edge[j - 1][1]) / (edge[j][0] - edge[j - 1][0]))
    return sorted(out)


def hull_lines(points: DataFrame, plan: GridPlan, sample: np.ndarray, most: int = 12) -> list[Line]:
    """Lines that enclose all points, for the extents of faces in dimensions that aren't cut.

    What lies between two points lies in the convex hull of all.  In each plane of a cut dimension and one without cuts, the
    hull of the sample gives slopes at the plan's cuts; how far lines of these slopes must stand off is found from all points, in
    one narrow pass.  Any slope is sound, and those of the hull leave the least room.
    """
    rest = [j for j in range(plan.dims) if j not in plan.axes]
    pairs = []
    for axis, level in zip(plan.axes, plan.levels, strict=True):
        cuts = np.unique([c for some in level for c in some])
        cuts = cuts[np.unique(np.linspace(0, len(cuts) - 1, min(len(cuts), most)).astype(int))] if len(cuts) else cuts
        for r in rest:
            pairs += [(r, axis, s) for s in [0.0, *(hull_slopes(sample[:, [axis, r]], cuts.tolist()) if len(sample) > 1 else [])]]
    if not pairs:
        return []
    xs = coords(points)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = np.full(len(pairs), np.inf), np.full(len(pairs), -np.inf)
        for batch in batches:
            x = matrix(batch, xs)
            if len(x):
                for n, (r, i, slope) in enumerate(pairs):
                    v = x[:, r] - slope * x[:, i]
                    lo[n], hi[n] = min(lo[n], v.min()), max(hi[n], v.max())
        if np.isfinite(lo).all():
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(pairs)), pa.int32()), pa.array(lo), pa.array(hi)], names=["n", "lo", "hi"])

    ends = points.select(*xs).mapInArrow(run, "n int, lo double, hi double").groupBy("n").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).collect()
    out = []
    for e in ends:
        r, i, slope = pairs[e["n"]]
        # a hair wider, for the rounding of the products
        pad = 1e-9 * (abs(e["lo"]) + abs(e["hi"]) + abs(slope) * max(map(abs, plan.extent[i])) + 1e-300)
        out.append((r, i, slope, e["lo"] - pad, e["hi"] + pad))
    return out
