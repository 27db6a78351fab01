"""Pruning rules of the top-N search: whole cells by their count, points by an upper bound of their score.

Cell rule.  In a cell of diagonal ct * cp / 2 with k + 1 points, every reachability distance is at most ct * cp and every
neighbour's density at most 1 / cp, where cp is no larger than any distance among the points concerned; so no
score there exceeds ct.  Point rule.  A score is at most the largest reachability distance over the least
nearest-neighbour distance of the neighbours.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lofspark.functions.geometry import cell_code, square_distance
from lofspark.functions.tables import coords

INF = float("inf")


def _around(points: DataFrame, side: float, axes: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """Points with their cell, and with every cell next to it, for an equi-join of near points."""
    cells = [c.alias(f"c{i}") for i, c in enumerate(cell_code([F.col(a) for a in axes], side))]
    own = points.select("*", *cells)
    near = own
    for i in range(len(axes)):
        near = near.withColumn(f"c{i}", F.explode(F.array(*[F.col(f"c{i}") + s for s in (-1, 0, 1)])))
    return own, near


def closest_pair(points: DataFrame, guess: float | None = None) -> float:
    """The least distance of any two points, exactly.

    ``guess`` must be at least the answer; by default the least gap of a sort along the first coordinate gives one.
    Points of like cells of that side meet by an equi-join on the first two coordinates.
    """
    xs = coords(points)
    if guess is None:
        guess = _some_pair(points, xs)
    if not guess or guess == INF:
        return guess
    own, near = _around(points.select("id", *xs), guess * (1 + 1e-9), xs[:2])
    other = near.select(*[F.col(c).alias(f"o_{c}") for c in ["id", *xs]], *[f"c{i}" for i in range(len(xs[:2]))])
    d2 = square_distance([F.col(c) for c in xs], [F.col(f"o_{c}") for c in xs])
    row = own.join(other, [f"c{i}" for i in range(len(xs[:2]))]).filter(F.col("id") < F.col("o_id")).agg(F.sqrt(F.min(d2)).alias("cp")).first()
    return INF if row["cp"] is None else float(row["cp"])


def _some_pair(points: DataFrame, xs: Sequence[str]) -> float:
    """The least distance of neighbours in a sort within partitions: an upper bound of the closest pair's."""
    import numpy as np
    import pyarrow as pa

    from lofspark.functions.tables import matrix

    def run(batches):
        best, last = np.inf, None
        for batch in batches:
            x = matrix(batch, xs)
            if last is not None:
                x = np.concatenate([last, x])
            if len(x) > 1:
                best = min(best, float(((x[1:] - x[:-1]) ** 2).sum(axis=1).min()))
            last = x[-1:]
        yield pa.RecordBatch.from_arrays([pa.array([float(np.sqrt(best))])], names=["d"])

    found = points.select(*xs).repartitionByRange(*xs).sortWithinPartitions(*xs).mapInArrow(run, "d double").agg(F.min("d")).first()[0]
    return INF if found is None else float(found)


def cell_counts(points: DataFrame, side: float, dims: Sequence[str] | None = None, spread: Sequence[str] = ()) -> DataFrame:
    """(c0.., n, and the extent of each column in ``spread``) of every occupied cell."""
    dims = list(dims or coords(points))
    cells = [c.alias(f"c{i}") for i, c in enumerate(cell_code([F.col(a) for a in dims], side))]
    return points.groupBy(*cells).agg(F.count(F.lit(1)).alias("n"), *[(F.max(c) - F.min(c)).alias(f"spread_{c}") for c in spread])


def cell_prune(points: DataFrame, side: float, k: int, dims: Sequence[str] | None = None, check: Sequence[str] = ()) -> DataFrame:
    """Points with ``cell_pruned``: the cell has k + 1 points, and each column in ``check`` varies by no more than the side."""
    dims = list(dims or coords(points))
    counts = cell_counts(points, side, dims, check)
    full = F.col("n") >= k + 1
    for c in check:
        full = full & (F.col(f"spread_{c}") <= side)
    names = [f"c{i}" for i in range(len(dims))]
    coded = points.select("*", *[c.alias(n) for n, c in zip(names, cell_code([F.col(a) for a in dims], side), strict=True)])
    marked = coded.join(counts.select(*names, full.alias("cell_pruned")), names)
    return marked.drop(*names)


def point_bound(nn: DataFrame) -> DataFrame:
    """(id, bound): nn has id, nid, d of all points; infinite where some neighbour coincides with another point."""
    own = nn.groupBy("id").agg(F.max("d").alias("kdist"), F.min("d").alias("nn1"))
    far = own.select(F.col("id").alias("nid"), "kdist", "nn1")
    both = nn.join(far, "nid").groupBy("id").agg(F.max(F.greatest("d", "kdist")).alias("reach"), F.min("nn1").alias("least"))
    return both.select("id", quotient(F.col("reach"), F.col("least")).alias("bound"))


def quotient(reach: Column, least: Column) -> Column:
    return F.when(least == 0, F.lit(INF)).otherwise(reach / least)


def point_prune(bounds: DataFrame, ct: float) -> DataFrame:
    """Bounds with ``point_pruned``."""
    return bounds.withColumn("point_pruned", F.col("bound") < ct)
