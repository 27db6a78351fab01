"""Supporting areas: how far neighbour balls reach out of a box, and which points are copied to which boxes."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lofspark.functions import kernels
from lofspark.functions.tables import coords, matrix
from lofspark.operators.partitioning import Box, GridPlan

INF = float("inf")


def support_bounds(core: DataFrame, plan: GridPlan) -> DataFrame:
    """(pid, ext_lo, ext_hi): per side, the farthest that any core ball (radius ``kdist``) reaches; sides that are the
    domain's border stay infinite.  core: pid, x0.., kdist."""
    xs = coords(core)
    lows = F.array(*[F.min(F.col(c) - F.col("kdist")) for c in xs]).alias("ext_lo")
    highs = F.array(*[F.max(F.col(c) + F.col("kdist")) for c in xs]).alias("ext_hi")
    return core.groupBy("pid").agg(lows, highs)


def outer_points(placed: DataFrame, k: int) -> DataFrame:
    """(pid, x0.., kdist) of the points whose balls may shape their box's supporting area, by neighbours in the own box only."""
    xs = coords(placed)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        x = matrix(table, xs)
        at, kdist = kernels.outermost(table.column("id").to_numpy(), x, k)
        return pa.table({"pid": pa.array([key[0].as_py()] * len(at), pa.int32()), **{c: pa.array(x[at, j]) for j, c in enumerate(xs)}, "kdist": pa.array(kdist)})

    return placed.select("pid", "id", *xs).groupBy("pid").applyInArrow(run, f"pid int, {', '.join(f'{c} double' for c in xs)}, kdist double")


def needed_faces(home: Box, target: Box) -> int:
    """Bits (2 * axis + side) of the faces of ``home`` beyond which ``target`` extends."""
    mask = 0
    for j in range(len(home.lo)):
        if target.lo[j] < home.lo[j]:
            mask |= 1 << (2 * j)
        if target.hi[j] > home.hi[j]:
            mask |= 1 << (2 * j + 1)
    return mask


#: Pairs of boxes that are broadcast at most; more are shuffled.
MAX_PAIRS = 1_000_000
PAIRS = "pid int, target int, area_lo array<double>, area_hi array<double>, faces long"


def meeting(plan: GridPlan, pid: int, lo: Sequence[float], hi: Sequence[float]) -> tuple[list[int], list[float], list[float]]:
    """The other boxes that the supporting area of box ``pid`` meets, whose balls reach from ``lo`` to ``hi``; and that area."""
    box = plan.box(pid)
    # a dimension without cuts has no box side; the balls' own reach bounds it
    lo = [min(a, e) if j in plan.axes else e for j, (a, e) in enumerate(zip(box.lo, lo, strict=True))]
    hi = [max(a, e) if j in plan.axes else e for j, (a, e) in enumerate(zip(box.hi, hi, strict=True))]
    return [home for home in plan.touching(lo, hi) if home != pid] if plan.axes else [], lo, hi


def routes(core: DataFrame, plan: GridPlan) -> DataFrame:
    """(pid, target, area_lo, area_hi, faces): pairs of boxes of which the target's supporting area reaches box ``pid``.

    core: pid, x0.., kdist.  A row a box is shuffled, and each area is looked up down the plan's cuts where its row is, so the work
    follows the overlaps and nothing comes to the driver.
    """
    shared = core.sparkSession.sparkContext.broadcast(plan)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for batch in batches:
            rows = []
            for target, lo, hi in zip(*[batch.column(i).to_pylist() for i in range(3)], strict=True):
                near, lo, hi = meeting(known, target, lo, hi)
                box = known.box(target) if near else None
                rows += [(home, target, lo, hi, needed_faces(known.box(home), box)) for home in near]
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            kinds = (pa.int32(), pa.int32(), pa.list_(pa.float64()), pa.list_(pa.float64()), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["pid", "target", "area_lo", "area_hi", "faces"])

    return support_bounds(core, plan).mapInArrow(run, PAIRS)


def route_support(points: DataFrame, pairs: DataFrame, safe: bool = False, count: int | None = None) -> DataFrame:
    """A copy of each point for every other box whose supporting area holds it, with ``home`` and the target as ``pid``.

    points: pid, x0.., and ``unsafe`` (bits of faces) if ``safe``.  Candidate targets come by an equi-join on the home
    box with the pairs of boxes, so nothing is compared with far boxes; with ``safe`` a point that is no neighbour of anything
    beyond the faces towards a target stays at home.  ``count``: how many pairs there are, if that is known; they are
    broadcast only up to ``MAX_PAIRS``.
    """
    xs = coords(points)
    count = pairs.count() if count is None else count
    joined = points.join(F.broadcast(pairs) if count <= MAX_PAIRS else pairs, "pid")
    for j, c in enumerate(xs):
        joined = joined.filter((F.col(c) >= F.col("area_lo")[j]) & (F.col(c) <= F.col("area_hi")[j]))
    if safe:
        joined = joined.filter(F.col("unsafe").bitwiseAND(F.col("faces")) != 0)
    return joined.withColumn("home", F.col("pid")).withColumn("pid", F.col("target")).drop("target", "area_lo", "area_hi", "faces")


def duplication_rate(replicas: DataFrame, core: DataFrame) -> DataFrame:
    """(core_rows, replicas, per_core, stored_per_core)."""
    a = core.agg(F.count(F.lit(1)).alias("core_rows"))
    b = replicas.agg(F.count(F.lit(1)).alias("replicas"))
    return a.crossJoin(b).select("core_rows", "replicas", (F.col("replicas") / F.col("core_rows")).alias("per_core"), ((F.col("core_rows") + F.col("replicas")) / F.col("core_rows")).alias("stored_per_core"))
