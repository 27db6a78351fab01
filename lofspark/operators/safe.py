"""The local safe test: which points of a box can't be a neighbour of any point outside it.

For a face (or a piece of one) U is the k-th least distance, over the box's own points, to the farthest place of the
piece.  Any place on the piece has k own points within U, so a point farther than U from the piece is nobody's
neighbour beyond it.  A point is safe if that holds for every piece of every inner face.  The box's own coordinates
suffice; nothing is exchanged.

This module has the test as DataFrame operations, exactly checkable in SQL; ``functions.kernels.unsafe_mask`` is the same test
inside a box, with an index over the points.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lofspark.functions import kernels
from lofspark.functions.geometry import farthest, nearest
from lofspark.functions.tables import coords, matrix
from lofspark.operators.partitioning import GridPlan

INF = float("inf")
#: Pieces of faces that are broadcast at most; more are shuffled.
MAX_FACES = 500_000


def _given(faces: DataFrame) -> DataFrame:
    return F.broadcast(faces) if faces.count() <= MAX_FACES else faces


def face_table(spark, plan: GridPlan, segments: int = 1, hull: Mapping[int, tuple[Sequence[float], Sequence[float]]] | None = None) -> DataFrame:
    """(pid, axis, side, seg, flo, fhi) of all inner faces' pieces.  ``hull``: extents of uncut dimensions by box."""
    rows: list[tuple] = []
    for b in plan.boxes:
        within = plan.extent if hull is None else list(zip(*hull[b.pid], strict=True))
        for axis, side, lows, highs in kernels.faces(b.lo, b.hi, within, plan.axes, segments):
            rows += [(b.pid, axis, side, i, lo, hi) for i, (lo, hi) in enumerate(zip(lows.tolist(), highs.tolist(), strict=True))]
    kinds = (*[pa.int32()] * 4, *[pa.list_(pa.float64())] * 2)
    columns = list(zip(*rows, strict=True)) or [[]] * 6
    return spark.createDataFrame(pa.table([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["pid", "axis", "side", "seg", "flo", "fhi"]))


def face_bound(assigned: DataFrame, faces: DataFrame, k: int) -> DataFrame:
    """The pieces with ``u``; infinite if the box has fewer than k points."""
    xs = coords(assigned)
    d = len(xs)
    far = farthest([F.col(c) for c in xs], [F.col("flo")[j] for j in range(d)], [F.col("fhi")[j] for j in range(d)])
    keys = ["pid", "axis", "side", "seg"]
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy("far"))
    kth = assigned.join(_given(faces), "pid").select(*keys, far.alias("far")).withColumn("rn", rank).filter(F.col("rn") == k).select(*keys, F.col("far").alias("u"))
    return faces.join(kth, keys, "left").withColumn("u", F.coalesce("u", F.lit(INF)))


def _marked(assigned: DataFrame, plan: GridPlan, k: int, segments: int, mode: str) -> DataFrame:
    xs = coords(assigned)
    shared = assigned.sparkSession.sparkContext.broadcast(plan)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        known = shared.value
        box = known.box(key[0].as_py())
        unsafe = kernels.unsafe_mask(matrix(table, xs), k, box.lo, box.hi, known.extent, known.axes, segments, mode=mode)
        return table.append_column("unsafe", pa.array(unsafe))

    return assigned.groupBy("pid").applyInArrow(run, T.StructType([*assigned.schema.fields, T.StructField("unsafe", T.LongType())]))


def safe_points(assigned: DataFrame, plan: GridPlan, k: int, segments: int = 1, mode: str = "clamped", hull: Mapping | None = None) -> DataFrame:
    """Points with ``safe`` and ``unsafe`` (bits 2 * axis + side of the faces beyond which they may be neighbours).

    Without ``hull`` a box's points meet its pieces in the kernel, so points times pieces never become rows.
    """
    xs = coords(assigned)
    if hull is None:
        return _marked(assigned, plan, k, segments, mode).withColumn("safe", F.col("unsafe") == 0)
    d = len(xs)
    faces = face_table(assigned.sparkSession, plan, segments, hull)
    bounded = face_bound(assigned, faces, k)
    point, lo, hi = [F.col(c) for c in xs], [F.col("flo")[j] for j in range(d)], [F.col("fhi")[j] for j in range(d)]
    if mode == "perp":
        near = F.abs(F.array(*point)[F.col("axis")] - F.col("flo")[F.col("axis")])
    else:
        near = nearest(point, lo, hi)
    bit = F.expr("shiftleft(1L, 2 * axis + side)")
    hit = assigned.join(_given(bounded), "pid").filter(near <= F.col("u")).groupBy("id").agg(F.bit_or(bit).alias("unsafe"))
    out = assigned.join(hit, "id", "left").withColumn("unsafe", F.coalesce("unsafe", F.lit(0).cast("long")))
    return out.withColumn("safe", F.col("unsafe") == 0)
