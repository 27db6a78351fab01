"""Local outlier factors from a table of neighbours: the definitions, in column expressions.

Neighbours are exactly k points, ties of distance broken by id (``ties="all"`` keeps every tie of the k-th distance).  With
coincident points a mean reachability of zero makes a density infinite; inf / inf counts as 1 and finite / inf as 0.
"""

from __future__ import annotations

import math
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lofspark.functions import kernels
from lofspark.functions.geometry import euclid
from lofspark.functions.tables import coords, matrix, written

INF = float("inf")
#: Brute force compares all pairs; its query set is broadcast, so it is bounded.
BRUTE_ROWS = 50_000


def knn_brute(points: DataFrame, k: int, max_rows: int = BRUTE_ROWS) -> DataFrame:
    """(id, nid, d, rank): the ground truth, every point against every other.

    The whole set is broadcast, so more than ``max_rows`` rows are refused; pairs are compared in blocks and never
    become rows.
    """
    spark, xs = points.sparkSession, coords(points)
    rows = points.select("id", *xs).limit(max_rows + 1).toArrow()
    if rows.num_rows > max_rows:
        raise ValueError(f"brute force is limited to {max_rows} rows; use a distributed plan")
    shared = spark.sparkContext.broadcast((rows.column("id").to_numpy(), matrix(rows, xs)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every, y = shared.value
        for batch in batches:
            ids, x = batch.column("id").to_numpy(), matrix(batch, xs)
            step = max(1, kernels.CELLS // max(1, len(every)))
            for lo in range(0, len(ids), step):
                d = kernels.squares(x[lo : lo + step], y)
                d[every[None, :] == ids[lo : lo + step, None]] = np.inf
                nid, nd = kernels.least(every, d, k)
                at, rank = np.nonzero(nid >= 0)
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo : lo + step][at]), pa.array(nid[at, rank]), pa.array(nd[at, rank]), pa.array(rank.astype(np.int32) + 1)], names=["id", "nid", "d", "rank"])

    spread = points.select("id", *xs).repartition(spark.sparkContext.defaultParallelism)
    return spread.mapInArrow(run, "id long, nid long, d double, rank int")


def knn_join(points: DataFrame, k: int, ties: str = "exact", max_rows: int = BRUTE_ROWS) -> DataFrame:
    """(id, nid, d, rank) by a self join and a window: ground truth for small sets, which compares all pairs and refuses more
    than ``max_rows`` rows.  ``plans.search`` has ``neighbours`` and ``grouped_neighbours`` for any size.

    Columns other than id and coordinates are keys: neighbours share them.
    """
    if points.limit(max_rows + 1).count() > max_rows:
        raise ValueError(f"all pairs of more than {max_rows} rows; use a distributed plan")
    xs = coords(points)
    keys = [c for c in points.columns if c not in xs and c != "id"]
    other = points.select(*[F.col(c).alias(f"o_{c}") for c in [*keys, "id", *xs]])
    on = F.col("id") != F.col("o_id")
    for c in keys:
        on = on & (F.col(c) == F.col(f"o_{c}"))
    pairs = points.join(other, on).select(*keys, "id", F.col("o_id").alias("nid"), euclid([F.col(c) for c in xs], [F.col(f"o_{c}") for c in xs]).alias("d"))
    if ties == "all":
        rank = F.rank().over(Window.partitionBy(*keys, "id").orderBy("d"))
    else:
        rank = F.row_number().over(Window.partitionBy(*keys, "id").orderBy("d", "nid"))
    return pairs.withColumn("rank", rank).filter(F.col("rank") <= k)


def k_distance(nn: DataFrame) -> DataFrame:
    """(id, kdist)."""
    return nn.groupBy("id").agg(F.max("d").alias("kdist"))


def reach_dist(nn: DataFrame, kd: DataFrame) -> DataFrame:
    """Neighbours with ``reach``: the larger of the distance and the neighbour's k-distance."""
    far = kd.select(F.col("id").alias("nid"), F.col("kdist").alias("n_kdist"))
    return nn.join(far, "nid").withColumn("reach", F.greatest("d", "n_kdist")).select("id", "nid", "d", "reach")


def inverse(mean: Column) -> Column:
    return F.when(mean == 0, F.lit(INF)).otherwise(F.lit(1.0) / mean)


def lrd(reach: DataFrame) -> DataFrame:
    """(id, lrd): the inverse of the mean reachability distance."""
    return reach.groupBy("id").agg(F.avg("reach").alias("mean")).select("id", inverse(F.col("mean")).alias("lrd"))


def ratio(a: Column, b: Column) -> Column:
    """a / b of densities: inf / inf = 1; a density is never 0."""
    return F.when((a == INF) & (b == INF), F.lit(1.0)).when(b == INF, F.lit(0.0)).otherwise(a / b)


def lof(nn: DataFrame, density: DataFrame) -> DataFrame:
    """(id, lof): the mean of the neighbours' densities over the point's own."""
    own = density.select("id", F.col("lrd").alias("own"))
    theirs = density.select(F.col("id").alias("nid"), F.col("lrd").alias("theirs"))
    return nn.select("id", "nid").join(theirs, "nid").join(own, "id").groupBy("id").agg(F.avg(ratio(F.col("theirs"), F.col("own"))).alias("lof"))


def scores(nn: DataFrame) -> DataFrame:
    """(id, kdist, lrd, lof) of all points."""
    kd = k_distance(nn)
    density = lrd(reach_dist(nn, kd))
    return kd.join(density, "id").join(lof(nn, density), "id")


#: Answers up to this size are ranked by heaps and in one task.
HEAP_ROWS = 100_000


def top_n(scored: DataFrame, n: int, by: str = "lof", id_col: str = "id", decimals: int | None = None) -> DataFrame:
    """The n rows with the largest score and their ``rank``, ties by id.

    Up to ``HEAP_ROWS`` by heaps in every task and one window; beyond, rows under the N-th score go first, the rest is sorted
    by ranges, and ranks count on from range to range.  ``decimals``: scores that agree when rounded count as ties.
    """
    key = F.col(by) if decimals is None else F.round(by, decimals)
    order = [key.desc(), F.asc(id_col)]
    if n <= HEAP_ROWS:
        return scored.orderBy(*order).limit(n).withColumn("rank", F.row_number().over(Window.orderBy(*order)))
    floor = nth_score(scored, n, by) - (0.0 if decimals is None else 10.0**-decimals)
    ranges = written(scored.filter(F.col(by) >= floor).orderBy(*order).withColumn("_range", F.spark_partition_id()))
    sizes = ranges.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))  # a row a task
    before = sizes.select("_range", (F.sum("_n").over(Window.orderBy("_range")) - F.col("_n")).alias("_before"))
    rank = F.row_number().over(Window.partitionBy("_range").orderBy(*order)) + F.col("_before")
    return ranges.join(F.broadcast(before), "_range").withColumn("rank", rank.cast("int")).filter(F.col("rank") <= n).drop("_range", "_before")


def nth_score(scored: DataFrame, n: int, by: str = "lof", bins: int = 1024) -> float:
    """The n-th largest score or a value a little below it; 0 if there are fewer than n.

    Up to ``HEAP_ROWS`` by heaps in every task; beyond by counts over ever narrower ranges, so nothing but counts leaves the tasks.
    """
    if n <= HEAP_ROWS:
        last = scored.select(by).orderBy(F.desc(by)).limit(n).agg(F.count(F.lit(1)), F.min(by)).first()
        return 0.0 if last[0] < n else min(float(last[1]), sys.float_info.max)
    low, high = scored.agg(F.min(by), F.max(F.when(F.col(by) < INF, F.col(by)))).first()
    above = scored.filter(F.col(by) == INF).count() if high is not None else 0
    if high is None or above >= n:
        return 0.0 if high is None else float(high)
    low, high, left = float(low), float(high), n - above
    for _ in range(4):
        if high <= low:
            break
        width = (high - low) / bins
        slot = F.least(F.floor((F.col(by) - F.lit(low)) / F.lit(width)), F.lit(bins - 1))
        rows = scored.filter((F.col(by) >= F.lit(low)) & (F.col(by) <= F.lit(high))).groupBy(slot.alias("slot")).agg(F.count(F.lit(1)).alias("n"), F.min(by).alias("low"), F.max(by).alias("high")).collect()
        for r in sorted(rows, key=lambda r: -r["slot"]):
            if r["n"] >= left:
                low, high = r["low"], r["high"]
                break
            left -= r["n"]
        else:
            return 0.0
    return low


def least_size(rows: int, fraction: float = 1e-6, least: int = 10) -> int:
    """The answer size of so many rows: a fraction of them, but at least ``least``."""
    return max(least, math.ceil(fraction * rows))


def resolve_n(points: DataFrame, n: int | None = None, fraction: float | None = 1e-6, least: int = 10) -> int:
    """The answer size: given, or a fraction of the rows but at least ``least``."""
    return least_size(points.count(), fraction or 0.0, least) if n is None else n
