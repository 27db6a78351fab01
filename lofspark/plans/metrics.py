"""Cost and accuracy measures: phase times, elimination, duplication, bound tightness, identity of answers."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lofspark.operators.partitioning import Rows
from lofspark.operators.prune import point_bound
from lofspark.operators.semantics import scores
from lofspark.plans.search import Search, dual_safe, early_finish, elimination, neighbours, single_node, three_step


def run_all(points: DataFrame, target_rows: Rows, k: int = 6, n: int = 10) -> dict[str, Search]:
    """All four algorithms on one point set."""
    return {
        "three_step": three_step(points, k, target_rows=target_rows),
        "early_finish": early_finish(points, k, target_rows=target_rows),
        "single_node": single_node(points, k, n),
        "dual_safe": dual_safe(points, k, n, target_rows=target_rows),
    }


def phase_frame(spark: SparkSession, found: dict[str, Search]) -> DataFrame:
    """(algo, phase, seconds, shuffled_bytes): one row a phase, and one with a null phase for the whole."""
    rows = [(algo, phase, float(seconds), moved) for algo, s in found.items() for phase, seconds, moved in s.phases]
    df = spark.createDataFrame(rows, "algo string, phase string, seconds double, shuffled_bytes long")
    return df.rollup("algo", "phase").agg(F.sum("seconds").alias("seconds"), F.sum("shuffled_bytes").alias("shuffled_bytes")).filter(F.col("algo").isNotNull())


def phase_report(spark: SparkSession, points: DataFrame, target_rows: Rows) -> DataFrame:
    return phase_frame(spark, run_all(points, target_rows))


def speedup(phases: DataFrame, base: str = "three_step") -> DataFrame:
    """(algo, seconds, speedup over ``base``)."""
    whole = phases.filter(F.col("phase").isNull()).select("algo", "seconds")
    b = whole.filter(F.col("algo") == base).select(F.col("seconds").alias("base"))
    return whole.crossJoin(b).withColumn("speedup", F.col("base") / F.col("seconds")).drop("base")


def counters_report(points: DataFrame, target_rows: Rows, k: int = 6, n: int = 10, methods: Sequence[str] = ("three_step", "early_finish", "dual_safe")) -> DataFrame:
    """One row a method: rows, pruned, safe, dually safe, retained, eliminated share, replicas, duplication."""
    run = {"three_step": lambda: three_step(points, k, target_rows=target_rows), "early_finish": lambda: early_finish(points, k, target_rows=target_rows), "dual_safe": lambda: dual_safe(points, k, n, target_rows=target_rows)}
    out = None
    for name in methods:
        found = run[name]()
        copies = found.replicas.count() if found.replicas is not None else 0
        part = elimination(found.core).select(F.lit(name).alias("method"), "*", F.lit(copies).cast("long").alias("replicas"), (F.lit(copies) / F.col("rows")).alias("duplication"))
        out = part if out is None else out.unionByName(part)
    return out


def tightness(points: DataFrame, k: int, target_rows: Rows = 2_000_000) -> DataFrame:
    """How far the point bound stands above the scores, and how often below (never)."""
    nn = neighbours(points, k, target_rows)
    both = point_bound(nn).join(scores(nn).select("id", "lof"), "id")
    return both.agg(F.count(F.lit(1)).alias("points"), F.sum((F.col("bound") < F.col("lof") - 1e-9).cast("long")).alias("violations"), F.round(F.avg(F.col("bound") / F.col("lof")), 4).alias("mean_ratio"))


def identical(a: DataFrame, b: DataFrame, keys: Sequence[str] = ("rank", "id")) -> bool:
    """Whether two answers are the same rows."""
    x, y = a.select(*keys), b.select(*keys)
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()
