"""Reading point sets and writing answers.

A point set is a DataFrame of ``id`` (long, unique) and ``x0``, ``x1``, ... (double, no nulls).  Only these columns are asked of
the source, so column pruning and filters reach a Parquet or ORC scan.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lofspark.functions.tables import coords


def as_double(df: DataFrame, column: str | Column) -> Column:
    """Numbers as they are, times as days since 1970, booleans as 0 and 1, number-like strings by their value."""
    c = F.col(column) if isinstance(column, str) else column
    kind = df.select(c).schema[0].dataType
    if isinstance(kind, T.DateType):
        return F.datediff(c, F.lit("1970-01-01").cast("date")).cast("double")
    if isinstance(kind, T.TimestampNTZType):
        return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), c) / F.lit(86_400e6)
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c) / F.lit(86_400e6)
    if isinstance(kind, T.StringType):
        return c.try_cast("double")
    return c.cast("double")


def to_points(df: DataFrame, id_col: str | Column, dims: Sequence[str | Column], nulls: str = "drop", scale: str | None = None) -> DataFrame:
    """id and x0.. of the given columns.

    ``nulls``: ``drop`` leaves rows out that lack a number or have NaN, ``fail`` raises on the first one.
    ``scale``: ``minmax`` or ``zscore`` over all rows (one aggregate), or none.
    """
    ident = F.col(id_col) if isinstance(id_col, str) else id_col
    xs = [as_double(df, c).alias(f"x{j}") for j, c in enumerate(dims)]
    out = df.select(ident.cast("long").alias("id"), *xs)
    names = coords(out)
    bad = F.col("id").isNull()
    for c in names:
        bad = bad | F.col(c).isNull() | F.isnan(c)
    if nulls == "fail":
        out = out.filter(F.when(bad, F.raise_error(F.lit("a point lacks a coordinate"))).otherwise(F.lit(True)))
    else:
        out = out.filter(~bad)
    if scale:
        a, b = (F.min, F.max) if scale == "minmax" else (F.avg, F.stddev_pop)
        row = out.agg(*[f(c).alias(f"{n}_{c}") for c in names for n, f in (("a", a), ("b", b))]).first()
        for c in names:
            lo, hi = float(row[f"a_{c}"] or 0.0), float(row[f"b_{c}"] or 0.0)
            width = (hi - lo if scale == "minmax" else hi) or 1.0
            out = out.withColumn(c, (F.col(c) - F.lit(lo)) / F.lit(width))
    return out


def read_points(spark: SparkSession, path: str, id_col: str, dims: Sequence[str], fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Points of a Parquet, ORC, JSON or CSV data set; text formats need a schema, nothing is inferred."""
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json"):
        raise ValueError("text formats need a schema")
    return to_points(reader.load(path), id_col, dims)


def dedupe(points: DataFrame) -> DataFrame:
    """One point a place, the least id; ``n`` counts what stood there."""
    xs = coords(points)
    return points.groupBy(*xs).agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("n")).select("id", *xs, "n")


def replicate_shift(points: DataFrame, offsets: Sequence[float] | None = None) -> DataFrame:
    """The set and copies of it shifted by its extent along every subset of dimensions: 2^d times the rows, ids id * 2^d + copy."""
    xs = coords(points)
    if offsets is None:
        row = points.agg(*[(F.max(c) - F.min(c)).alias(c) for c in xs]).first()
        offsets = [float(row[c] or 0.0) for c in xs]
    copies = F.explode(F.sequence(F.lit(0), F.lit(2 ** len(xs) - 1)))
    out = points.withColumn("_copy", copies)
    moved = [(F.col(c) + F.when(F.shiftright("_copy", j).bitwiseAND(1) == 1, F.lit(offsets[j])).otherwise(F.lit(0.0))).alias(c) for j, c in enumerate(xs)]
    return out.select((F.col("id") * 2 ** len(xs) + F.col("_copy")).alias("id"), *moved)


def window(points: DataFrame, lo: Sequence[float], hi: Sequence[float]) -> DataFrame:
    """Points of a half-open box; comparisons that a scan can push down."""
    for c, a, b in zip(coords(points), lo, hi, strict=True):
        points = points.filter((F.col(c) >= F.lit(a)) & (F.col(c) < F.lit(b)))
    return points


def write_answer(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", partition_by: Sequence[str] = ()) -> None:
    """Write scores, answers or metrics."""
    df.write.format(fmt).mode(mode).partitionBy(*partition_by).save(path)
