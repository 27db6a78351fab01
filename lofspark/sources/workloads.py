"""The experiment workloads on the given tables, each as a Spark point set and as DuckDB SQL for its oracle."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lofspark.functions.tables import coords
from lofspark.sources.points import replicate_shift


@dataclass(frozen=True)
class Workload:
    name: str
    dims: int
    points: Callable[[SparkSession, str], DataFrame]
    sql: str  # a query of id, x0, x1, ...


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _doubles(df: DataFrame) -> DataFrame:
    return df.select(F.col("id").cast("long").alias("id"), *[F.col(c).cast("double").alias(c) for c in coords(df)])


def _same(table: str, columns: str, where: str = "", duck: str | None = None) -> tuple[Callable, str]:
    """A workload whose columns read alike in both dialects, but for ``duck``."""

    def points(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = _table(spark, sf_dir, table)
        if where:
            df = df.filter(where)
        return _doubles(df.selectExpr(*[c.strip() for c in columns.split(";")]))

    inner = f"SELECT {(duck or columns).replace(';', ',')} FROM {table}" + (f" WHERE {where}" if where else "")
    d = columns.count(";")
    return points, f"SELECT id::BIGINT AS id, {', '.join(f'x{j}::DOUBLE AS x{j}' for j in range(d))} FROM ({inner})"


_DAYS = "datediff(o_orderdate, date'1995-01-01')"
_DAYS_DUCK = "datediff('day', date '1995-01-01', o_orderdate)"


def _days(columns: str) -> dict:
    return {"columns": columns.replace("DAYS", _DAYS), "duck": columns.replace("DAYS", _DAYS_DUCK).replace(" div ", " // ")}


EVENTS = Workload("events", 2, *_same("events", "event_id AS id; value AS x0; timestampdiff(MICROSECOND, timestamp_ntz'2024-01-01 00:00:00', ts) / 3.6e9D AS x1", duck="event_id AS id; value AS x0; (epoch_us(ts) - epoch_us(timestamp '2024-01-01')) / 3.6e9::DOUBLE AS x1"))
ORDERS = Workload("orders", 2, *_same("orders", **_days("o_orderkey AS id; o_totalprice / 1000 AS x0; DAYS AS x1")))
BLOCKS = Workload(
    "blocks",
    2,
    *_same(
        "orders",
        **_days("o_orderkey AS id; CASE WHEN o_orderkey <= 12 THEN 1000 * (o_orderkey % 4) + 550 ELSE 1000 * (o_custkey % 4) + o_totalprice / 5000 END AS x0; CASE WHEN o_orderkey <= 12 THEN 1000 * (o_orderkey div 4) + 550 ELSE 1000 * ((o_custkey div 4) % 4) + DAYS / 24 END AS x1"),
    ),
)
SEGMENTS = Workload("segments4d", 4, *_same("orders", **_days("o_orderkey AS id; o_totalprice / 5000 AS x0; DAYS / 24 AS x1; o_totalprice / 5000 + 0.05D * (o_custkey % 13 - 6) AS x2; DAYS / 24 + 0.05D * (o_orderkey % 11 - 5) AS x3")))
SEGMENTS = Workload(SEGMENTS.name, 4, SEGMENTS.points, SEGMENTS.sql.replace("0.05D", "0.05::DOUBLE"))
_RA, _DEC = "(o_totalprice / 80000)", "(DAYS / 1000 - CAST(1.2 AS DOUBLE))"
_SKY = (_RA, _DEC, f"cos{_DEC} * cos{_RA}", f"cos{_DEC} * sin{_RA}", f"sin{_DEC}", f"CAST(0.8 AS DOUBLE) * {_RA} + CAST(0.6 AS DOUBLE) * {_DEC}", f"CAST(0.8 AS DOUBLE) * {_DEC} - CAST(0.6 AS DOUBLE) * {_RA}", "o_orderkey / 10000")
#: Six decimals, so that the last bits of trigonometric functions don't matter.
_SKY_COLUMNS = _days("; ".join(["o_orderkey AS id", *[f"floor(({e}) * CAST(1000000 AS DOUBLE) + CAST(0.5 AS DOUBLE)) / CAST(1000000 AS DOUBLE) AS x{j}" for j, e in enumerate(_SKY)]]))
SKY = Workload("sky8d", 8, *_same("orders", **_SKY_COLUMNS))
EMBEDDINGS = Workload("embed8d", 8, *_same("embeddings", "vec_id AS id; " + "; ".join(f"embedding[{j}] AS x{j}" for j in range(8)), duck="vec_id AS id; " + "; ".join(f"embedding[{j + 1}] AS x{j}" for j in range(8))))
SUPPLIER = Workload("supplier", 1, *_same("supplier", "s_suppkey AS id; s_acctbal AS x0"))
CUSTOMER = Workload("customer", 2, *_same("customer", "c_custkey AS id; c_acctbal AS x0; c_nationkey AS x1"))
PART = Workload("part", 2, *_same("part", "p_partkey AS id; p_retailprice AS x0; p_size AS x1"))


def _lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    grid = _table(spark, sf_dir, "lineitem").selectExpr("cast(l_linenumber AS bigint) AS a", "cast(l_quantity AS bigint) AS b", "cast(l_partkey % 50 AS bigint) AS c").distinct()
    grid = grid.selectExpr("10000 * a + 100 * b + c AS id", "400 * (a - 1) + b AS x0", "c AS x1")
    planted = _table(spark, sf_dir, "orders").filter("o_orderkey <= 12").selectExpr("o_orderkey AS id", "400 * ((o_orderkey - 1) % 6) + 225 AS x0", "CASE WHEN o_orderkey <= 6 THEN -150 ELSE 200 END AS x1")
    return _doubles(grid.unionByName(planted))


LATTICE = Workload(
    "lattice",
    2,
    _lattice,
    """SELECT id::BIGINT AS id, x0::DOUBLE AS x0, x1::DOUBLE AS x1 FROM (
      SELECT 10000 * a + 100 * b + c AS id, 400 * (a - 1) + b AS x0, c AS x1
      FROM (SELECT DISTINCT l_linenumber::BIGINT AS a, l_quantity::BIGINT AS b, (l_partkey % 50)::BIGINT AS c FROM lineitem)
      UNION ALL SELECT o_orderkey, 400 * ((o_orderkey - 1) % 6) + 225, CASE WHEN o_orderkey <= 6 THEN -150 ELSE 200 END
      FROM orders WHERE o_orderkey <= 12)""",
)

_FEATURES = ("length(text)", "length(REPLACE_ALL(text, '[^ ]')) + 1", "octet_length(text)", "length(REPLACE_ALL(text, '[^\\n]'))", "length(REPLACE_ALL(text, '[^aeiouAEIOU]'))", "length(REPLACE_ALL(text, '[^A-Za-z]'))", "length(REPLACE_ALL(text, '[^ ]'))", "length(REPLACE_ALL(text, '[^0-9]'))")


def _feature(form: str, duck: bool) -> str:
    import re

    form = re.sub(r"REPLACE_ALL\((\w+), ('[^']*')\)", r"regexp_replace(\1, \2, '', 'g')" if duck else r"regexp_replace(\1, r\2, '')", form)
    return form.replace("octet_length(text)", "strlen(text)") if duck else form


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "documents").filter("text IS NOT NULL").selectExpr("doc_id", *[f"{_feature(f, False)} AS x{j}" for j, f in enumerate(_FEATURES)])
    xs = [f"x{j}" for j in range(8)]
    return _doubles(rows.groupBy(*xs).agg(F.min("doc_id").alias("id")))


DOCUMENTS = Workload(
    "docs8d",
    8,
    _documents,
    "SELECT min(doc_id)::BIGINT AS id, " + ", ".join(f"x{j}::DOUBLE AS x{j}" for j in range(8)) + " FROM (SELECT doc_id, " + ", ".join(f"{_feature(f, True)} AS x{j}" for j, f in enumerate(_FEATURES)) + " FROM documents WHERE text IS NOT NULL) GROUP BY " + ", ".join(f"x{j}" for j in range(8)),
)

def _replica(name: str, where: str, duck: str) -> Workload:
    """All events four times, moved by their extent along each axis and both."""

    def points(spark: SparkSession, sf_dir: str) -> DataFrame:
        return replicate_shift(EVENTS.points(spark, sf_dir)).filter(where)

    span = f"SELECT max(x0) - min(x0) AS w0, max(x1) - min(x1) AS w1 FROM ({EVENTS.sql})"
    moved = f"SELECT id * 4 + j AS id, x0 + CASE WHEN j & 1 = 1 THEN w0 ELSE 0 END AS x0, x1 + CASE WHEN j >> 1 = 1 THEN w1 ELSE 0 END AS x1 FROM ({EVENTS.sql}) CROSS JOIN ({span}) CROSS JOIN (SELECT unnest([0, 1, 2, 3]) AS j)"
    return Workload(name, 2, points, f"SELECT * FROM ({moved}) WHERE {duck}")


REPLICA = _replica("replica", "true", "true")
#: Every second row of that: two copies of each event, alternately.
HALF = _replica("half", "(id div 4 + id % 4) % 2 = 0", "(id // 4 + id % 4) % 2 = 0")


def first_days(days: int) -> Workload:
    """Nested sizes: the first days of the events."""
    return Workload(f"events{days}d", 2, lambda spark, sf_dir: EVENTS.points(spark, sf_dir).filter(F.col("x1") < 24.0 * days), f"SELECT * FROM ({EVENTS.sql}) WHERE x1 < {24.0 * days}")


#: An attribute out of a JSON column.
ATTRIBUTE = Workload("attribute", 2, *_same("events", "event_id AS id; value AS x0; cast(get_json_object(props, '$.k') AS double) AS x1", duck="event_id AS id; value AS x0; json_extract_string(props, '$.k')::DOUBLE AS x1"))


def _lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    grid = _table(spark, sf_dir, "lineitem").selectExpr("cast(l_quantity AS bigint) AS a", "cast(round(l_discount * 100) AS bigint) AS b", "cast(round(l_tax * 100) AS bigint) AS c").distinct()
    return _doubles(grid.selectExpr("10000 * a + 100 * b + c AS id", "a AS x0", "b AS x1", "c AS x2"))


#: The occupied places of a three-dimensional lattice: nothing but ties.
LINEITEM = Workload(
    "lineitem",
    3,
    _lineitem,
    """SELECT 10000 * a + 100 * b + c AS id, a::DOUBLE AS x0, b::DOUBLE AS x1, c::DOUBLE AS x2 FROM (
      SELECT DISTINCT l_quantity::BIGINT AS a, round(l_discount * 100)::BIGINT AS b, round(l_tax * 100)::BIGINT AS c FROM lineitem)""",
)

#: Independent problems in one set: (points with their key, key, SQL).
GROUPED = {
    "segment": ("customer", "c_custkey AS id; c_mktsegment AS g; c_acctbal AS x0; c_nationkey AS x1"),
    "returnflag": ("lineitem", "10000 * cast(l_quantity AS bigint) + 100 * cast(round(l_discount * 100) AS bigint) + cast(round(l_tax * 100) AS bigint) AS id; l_returnflag AS g; cast(l_quantity AS bigint) AS x0; cast(round(l_discount * 100) AS bigint) AS x1; cast(round(l_tax * 100) AS bigint) AS x2"),
    "event_type": ("events", "event_id AS id; event_type AS g; value AS x0; cast(user_id AS double) AS x1"),
    "lang": ("documents", "doc_id AS id; lang AS g; cast(n_chars AS double) AS x0; cast(doc_id % 97 AS double) AS x1"),
}


def grouped(name: str) -> tuple[Callable[[SparkSession, str], DataFrame], str, int]:
    """Points with their group ``g``, the SQL of the same, and the dimensions."""
    table, columns = GROUPED[name]
    d = columns.count(" AS x")
    xs = [f"x{j}" for j in range(d)]

    def points(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = _table(spark, sf_dir, table).selectExpr(*[c.strip() for c in columns.split(";")]).filter("g IS NOT NULL")
        return rows.select(F.col("id").cast("long").alias("id"), "g", *[F.col(c).cast("double").alias(c) for c in xs]).dropDuplicates(["g", "id"])

    sql = f"SELECT DISTINCT id::BIGINT AS id, g, {', '.join(f'{c}::DOUBLE AS {c}' for c in xs)} FROM (SELECT {columns.replace(';', ',')} FROM {table}) WHERE g IS NOT NULL"
    return points, sql, d


ALL = {w.name: w for w in (EVENTS, ORDERS, LATTICE, BLOCKS, SEGMENTS, DOCUMENTS, SKY, EMBEDDINGS, SUPPLIER, CUSTOMER, PART, REPLICA, HALF, ATTRIBUTE, LINEITEM)}
