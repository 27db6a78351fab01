"""Top-N outliers of each closed window of a stream.

The reference data are static; this is an extension.  Points are kept, by their windows' ends, in a folder beside the query's
checkpoint; when the watermark passes a window's end, the window is handed, whole and once, to the batch search, however many
rows it has.  Rows later than the watermark are dropped, as the watermark's contract says.  Windows tumble or slide;
``closed_windows`` also follows sessions of a key, whose rows are state.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lofspark.functions.tables import shared_dir
from lofspark.operators.semantics import scores
from lofspark.plans.search import grouped_neighbours


def tumbling(ts: str, size: str) -> Column:
    return F.window(ts, size)


def sliding(ts: str, size: str, step: str) -> Column:
    return F.window(ts, size, step)


def session(ts: str, gap: str) -> Column:
    return F.session_window(ts, gap)


def closed_windows(stream: DataFrame, ts: str, by: Column, lateness: str, keep: Sequence[str], keys: Sequence[str] = ()) -> DataFrame:
    """(win_start, keys, rows): each window's points, emitted when it is closed.  A window's points are its state.

    Session windows need at least one key.
    """
    rows = F.collect_list(F.struct(*keep)).alias("rows")
    grouped = stream.withWatermark(ts, lateness).groupBy(by.alias("w"), *keys).agg(rows)
    return grouped.select(F.col("w.start").alias("win_start"), *keys, "rows")


def window_box(rows: int) -> int:
    """Rows a box of a batch of closed windows: several boxes for every core, if there are that many rows."""
    return max(20_000, rows // 100)


def window_top(points: DataFrame, n: int, k: int) -> DataFrame:
    """(win, rank, id, lof): the top n of every window of (id, win, x0..), each window a problem of its own."""
    nn, who = grouped_neighbours(points, "win", k, window_box)
    found = scores(nn.select("id", "nid", "d")).join(who, "id")
    rank = F.row_number().over(Window.partitionBy("win").orderBy(F.round("lof", 6).desc(), "member"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= n).select("win", "rank", F.col("member").alias("id"), F.round("lof", 6).alias("lof"))


def stream_topn(stream: DataFrame, ts: str, by: Column, lateness: str, dims: Sequence[str], n: int, k: int, path: str, checkpoint: str, top: Callable[[DataFrame, int, int], DataFrame] = window_top):
    """Start a query that writes every closed window's answer under ``path``, one folder a batch, overwritten on a retry.

    ``by``: tumbling or sliding windows of ``ts``.  The watermark is the latest time seen less ``lateness``; each batch's rows and
    latest time are written before its windows are closed, so a batch that runs again finds what it found before.
    """
    held = f"{checkpoint.rstrip('/')}-windows"

    def batch(df: DataFrame, number: int) -> None:
        spark = df.sparkSession
        latest = F.unix_micros(F.max(F.col(ts)) - F.expr(f"INTERVAL {lateness}")).alias("mark")
        df.agg(latest).write.mode("overwrite").parquet(f"{held}/marks/batch={number}")
        marks = spark.read.schema("mark long, batch int").parquet(f"{held}/marks")
        before, now = marks.agg(F.max(F.when(F.col("batch") < number, F.col("mark"))), F.max(F.when(F.col("batch") <= number, F.col("mark")))).first()
        rows = df.select(by.alias("w"), "id", *dims).select(F.unix_micros("w.start").alias("win"), F.unix_micros("w.end").alias("end"), "id", *dims)
        rows = rows if before is None else rows.filter(F.col("end") > before)
        rows.write.mode("overwrite").partitionBy("end").parquet(f"{held}/rows/batch={number}")
        if now is None:
            return
        kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
        closed = spark.read.schema(f"{kept}, batch int").option("basePath", f"{held}/rows").parquet(f"{held}/rows").filter((F.col("batch") <= number) & (F.col("end") <= now))
        closed = closed if before is None else closed.filter(F.col("end") > before)
        top(closed.select("id", "win", *dims), n, k).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(batch).start()


def replay(spark: SparkSession, sf_dir: str, days: int = 10, n: int = 3, k: int = 6) -> DataFrame:
    """The events as a stream in windows of ``days``, closed by a last marker row; equals the batch answer."""
    base = shared_dir(spark)
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    hours = F.expr("timestampdiff(MICROSECOND, timestamp_ntz'2024-01-01 00:00:00', ts) / 3.6e9D")
    rows = events.select(F.col("event_id").alias("id"), F.col("ts").cast("timestamp").alias("ts"), F.col("value").cast("double").alias("x0"), hours.alias("x1"))
    rows.write.parquet(f"{base}/in/a")
    last = rows.agg(F.max("ts").alias("t")).select(F.lit(-1).cast("long").alias("id"), (F.col("t") + F.expr(f"INTERVAL {3 * days} DAYS")).alias("ts"), F.lit(0.0).alias("x0"), F.lit(0.0).alias("x1"))
    last.write.parquet(f"{base}/in/b")
    stream = spark.readStream.schema(rows.schema).option("recursiveFileLookup", "true").parquet(f"{base}/in")
    query = stream_topn(stream, "ts", tumbling("ts", f"{days} days"), "1 hour", ["x0", "x1"], n, k, f"{base}/out", f"{base}/state")
    query.awaitTermination()
    out = spark.read.schema("win long, rank int, id long, lof double, batch int").parquet(f"{base}/out")
    return out.select(F.expr(f"win div {days * 86_400_000_000}").alias("win"), "rank", "id", "lof").filter("id >= 0")
