"""The SQL surface and the stream."""

from pyspark.sql import functions as F

from lofspark.operators.semantics import knn_brute, knn_join
from lofspark.plans.search import dual_safe
from lofspark.sources import workloads as W
from lofspark.sqlapi import register_functions, register_neighbours, register_views
from lofspark.streaming.windows import closed_windows, session, sliding, stream_topn, tumbling, window_top
from tests.conftest import SF


def test_views(spark):
    points = W.EVENTS.points(spark, SF)
    found = dual_safe(points, 6, 10, target_rows=300)
    register_views(found, 10)
    register_neighbours(knn_brute(points, 6))
    rows = spark.sql("SELECT t.id, t.lof, s.lof AS again FROM lof_topn t JOIN lof_scores s USING (id) ORDER BY rank").collect()
    assert len(rows) == 10 and all(r["lof"] == r["again"] for r in rows)
    assert spark.sql("SELECT sum(`rows`) AS n FROM lof_boxes").first()["n"] == 1000
    assert spark.sql("SELECT count(*) AS n FROM lof_knn WHERE rank = 1").first()["n"] == 1000


def test_table_function_scores_groups(spark):
    W.CUSTOMER.points(spark, SF).join(spark.read.parquet(f"{SF}/customer.parquet").selectExpr("c_custkey AS id", "c_mktsegment AS seg"), "id").createOrReplaceTempView("pts")
    register_functions(spark, "lof_groups")
    got = spark.sql("SELECT g.* FROM lof_groups(TABLE(pts) PARTITION BY (seg), 6, 3) g").collect()
    from lofspark.plans.queries import QUERIES

    want = {(r["rank"], r["id"]) for r in QUERIES["grouped_topn_segment"](spark, SF).filter("rank <= 3").collect()}
    assert {(r["rank"], r["id"]) for r in got} == want


def test_windows_of_a_stream(spark, tmp_path):
    rows = [(i, f"2024-01-01 00:{i % 50:02d}:00", float(i % 7)) for i in range(100)] + [(999, "2024-01-03 00:00:00", 0.0)]
    spark.createDataFrame(rows, "id long, t string, x0 double").selectExpr("id", "cast(t AS timestamp) AS ts", "x0", "1 AS g").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("id long, ts timestamp, x0 double, g int").parquet(str(tmp_path / "in"))
    for number, (by, windows) in enumerate(((sliding("ts", "30 minutes", "15 minutes"), 5), (session("ts", "20 minutes"), 1))):
        name = f"closed{number}"
        q = closed_windows(stream, "ts", by, "1 hour", ["id", "x0"], ["g"]).writeStream.format("memory").queryName(name).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / name)).start()
        q.awaitTermination()
        got = spark.table(name)
        assert got.count() == windows
        assert got.select(F.explode("rows.id").alias("i")).distinct().count() == 100


def test_a_stream_in_batches_gives_the_answers_of_its_windows(spark, tmp_path):
    """A file a batch; a row that comes too late is dropped, one within the lateness is kept."""
    rows = [(i, f"2024-01-01 0{i // 40}:{i % 40:02d}:00", float(i * i % 19)) for i in range(120)]
    parts = [rows[:40], rows[40:80], [(500, "2024-01-01 00:30:00", 3.5), (501, "2024-01-01 01:30:00", 4.5), *rows[80:]], [(999, "2024-01-02 00:00:00", 0.0)]]
    make = lambda some: spark.createDataFrame(some, "id long, t string, x0 double").selectExpr("id", "cast(t AS timestamp) AS ts", "x0")
    for i, some in enumerate(parts):
        make(some).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        query = stream_topn(spark.readStream.schema("id long, ts timestamp, x0 double").parquet(str(tmp_path / "in")), "ts", tumbling("ts", "1 hour"), "10 minutes", ["x0"], 3, 4, str(tmp_path / "out"), str(tmp_path / "state"))
        query.awaitTermination()
    got = {tuple(r) for r in spark.read.schema("win long, rank int, id long, lof double").parquet(str(tmp_path / "out")).select("win", "rank", "id", "lof").collect()}
    kept = make([r for r in [*parts[0], *parts[1], *parts[2]] if r[0] != 500])
    points = kept.select("id", F.unix_micros(F.window("ts", "1 hour").start).alias("win"), "x0")
    assert got == {tuple(r) for r in window_top(points, 3, 4).collect()} and len(got) == 9


def test_each_window_is_its_own_problem(spark):
    pts = spark.range(40).selectExpr("id", "id % 2 AS win", "cast(id * id % 17 AS double) AS x0")
    both = window_top(pts, 3, 4)
    one = window_top(pts.filter("win = 1"), 3, 4)
    assert both.filter("win = 1").exceptAll(one).isEmpty() and both.count() == 6
    assert knn_join(pts.drop("win"), 4).count() == 160
