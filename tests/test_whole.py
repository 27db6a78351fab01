"""Queries on whole tables, where SQL is too slow or brute force ends."""

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.conftest import SF

from lofspark.operators.semantics import knn_brute, knn_join, scores, top_n
from lofspark.plans.queries import QUERIES
from lofspark.plans.search import neighbours
from lofspark.sources import workloads as W


@pytest.mark.parametrize(("name", "w", "rows"), [("sky8d_topn_corr", W.SKY, 1500), ("replica4x_topn", W.REPLICA, 4000), ("half_topn", W.HALF, 2000)])
def test_workload_has_all_rows(spark, name, w, rows):
    points = w.points(spark, SF)
    assert points.count() == rows
    want = [(r["id"], round(r["lof"], 6)) for r in top_n(scores(knn_brute(points, 6)), 10, decimals=6).collect()]
    assert [(r["id"], r["lof"]) for r in QUERIES[name](spark, SF).orderBy("rank").collect()] == want


def test_ties_of_all_parts(spark):
    want = {r["id"]: (r["neighbours"], r["kdist"]) for r in knn_join(W.PART.points(spark, SF), 6, ties="all").groupBy("id").agg(F.count("nid").alias("neighbours"), F.round(F.max("d"), 6).alias("kdist")).collect()}
    assert len(want) == 200
    assert {r["id"]: (r["neighbours"], r["kdist"]) for r in QUERIES["part_ties_all"](spark, SF).collect()} == want


def test_ties_across_boxes_and_in_large_groups(spark):
    rows = [(31 * i + j, float(i), float(j)) for i in range(31) for j in range(31)] + [(1000 + i, 15.0, 15.0) for i in range(40)]
    points = spark.createDataFrame(rows, "id long, x0 double, x1 double")
    want = sorted(map(tuple, knn_join(points, 3, ties="all").select("id", "nid", "d", "rank").collect()))
    assert sorted(map(tuple, neighbours(points, 3, 200, ties="all").collect())) == want


@pytest.mark.parametrize("name", ["events_kdistance", "point_bound"])
def test_definitions_on_more_rows_than_brute_force_takes(spark, name):
    """knn_brute refuses more than 50,000 rows."""
    sf, w, rows = "/root/testdata/sf0.1", *((W.EVENTS, 100_000) if name == "events_kdistance" else (W.BLOCKS, 150_000))
    got = {r[0]: r[1] for r in QUERIES[name](spark, sf).collect()}
    assert len(got) == rows
    if name == "events_kdistance":
        table = w.points(spark, sf).toPandas()
        x = table[["x0", "x1"]].to_numpy()
        for i in range(0, rows, 5000):
            d = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
            assert got[table["id"][i]] == pytest.approx(np.partition(d, 6)[6], abs=2e-6)
