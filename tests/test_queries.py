"""Every query against its DuckDB oracle on the smallest tables."""

import math

import pytest
from tests.conftest import SF

from lofspark.plans.queries import ORACLE_SQL, QUERIES

SLOW = {"k_sweep", "k_sweep_blocks", "n_sweep", "n_sweep_blocks", "identical_answers", "lattice_topn_threestep", "lattice_topn_early", "phase_metrics", "elimination_report"}


def norm(rows):
    return sorted((tuple("inf" if isinstance(v, float) and math.isinf(v) else round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=str)


@pytest.mark.parametrize("name", [n for n in QUERIES if n in ORACLE_SQL and n not in SLOW])
def test_query_equals_oracle(spark, duck, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    want = duck.sql(f"SELECT {', '.join(columns)} FROM ({ORACLE_SQL[name]})").fetchall()
    assert norm(df.select(*columns).collect()) == norm(want)


def test_all_have_sql_or_are_reports():
    assert set(QUERIES) - set(ORACLE_SQL) <= {"phase_metrics", "speedup_metrics", "elimination_report", "partition_comparison", "duplication_sizes", "replica4x_topn"}


def test_cuts_of_independent_dimensions(spark):
    rows = {(r["workload"], r["cut"]): r for r in QUERIES["partition_comparison"](spark, SF).collect()}
    for w in ("segments4d", "docs8d"):
        every, some = rows[w, "all"], rows[w, "independent"]
        assert every["same_answer"] and some["same_answer"] and some["dims_cut"] <= every["dims_cut"]


def test_copies_over_sizes(spark):
    rows = {(r["workload"], r["method"]): r for r in QUERIES["duplication_sizes"](spark, SF).collect()}
    assert len(rows) == 12
    assert all(rows[w, "dual_safe"]["replicas"] <= rows[w, "three_step"]["replicas"] for w, _ in rows)
