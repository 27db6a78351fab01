"""The pipeline's stages against brute force, each on what its predecessor kept, and on odd input."""

import re

import pytest

import corpus_pipeline as P
from tests.llm.test_operators import check_packing, contaminated
from tests.llm.test_similar import groups

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    docs, out = spark.read.parquet(f"{SF}/documents.parquet"), []
    for i, (_, f) in enumerate(P.STAGES):
        path = str(tmp_path_factory.mktemp("p") / str(i))
        f(spark, docs, SF).write.parquet(path)
        out.append((docs, spark.read.parquet(path)))
        docs = out[-1][1]
    return out


def rows(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_columns_and_order(stages):
    assert [n for n, _ in P.STAGES] == ["quality classifier", "exact dedup", "SimHash near-dedup", "benchmark decontamination", "best-fit packing"]
    for before, after in stages[:-1]:
        assert after.columns == before.columns and after.dtypes == before.dtypes


def test_quality_keeps_good_rows(spark, stages):
    before, after = stages[0]
    kept, labels = rows(after), {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert all(i in kept for i, y in labels.items() if y == 1)
    assert sum(i in kept for i, y in labels.items() if y == 0) <= 0.2 * sum(y == 0 for y in labels.values())
    assert all(kept[i] == r for i, r in rows(before).items() if i in kept)


def test_exact(stages):
    before, after = (rows(d) for d in stages[1])
    seen = {}
    for i in sorted(before):
        seen.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", before[i]["text"] or ""), i)
    assert set(after) == set(seen.values())


def test_near(stages):
    """The stage's links are five-word shingle sets with a similarity of 0.8 or more."""
    before, after = (rows(d) for d in stages[2])
    assert set(after) == set(groups({i: r["text"] for i, r in before.items()}).values())


def test_leaks(spark, stages):
    before, after = (rows(d) for d in stages[3])
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    found = contaminated([(i, r["text"]) for i, r in before.items()], items)
    assert set(after) == {i for i, (_, hit, _) in found.items() if not hit}


def test_packing(stages):
    before, after = stages[4]
    check_packing(after.collect(), [(i, r["text"]) for i, r in rows(before).items()])


def test_stages_on_odd_input(spark):
    docs = spark.createDataFrame([(1, "a b c", "en", "s", 5), (2, None, None, None, None), (3, "", "en", "s", 0), (4, "a b c", "en", "s", 5), (4, "a b c", "en", "s", 5), (None, "z y", "x", "s", 3)], "doc_id long, text string, lang string, source string, n_chars long")
    for _, f in P.STAGES[1:]:
        out = f(spark, docs, SF)
        assert (out.count() if "doc_id" in out.columns else sum(len(r["doc_ids"]) for r in out.collect())) >= 3
        assert f(spark, docs.limit(0), SF).count() == 0
    assert sorted(r["doc_id"] or 0 for r in P.exact(spark, docs, SF).collect()) == [0, 1, 2]
    assert P.quality(spark, docs.limit(0), SF).count() == 0


def test_run_equals_stages(spark, stages):
    assert P.run(spark, SF).count() == stages[-1][1].count()
