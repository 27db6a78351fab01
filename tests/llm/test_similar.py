"""Near copies against brute force over shingle sets."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql.types import LongType, StructField, StructType

import corpus_pipeline as P
from lofspark.llm import common, similar
from tests.llm.test_operators import roots


def shingles(text, n=5):
    w = (text or "").lower().split()
    return frozenset(" ".join(w[i : i + n]) for i in range(max(1, len(w) - n + 1))) if w else frozenset()


def groups(texts, at=0.8):
    s = {i: shingles(t) for i, t in texts.items()}
    linked = [(a, b) for a in s for b in s if a > b and (s[a] == s[b] or s[a] and len(s[a] & s[b]) / len(s[a] | s[b]) >= at)]
    return roots(s, linked)


def near_texts(copies, seed=3):
    """Texts of 120 words; of each the copies have one to four words changed."""
    r, out = random.Random(seed), {}
    for base in range(6):
        words = [f"w{r.randrange(5000)}" for _ in range(120)]
        out[len(out)] = " ".join(words)
        for _ in range(copies):
            now = list(words)
            for at in r.sample(range(120), r.randint(1, 4)):
                now[at] = f"n{r.randrange(10**6)}"
            out[len(out)] = " ".join(now)
    return out | {len(out): "", len(out) + 1: "a b", len(out) + 2: "A  b", len(out) + 3: "a b c"}


@pytest.mark.parametrize("small", [32, 4])
def test_near_copies_equal_brute_force(spark, monkeypatch, small):
    monkeypatch.setattr(similar, "SMALL", small)
    texts = near_texts(9)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r["id"]: r["root"] for r in similar.near_copies(docs).collect()} == groups(texts)


@pytest.mark.parametrize("small", [32, 3])
def test_a_large_group_of_copies_of_copies(spark, monkeypatch, small):
    """Links of all strengths around the threshold, some only by way of others, and many rows of one text."""
    monkeypatch.setattr(similar, "SMALL", small)
    monkeypatch.setattr(common, "HOT", 4)
    r = random.Random(8)
    base = [f"w{i}" for i in range(70)]
    texts, last = {}, base
    for i in range(90):
        last = list(base if i % 7 == 0 else last)
        for at in r.sample(range(70), r.randint(1, 3)):
            last[at] = r.choice([f"n{r.randrange(10**6)}", "common"])
        texts[i] = " ".join(last)
    texts |= {100 + i: texts[3] for i in range(60)} | {200: None, 201: "", 202: "x y"}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = similar.near_copies(docs).collect()
    want = groups(texts)
    assert {r["id"]: r["root"] for r in got} == want and 10 < len(set(want.values())) < 80
    assert sorted(r["id"] for r in got if r["kept"]) == sorted(set(want.values()))


def test_near_copies_on_odd_rows(spark):
    rows = [(None, "a b c d e f"), (None, "a b c d e f"), (7, "a b c d e f"), (7, "a b c d e f"), (8, None), (None, "z"), (None, "z")]
    docs = spark.createDataFrame([(*x, "k") for x in rows], "doc_id long, text string, file string")
    stay = similar.drop_near_copies(docs)
    assert stay.columns == docs.columns and sorted((r["doc_id"] or 0) for r in stay.collect()) == [0, 7, 8]
    assert similar.near_copies(docs.limit(0)).count() == 0


def test_stage_drops_a_copy_of_similarity_085(spark):
    """Far beyond three bits of a fingerprint."""
    words = [f"w{i}" for i in range(124)]
    texts = {1: " ".join(words), 2: " ".join(["x", *words[1:60], "y", *words[61:]]), 3: " ".join(words[::-1])}
    assert len(shingles(texts[1]) & shingles(texts[2])) / len(shingles(texts[1]) | shingles(texts[2])) > 0.8
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in P.near(spark, docs, "").collect()) == [1, 3]


def test_prefixes_of_copies_make_few_rows(spark, monkeypatch):
    """Only kept shingles are rows; the way for more shared shingles than are broadcast gives the same."""
    words = [f"w{i}" for i in range(120)]
    docs = spark.createDataFrame([(i, " ".join([*words[:i], f"n{i}", *words[i + 1 :]])) for i in range(100)], "doc_id long, text string")
    sets = similar._sets(docs, 5).coalesce(2)
    rows = sorted(map(tuple, similar.prefixes(sets, 0.8).select("s", "key", "n", "own", "p").collect()))
    assert 0 < len(rows) <= 100 * 25 and similar._counted(sets).count() < 2 * (116 + 500)
    monkeypatch.setattr(similar, "PLACES", 0)
    assert sorted(map(tuple, similar.prefixes(sets, 0.8).select("s", "key", "n", "own", "p").collect())) == rows


def fingerprints(texts):
    """Majority bits of the hashed shingles, one by one."""
    g, n = similar.shingles_of(pa.array(texts), 5)
    return [sum(1 << b for b in range(64) if 2 * sum(int(h) >> b & 1 for h in run) > len(run)) for run in np.split(g, np.cumsum(n)[:-1])]


def close_texts():
    """Three long texts, each with copies of one or two changed words, and short ones."""
    r, texts = random.Random(4), []
    for _ in range(3):
        words = [f"w{r.randrange(9000)}" for _ in range(2500)]
        texts += [" ".join(words), " ".join(["x", *words[1:]]), " ".join([*words[:900], "y", "z", *words[902:]])]
    return [*texts, "a b c", "a b d", "", "a b c d e f g"]


def test_fingerprint_pairs_connect_what_is_within_the_radius(spark):
    texts = close_texts()
    fps = fingerprints(texts)
    assert fps == similar.majority(*similar.shingles_of(pa.array(texts), 5)).tolist()
    fps.append(fps[0])
    nodes = spark.createDataFrame([(i, int(np.uint64(f).view(np.int64))) for i, f in enumerate(fps)], "key long, fp long")
    pairs = [(r["a"], r["b"]) for r in similar.fingerprint_pairs(nodes).collect()]
    near = [(a, b) for a in range(len(fps)) for b in range(a) if (fps[a] ^ fps[b]).bit_count() <= similar.RADIUS]
    assert all((fps[a] ^ fps[b]).bit_count() <= similar.RADIUS for a, b in pairs)
    assert len(near) > 5 and roots(range(len(fps)), pairs) == roots(range(len(fps)), near)


def test_simhash_links_need_no_bucket(spark, monkeypatch):
    """The closest copies are linked by their fingerprints before any bucket is looked at."""
    texts = dict(enumerate(close_texts()))
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = groups(texts)
    assert {r["id"]: r["root"] for r in similar.near_copies(docs).collect()} == want
    monkeypatch.setattr(similar, "_bucket_pairs", lambda members, similarity: spark.createDataFrame([], "a long, b long"))
    got = {r["id"]: r["root"] for r in similar.near_copies(docs).collect()}
    fps = fingerprints(list(texts.values()))
    near = [(a, b) for a in texts for b in range(a) if want[a] == want[b] and (fps[a] ^ fps[b]).bit_count() <= similar.RADIUS]
    assert len(near) > 4 and got == roots(texts, near)


def test_simhash_links_are_verified(spark, monkeypatch):
    """A fingerprint that is near by chance links nothing."""
    texts = {1: "a b c d e f g", 2: "h i j k l m n", 3: "h i j k l m n"}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    a, b = np.array(fingerprints([texts[1], texts[2]]), dtype=np.uint64).view(np.int64).tolist()
    monkeypatch.setattr(similar, "hamming_links", lambda fps, radius: spark.createDataFrame([(a, b)], "a long, b long"))
    assert {r["id"]: r["root"] for r in similar.near_copies(docs).collect()} == {1: 1, 2: 2, 3: 2}


def test_texts_come_in_slices_of_a_limit(spark):
    docs = spark.createDataFrame([(i, "x" * 40) for i in range(20)], "doc_id long, text string").coalesce(1)
    out = common.map_texts(docs, "text", ["doc_id"], lambda: lambda arr: [pa.array([len(arr)] * len(arr), pa.int64())], StructType([StructField("n", LongType())]), limit=100)
    assert [r["n"] for r in out.orderBy("doc_id").collect()] == [2] * 20
