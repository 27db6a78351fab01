"""The training-data operators against brute force, and their defined results on odd input."""

import hashlib
import random
import re
import tempfile
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from lofspark.llm import chat, common, components, decontaminate, exact, huffman, packing, pii, quality, simhash, substring, tokens, toxicity

ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SPACED = re.compile(r"[^\x20\x09-\x0D]+")
ODD = "doc_id long, text string, n_words long, fp long, score double, kind string, selected boolean, chunk int, payload string, `a.b` string, _t string, part int"


def low(t):
    return re.sub("[A-Z]", lambda m: m.group().lower(), t or "")


def words(seed, n, size=40):
    r = random.Random(seed)
    return " ".join(f"w{r.randrange(size)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows, clashing names."""
    texts = [(1, "a b c d e f g h i j k"), (2, None), (3, ""), (None, "x y z"), (4, "a b c d e f g h i j k"), (4, "a b c d e f g h i j k"), (5, " \n\t "), (6, words(1, 30_000)), (7, "ünïcode ßtraße " * 20), (8, "one")]
    rows = [(i, t, 9, 9, 9.0, "k", True, 9, "p", "dot", "t", 9) for i, t in texts]
    return spark.createDataFrame(rows, ODD)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], ODD)


def table(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t) for i, t in enumerate(texts)], "doc_id long, text string")


# 1 -------------------------------------------------------------------------------------------------------------------


def contaminated(docs, items, window=10):
    found = {}
    for i, t in items:
        w = ALNUM.findall(low(t))
        n = min(window, len(w))
        for j in range(len(w) - n + 1 if n else 0):
            found.setdefault(tuple(w[j : j + n]), set()).add(str(i))
    out = {}
    for i, t in docs:
        w = ALNUM.findall(low(t))
        hit, ids = set(), set()
        for n in {len(k) for k in found}:
            for j in range(len(w) - n + 1):
                if o := found.get(tuple(w[j : j + n])):
                    hit.update(range(j, j + n))
                    ids |= o
        out[i] = (len(w), len(hit), sorted(ids))
    return out


@pytest.mark.parametrize(("block", "blocks"), [(16 << 20, 4), (60, 4), (60, 30)])
def test_decontamination(spark, block, blocks):
    r = random.Random(2)
    items = [(i, words(100 + i, r.choice([0, 1, 3, 9, 10, 11, 25]), 12)) for i in range(25)] + [(90, words(103, 25, 12)), (91, None), (92, "the the the the the the the the the the the the")]
    docs = [(i, words(i, 30, 12) + " " + (items[r.randrange(len(items))][1] or "").upper() + "! " + words(i + 7, 20, 12)) for i in range(40)] + [(50, "the " * 40), (51, None), (52, "")]
    got = decontaminate.decontaminate(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), block_bytes=block, blocks=blocks)
    got = {r["doc_id"]: (r["n_words"], sum(e - s for s, e in zip(r["hit_start"], r["hit_end"], strict=True)), r["items"]) for r in got.collect()}
    assert got == contaminated(docs, items)


def test_blocks_of_a_benchmark_are_compact():
    """Sixteen blocks of four megabytes of text, for two workers, are to stay within an executor's memory."""
    import pickle
    import time

    r = np.random.default_rng(4)
    vocabulary = [f"w{i}" for i in range(30_000)]
    texts = [" ".join(vocabulary[i] for i in r.integers(0, 30_000, 2_000)) for _ in range(350)]
    size, began = sum(map(len, texts)), time.perf_counter()
    block = decontaminate.BenchmarkBlock([str(i) for i in range(350)], texts, 10, 5)
    assert time.perf_counter() - began < 1e-6 * size + 2 and len(pickle.dumps(block, 5)) < 7.5 * size
    arr = common.plain(common.pa.array([texts[7][100:900], "nothing here"]))
    _, start, _, items = decontaminate.hits_of(arr, [block])
    assert items == [["7"], []] and len(start[0]) == 1


def test_decontamination_odd(spark, odd, none):
    items = spark.createDataFrame([(None, "a b c d e f g h i j"), (1, None), (2, "")], "item_id long, text string")
    got = decontaminate.decontaminate(odd, items, carry=odd.columns).collect()
    assert len(got) == 10 and sum(r["items"] == ["null"] for r in got) == 3 and {r["kind"] for r in got} == {"k"}
    assert decontaminate.decontaminate(none, items).count() == 0
    assert decontaminate.decontaminate(odd, items.limit(0)).filter(F.size("items") > 0).count() == 0


# 2 -------------------------------------------------------------------------------------------------------------------


def fingerprint(t):
    w = SPACED.findall(low(t))
    sh = [" ".join(w[j : j + 3]) for j in range(max(1, len(w) - 2))] if w else []
    count = [0] * 64
    for x in sh:
        h = xxhash.xxh64_intdigest(x.encode(), 42)
        for b in range(64):
            count[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * count[b] > len(sh))


def roots(ids, linked):
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in linked:
        x, y = find(a), find(b)
        if x != y:
            parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash_groups(spark):
    texts = []
    for i in range(30):
        base = words(i, 150, 5000).split()
        for j in range(4):
            copy = list(base)
            for _ in range(j):
                copy[random.Random(i * 10 + j).randrange(150)] = f"new{j}"
            texts.append(" ".join(copy))
    texts += ["", None, "One two", "one two", "ONE"]
    fp = [fingerprint(t) for t in texts]
    linked = [(a, b) for a in range(len(fp)) for b in range(a) if (fp[a] ^ fp[b]).bit_count() <= 3]
    want = roots(range(len(fp)), linked)
    assert len(set(want.values())) < len(texts)
    got = simhash.near_duplicates(table(spark, texts)).withColumn("x", simhash.hex16()).collect()
    assert {r["id"]: (r["x"], r["root"]) for r in got} == {i: (f"{fp[i]:016x}", want[i]) for i in range(len(fp))}


@pytest.mark.parametrize("block", [7, 4096])
def test_links_of_a_dense_group(spark, block):
    r = random.Random(5)
    centre = r.getrandbits(64)
    fps = {centre ^ sum(1 << b for b in r.sample(range(64), r.randrange(5))) for _ in range(400)} | {r.getrandbits(64) for _ in range(200)}
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    links = simhash.hamming_links(spark.createDataFrame([(f,) for f in signed], "fp long"), block=block).collect()
    back = {s: f for s, f in zip(signed, fps, strict=True)}
    assert all((back[x["a"]] ^ back[x["b"]]).bit_count() <= 3 for x in links)
    every = [(a, b) for a in signed for b in signed if a > b and (back[a] ^ back[b]).bit_count() <= 3]
    assert roots(signed, [(x["a"], x["b"]) for x in links]) == roots(signed, every)
    assert len(links) < len(every)


@pytest.mark.parametrize("n", [100, 10**6, 10**10])
def test_thresholds_cover_the_radius(n):
    counts = np.full((64, 64), n / 4) + np.eye(64) * n / 4
    plan = simhash.allocate(counts, n, 3)
    assert sum(t + 1 for _, t in plan) == 4
    assert len({b for g, _ in plan for b in g}) == sum(len(g) for g, _ in plan)
    r = random.Random(n)
    for _ in range(300):
        bits = set(r.sample(range(64), 3))
        assert any(len(bits & set(g)) <= t for g, t in plan)


@pytest.mark.parametrize(("width", "t"), [(7, 1), (8, 2), (5, 0)])
def test_meetings_of_spread_values(width, t):
    masks = simhash.variants(width, t)
    for apart in range(2 * t + 1):
        other = (1 << apart) - 1
        assert simhash.meetings(width, t, apart) == len({m for m in masks} & {other ^ m for m in masks})


def test_larger_tables_get_wider_probes():
    size = [len(simhash.allocate(np.full((64, 64), n / 4) + np.eye(64) * n / 4, n, 3)) for n in (10**4, 10**11)]
    assert size[1] < size[0]


def test_simhash_odd(spark, odd, none):
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == 10 and {r["root"] for r in got if r["id"] in (2, 3, 5)} == {2}
    assert next(r for r in got if r["id"] is None)["root"] is None and sum(r["id"] == 4 and r["root"] == 1 for r in got) == 2
    assert simhash.near_duplicates(none).count() == 0


def test_components(spark):
    r = random.Random(1)
    links = [(i, i + 1) for i in range(0, 200) if i % 50 != 49] + [(1000, i) for i in range(1001, 1300)] + [(r.randrange(2000, 2600), r.randrange(2000, 2600)) for _ in range(350)] + [(7, 7), (3, 2), (None, 4)]
    got = {x["node"]: x["root"] for x in components.connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    real = [(a, b) for a, b in links if a is not None and a != b]
    want = roots({x for e in real for x in e}, real)
    assert got == want
    assert components.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


# 3 -------------------------------------------------------------------------------------------------------------------


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    train = labels.filter("doc_id % 2 = 0")
    got = {r["doc_id"]: r["selected"] for r in quality.importance_resample(docs, train).collect()}
    held = [(r["doc_id"], r["quality"]) for r in labels.filter("doc_id % 2 = 1").collect()]
    good, bad = [got[i] for i, y in held if y == 1], [got[i] for i, y in held if y == 0]
    assert np.mean(good) >= 0.98 and np.mean(bad) <= 0.1
    assert len(got) == 1000


def test_draws_follow_the_weights(spark):
    """Rates over many seeds against the exact chances of drawing 2 of 5 without replacement."""
    w = [4.0, 2.0, 1.0, 0.5, 0.5]
    want = [sum(w[a] / sum(w) * w[b] / (sum(w) - w[a]) for a in range(5) for b in range(5) if a != b and i in (a, b)) for i in range(5)]
    rows = spark.range(6000).withColumnRenamed("id", "seed").crossJoin(spark.createDataFrame(list(enumerate(np.log(w).tolist())), "i long, lw double"))
    keys = rows.withColumn("key", quality.sort_key(F.col("lw"), F.xxhash64("seed", "i"))).groupBy("seed").agg(F.slice(F.sort_array(F.collect_list(F.struct("key", "i")), asc=False), 1, 2).alias("drawn"))
    rate = {r["i"]: r["n"] / 6000 for r in keys.select(F.explode("drawn.i").alias("i")).groupBy("i").agg(F.count("i").alias("n")).collect()}
    assert all(abs(rate[i] - want[i]) < 0.025 for i in range(5))


def brute_weights(texts, good, buckets=quality.BUCKETS):
    """Log weights by plain counters over the n-grams' buckets."""
    grams = [Counter(quality.ngrams(common.plain(common.pa.array([t or ""])))[1].tolist()) for t in texts]
    every, target = sum(grams, Counter()), sum((g for g, y in zip(grams, good, strict=True) if y), Counter())
    scale = sum(target.values()) / sum(every.values())
    ratio = {b: np.log((target[b] + quality.PRIOR) / (n * scale + quality.PRIOR)) for b, n in every.items()}
    return [sum(ratio[b] * n for b, n in g.items()) for g in grams]


def test_quality_equals_brute_force_and_is_no_threshold(spark):
    sf = "/root/testdata/sf0.001"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows, good = docs.orderBy("doc_id").collect(), {r["doc_id"] for r in labels.collect() if r["quality"] == 1}
    want = brute_weights([r["text"] for r in rows], [r["doc_id"] in good for r in rows])
    draws = [{r["doc_id"]: r for r in quality.importance_resample(docs, labels, k=100, seed=seed).collect()} for seed in (1, 2)]
    for got in draws:
        assert all(got[r["doc_id"]]["log_weight"] == pytest.approx(x, abs=1e-6) for r, x in zip(rows, want, strict=True))
        assert sum(r["selected"] for r in got.values()) == 100
        assert {i for i, r in got.items() if r["selected"]} == set(sorted(got, key=lambda i: -got[i]["sort_key"])[:100])
    top = set(sorted(draws[0], key=lambda i: -draws[0][i]["log_weight"])[:100])
    drawn = [{i for i, r in got.items() if r["selected"]} for got in draws]
    assert drawn[0] != drawn[1] and any(d != top for d in drawn)


def test_kth_largest(spark):
    r = random.Random(3)
    keys = [r.randrange(-(2**50), 2**50) for _ in range(2000)] + [5] * 50
    df = spark.createDataFrame([(k,) for k in keys], "k long")
    for k in (1, 60, 1999, 2050):
        assert quality.kth_largest(df, "k", k) == sorted(keys, reverse=True)[k - 1]
    assert quality.kth_largest(df, "k", 0) is None


def test_quality_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (8, 0), (None, 1), (77, 1), (6, None)], "doc_id long, quality int")
    got = quality.importance_resample(odd, labels, carry=["doc_id", "text", "selected", "kind"]).collect()
    assert len(got) == 10 and {r["selected"] for r in got if not (r["text"] or "").strip()} == {True}
    a, b = (r for r in got if r["doc_id"] == 4)
    assert a == b
    assert quality.importance_resample(none, labels).count() == 0
    assert {r["log_weight"] for r in quality.importance_resample(odd, labels.limit(0)).collect()} == {0.0}


# 4 -------------------------------------------------------------------------------------------------------------------

BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(t):
    out = []
    for kind, pattern in BASE.items():
        for m in re.finditer(pattern, t):
            digits = re.sub("[^0-9]", "", m.group())
            if kind == "ip" and any(int(p) > 255 for p in m.group().split(".")):
                continue
            if kind == "card" and not (13 <= len(digits) <= 19 and pii.luhn(digits)):
                continue
            if kind == "phone" and not 9 <= len(digits) <= 15:
                continue
            out.append((list(BASE).index(kind), m.start(), m.end()))
    return sorted(out)


def test_base_spans_equal_patterns():
    r = random.Random(4)
    bits = ["@", ".", "+", "-", " ", "a", "b.c", "é", "1", "22", "255", "256", "4111 1111 1111 1111", "4111111111111111", "x@y.zz", "1.2.3.4", "(", ")", "+1 (555) 010-2030", "00", "_", "%", "\n", "٣"]
    scanner = pii.Scanner()
    for _ in range(20_000):
        t = "".join(r.choice(bits) for _ in range(r.randrange(1, 14)))
        assert [s for s in scanner.spans(t) if s[0] < pii.BASE] == base_spans(t), t


def test_added_spans():
    text = "see https://ex.org/a?b=1, IBAN: DE89370400440532013000; ssn 123-45-6789 password=hunter2hunter2 Account no. 12345678"
    got = {pii.KINDS[k]: text[a:b] for k, a, b in pii.Scanner().spans(text) if k >= pii.BASE}
    assert got == {"url": "https://ex.org/a?b=1", "iban": "DE89370400440532013000", "ssn": "123-45-6789", "secret": "hunter2hunter2", "account": "12345678"}


@pytest.mark.parametrize(
    ("text", "kind", "span"),
    [
        ("Social Security number: 123-45-6789", "ssn", "123-45-6789"),
        ("API_Key=abcdefgh12", "secret", "abcdefgh12"),
        ("é PassWord: abcdefgh12", "secret", "abcdefgh12"),
        ("Https://ex.org/x.", "url", "Https://ex.org/x"),
        ("FTP://ex.org", "url", "FTP://ex.org"),
        ("IBAN DE89 3704 0044 0532 0130 00 BIC COBADEFF", "iban", "DE89 3704 0044 0532 0130 00"),
        ("pay GB82WEST12345698765432.", "iban", "GB82WEST12345698765432"),
        ("NL91 ABNA 0417 1643 00", "iban", "NL91 ABNA 0417 1643 00"),
        ("Konto-Nr. 12345678", "account", None),
        ("KONTO: 12345678", "account", "12345678"),
        ("xDE89370400440532013000", "iban", None),
        ("DE89370400440532013001", "iban", None),
        ("DE893704004405320130001", "iban", None),
        ("DE", "iban", None),
    ],
)
def test_added_kinds(text, kind, span):
    got = [text[a:b] for k, a, b in pii.Scanner().spans(text) if pii.KINDS[k] == kind]
    assert got == ([] if span is None else [span])


def test_pii_odd(spark, odd, none):
    got = pii.find_pii(odd, carry=odd.columns).collect()
    assert len(got) == 10 and all(r["kind"] == [] for r in got)
    assert pii.find_pii(none).count() == 0
    one = table(spark, ["mail a@b.co now", None])
    assert [r["redacted"] for r in pii.redact(one).orderBy("doc_id").collect()] == ["mail [EMAIL] now", ""]


# 5 -------------------------------------------------------------------------------------------------------------------


def kept_words(texts, window=35):
    split = [SPACED.findall(t or "") for t in texts]
    count = Counter(tuple(w[j : j + window]) for w in split for j in range(len(w) - window + 1))
    out = []
    for w in split:
        gone = set()
        for j in range(len(w) - window + 1):
            if count[tuple(w[j : j + window])] > 1:
                gone.update(range(j, j + window))
        out.append((len(w), sorted(gone), " ".join(x for i, x in enumerate(w) if i not in gone)))
    return out


@pytest.mark.parametrize("window,chunk", [(35, 8 << 20), (35, 3000), (12, 5000)])
def test_repeats(spark, window, chunk):
    r = random.Random(6)
    shared = [words(900 + i, r.choice([34, 35, 36, 80]), 3000) for i in range(6)]
    texts = [" ".join(r.choice([words(i * 10 + j, 30, 3000), r.choice(shared)]) for j in range(4)) for i in range(60)] + [None, "", "Was. " * 90, words(1, 300, 2), texts_long(), texts_long()]
    got = substring.remove_repeats(table(spark, texts), window=window, chunk_bytes=chunk).orderBy("doc_id").collect()
    want = kept_words(texts, window)
    for g, (n, gone, kept) in zip(got, want, strict=True):
        assert g["n_words"] == n and g["kept_text"] == kept
        assert [i for a, b in zip(g["removed_start"], g["removed_end"], strict=True) for i in range(a, b)] == gone


def texts_long():
    return words(77, 20_000, 5000)


def test_a_window_that_differs_in_one_word_is_kept(spark, monkeypatch):
    """With codes so short that words of one length look alike to the automaton."""
    monkeypatch.setattr(substring, "_coded", lambda h: ((h & np.uint64(1)).astype("<u4") + np.uint32(0x10000)).tobytes().decode("utf-32-le"))
    texts = [words(1, 60, 3000), words(1, 60, 3000), " ".join(["other", *words(1, 60, 3000).split()[1:34], "one"]), words(2, 60, 3000)]
    got = substring.remove_repeats(table(spark, texts)).orderBy("doc_id").collect()
    assert [r["kept_text"] for r in got] == [k for _, _, k in kept_words(texts)]


def test_equal_rows_of_files_spread_over_chunks(spark, tmp_path):
    spark.createDataFrame([(1, "a b c")] * 400, "doc_id long, text string").write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d")).select("doc_id", "text")
    sizes = [r["count"] for r in substring._packed(docs, "text", ["doc_id"], 8).groupBy("chunk").count().collect()]
    assert len(sizes) == 8 and max(sizes) < 100


def test_repeats_odd(spark, odd, none):
    got = substring.remove_repeats(odd, carry=odd.columns, window=8).collect()
    assert len(got) == 10 and sum(r["kept_text"] == "" and r["n_words"] == 11 for r in got) == 3
    assert {r["a.b"] for r in got} == {"dot"}
    assert substring.remove_repeats(none).count() == 0


# 6 -------------------------------------------------------------------------------------------------------------------


def test_chat_round_trip():
    r = random.Random(8)
    bits = ["<s>", "</s>", "[INST]", "[/INST]", "<<", ">>", "\\", " ", "<", "[", "a", "\n", "<</TURN>>", "é", "\\<", ""]
    for _ in range(5000):
        turns = [(r.choice(["user", "assistant", "system", "", "<<x>>\\"]), "".join(r.choice(bits) for _ in range(r.randrange(8)))) for _ in range(r.randrange(1, 5))]
        whole, spans, escaped = chat.render(turns)
        assert [(a, b) for a, b, _, _ in chat.parse(whole)] == turns
        assert [chat.unescape(whole[a:b]) for a, b in spans] == [t for role, t in turns if role == "assistant"]
        assert escaped <= len(turns)


def test_chat_leaves_plain_turns_alone():
    assert chat.render([("user", "hi"), ("assistant", "a < b [c]")])[0] == "<s>[INST] hi [/INST] a < b [c] </s>"


def test_chat_rejects_other_text():
    for bad in ("hello", "<s>[INST] x", "<s>[INST] x</s>", " a <s> </s>", " a \\b </s>"):
        with pytest.raises(chat.Conflict):
            chat.parse(bad)


def test_chat_odd(spark):
    rows = [(1, 1, "assistant", None), (1, 0, None, "x"), (None, 0, "user", "n"), (1, 1, "assistant", "b"), (1, None, "user", "first"), (2, 0, "user", "q"), (2, 0, "user", "q")]
    df = spark.createDataFrame([(*r, "z") for r in rows], "conv_id long, turn long, role string, text string, formatted string")
    got = {r["conv_id"]: r for r in chat.read_chat(chat.format_chat(df)).collect()}
    assert {k: v["n_turns"] for k, v in got.items()} == {1: 4, None: 1, 2: 2}
    assert got[1]["turns_sha256"] == hashlib.sha256(b"user\nfirst\n\nx\nassistant\n\nassistant\nb\n").hexdigest() and got[1]["loss_text"] == "b"
    assert chat.format_chat(df.limit(0)).count() == 0


# 7 -------------------------------------------------------------------------------------------------------------------


def test_exact_with_a_weak_digest(spark):
    texts = ["a b", "a  b", "a\n\tb", "c", "d", "c", None, "", " ", " "]
    df = table(spark, texts)
    norm = [re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for t in texts]
    want = {i: (norm.index(t), norm.count(t), norm.index(t) == i) for i, t in enumerate(norm)}
    for digest in (exact.sha256, lambda c: F.length(c).cast("string")):
        got = {r["id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact.exact_duplicates(df, digest=digest).collect()}
        assert got == want


def test_exact_goes_on_from_its_state(spark, tmp_path):
    """The second call's hits on the first call's rows fetch their bytes from the first call's files."""
    one, two, state = (str(tmp_path / x) for x in ("one", "two", "state"))
    spark.createDataFrame([(5, "x  y"), (6, "only"), (9, "xx")], "doc_id long, text string").write.parquet(one)
    spark.createDataFrame([(3, "x y"), (8, "x\ny"), (7, "new"), (10, "only"), (11, "zz")], "doc_id long, text string").write.parquet(two)
    run = lambda path, **more: {r["id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact.exact_duplicates(spark.read.parquet(path), **more).collect()}
    assert run(one, state=state) == {5: (5, 1, True), 6: (6, 1, True), 9: (9, 1, True)}
    assert run(two, state=state) == {3: (3, 3, True), 8: (3, 3, False), 7: (7, 1, True), 10: (6, 2, False), 11: (11, 1, True)}
    weak = {"state": str(tmp_path / "weak"), "digest": lambda c: F.length(c).cast("string")}
    assert run(one, **weak) == {5: (5, 1, True), 6: (6, 1, True), 9: (9, 1, True)}
    got = run(two, **weak)
    assert got[11] == (11, 1, True) and got[10][0] == 6 and not got[10][2] and got[3][0] == got[8][0] == 3 and got[7] == (7, 1, True)


def test_exact_keeps_one_row_of_equal_ids_and_splits_frequent_digests(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(common, "HOT", 3)
    rows = [(i // 2, "hot", "a") for i in range(150)] + [(500 + i, f"t{i // 3}", "b") for i in range(60)]
    spark.createDataFrame(rows, "doc_id long, text string, _metadata string").repartition(5).write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d"))
    got = exact.exact_duplicates(docs).collect()
    assert len(got) == 210 and sum(r["kept"] for r in got) == 21 and {r["keep_id"] for r in got if r["group_size"] == 150} == {0}
    stay = exact.drop_duplicates(docs)
    assert stay.columns == docs.columns and sorted(r["doc_id"] for r in stay.collect()) == [0, *range(500, 560, 3)]


def test_exact_odd(spark, odd, none):
    got = exact.exact_duplicates(odd).collect()
    assert len(got) == 10 and sum(r["keep_id"] == 1 and r["group_size"] == 3 for r in got) == 3
    assert exact.exact_duplicates(none).count() == 0


# 8 -------------------------------------------------------------------------------------------------------------------


def test_fold():
    assert toxicity.fold("Yоu 1D10T, m0r0n! at 100 $cum 2nd ＡＢ") .split()[:4] == ["you", "idiot", "moron", "at"]
    assert "scum" in toxicity.fold("$cum") and "100" not in toxicity.fold("at 100")


def test_toxicity_on_held_out_rows(spark):
    r = toxicity.op8_toxicity(spark, "/root/testdata/sf0.1").filter("held_out")
    rows = r.join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").collect()
    hit = sum(x["predicted"] and x["toxic"] for x in rows)
    assert hit / sum(x["predicted"] for x in rows) >= 0.95 and hit / sum(x["toxic"] for x in rows) >= 0.85


def test_exceptions_spare_a_word(spark):
    rows = [(i, "you utter moron here " + words(i, 12)) for i in range(40)] + [(100 + i, "the moron test passed " + words(i, 12)) for i in range(40)] + [(200 + i, words(i, 14)) for i in range(200)]
    labels = [(i, 1) for i in range(40)] + [(100 + i, 0) for i in range(40)] + [(200 + i, 0) for i in range(200)]
    lex = toxicity.Lexicon({" moron ": 3.0}, toxicity._exceptions(spark.createDataFrame([(t, y) for (_, t), (_, y) in zip(rows, labels, strict=True)], "t string, y int"), {" moron ": 3.0}))
    assert lex.exceptions == [" moron test "]
    assert lex.measure("a moron test", lex.automaton()) == 0 and lex.measure("a moron", lex.automaton()) > 0


def test_scores_equal_brute_force():
    """Entries at word beginnings, the heaviest of each place, none inside an exception phrase, by plain string search."""
    r = random.Random(4)
    lex = toxicity.Lexicon({" moron ": 3.0, " idi": 2.0, " idiot ": 2.5, " scum ": 1.5}, [" moron test ", " idiot proof "], (-2.0, 0.7))
    automaton = lex.automaton()
    for _ in range(400):
        text = " ".join(r.choice(["moron", "test", "idiot", "idiom", "proof", "$cum", "m0ron", "the", "a"]) for _ in range(r.randrange(40)))
        folded = toxicity.fold(text)
        spared = [(m.start(), m.start() + len(e) - 1) for e in lex.exceptions for m in re.finditer(f"(?={e})", folded)]
        places = {m.start(): 0.0 for m in re.finditer(" ", folded)}
        for at in places:
            here = [w for e, w in lex.entries.items() if folded.startswith(e, at)]
            places[at] = max(here, default=0.0) if not any(a <= at < b for a, b in spared) else 0.0
        assert lex.measure(text, automaton) == pytest.approx(np.log1p(100 * sum(places.values()) / max(toxicity.LEAST_WORDS, len(folded.split()))))


def test_lexicon_has_all_terms_and_copies_make_none(spark):
    """Beyond the limits that once were: more than 1,000 exception phrases; and one toxic text in forty near copies."""
    r = random.Random(2)
    rows = [(i, f"you moron {words(i, 9, 90_000)}", 1) for i in range(40)] + [(10_000 + i, words(7 * i, 12, 90_000), 0) for i in range(200)]
    rows += [(30_000 + i, words(5, 100, 90_000) + f" gargle {r.randrange(10)}", 1) for i in range(40)]
    docs, labels = spark.createDataFrame(rows, "doc_id long, text string, toxic int").select("doc_id", "text"), spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    lex = toxicity.learn(docs, labels)
    assert " moron " in lex.entries and not any("gargle".startswith(e.strip()) for e in lex.entries)
    long = "x" * 5000
    assert toxicity._exceptions(spark.createDataFrame([(f"moron {long} a", 0)] * 5, "t string, y int"), {" moron ": 1.0}) == [f" moron {long} "]
    many = [(f"moron w{chr(97 + i // 676)}{chr(97 + i // 26 % 26)}{chr(97 + i % 26)} x", 0) for i in range(1100) for _ in range(5)]
    assert len(toxicity._exceptions(spark.createDataFrame(many, "t string, y int"), {" moron ": 1.0})) == 1100


def test_toxicity_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (8, 0), (None, 1), (77, 1), (6, None)], "doc_id long, toxic int")
    lex = toxicity.learn(odd, labels)
    got = toxicity.score(odd, lex, carry=odd.columns).collect()
    assert len(got) == 10 and all(0 <= r["score"] <= 1 for r in got) and {r["kind"] for r in got} == {"k"}
    assert toxicity.score(none, lex).count() == 0
    assert {r["score"] for r in toxicity.score(odd, toxicity.learn(odd, labels.limit(0))).collect()} == {0.5}


# 9 -------------------------------------------------------------------------------------------------------------------


def check_packing(rows, docs, capacities=packing.CAPACITIES):
    """docs: (id, text).  Every document's tokens come back from its pieces, and every bin has the least capacity for what it holds."""
    ref, parts, found = reference(), {}, Counter()
    for r in rows:
        assert r["used"] == len(r["ids"]) == sum(r["lengths"]) and r["capacity"] == min(c for c in capacities if c >= r["used"])
        assert r["offsets"] == list(np.cumsum([0, *r["lengths"]])[:-1])
        for i, p, s, o, n in zip(r["doc_ids"], r["pieces"], r["starts"], r["offsets"], r["lengths"], strict=True):
            assert s == p * max(capacities)
            parts.setdefault(i, []).append((p, r["ids"][o : o + n]))
    for i, held in parts.items():
        ids, texts = [], []
        for _, x in sorted(held, key=lambda e: e[0]):
            ids += x
        while ids:  # repeated ids stand one after the other only if each has one piece
            texts.append(ids[: ids.index(0) + 1])
            ids = ids[ids.index(0) + 1 :]
        found.update((i, tuple(t)) for t in texts)
    assert found == Counter((i, tuple([*ref.encode(t or "", add_special_tokens=False).ids, 0])) for i, t in docs)
    assert len({r["bin_id"] for r in rows}) == len(rows)


def test_packing(spark):
    r = random.Random(9)
    texts = [words(i, r.choice([0, 1, 100, 700, 3000, r.randrange(900)]), 9000) for i in range(150)] + [None, "", words(3, 9000, 9000)]
    rows = packing.pack_documents(table(spark, texts), shard_tokens=60_000).collect()
    check_packing(rows, list(enumerate(texts)))
    assert sum(x["used"] for x in rows) / sum(x["capacity"] for x in rows) > 0.95 and len({x["bin_id"] >> 32 for x in rows}) > 1


def test_packing_keeps_tokens_on_disk_once(spark, monkeypatch, tmp_path):
    """In the shuffle; no table of tokens is written beside it, and dense texts, of more tokens than foreseen, are packed whole."""
    monkeypatch.setattr(tempfile, "tempdir", str(tmp_path))
    texts = ["?".join("aZ7#"[i % 4] for i in range(n)) for n in (2000, 9000, 400)] + [None]
    check_packing(packing.pack_documents(table(spark, texts), shard_tokens=4_000).collect(), list(enumerate(texts)))
    assert not list(tmp_path.rglob("*.parquet"))


def least_possible(sizes, capacities):
    """The least cost of all ways to put the sizes into bins."""

    def ways(rest):
        if not rest:
            yield []
            return
        for w in ways(rest[1:]):
            yield [*w, [rest[0]]]
            yield from ([*w[:i], [*w[i], rest[0]], *w[i + 1 :]] for i in range(len(w)) if sum(w[i]) + rest[0] <= max(capacities))

    return min(sum(packing.cost(min(c for c in capacities if c >= sum(b))) for b in w) for w in ways(sizes))


def test_packing_is_near_the_least_cost(monkeypatch):
    monkeypatch.setattr(packing, "OVERHEAD", 4.0)
    r, capacities, over = random.Random(1), (8, 16, 32, 64), []
    for _ in range(150):
        sizes = sorted((r.randrange(1, r.choice([20, 64])) for _ in range(r.randrange(1, 8))), reverse=True)
        chosen, final = packing.pack(sizes, capacities)
        held = Counter()
        for b, size in zip(chosen, sizes, strict=True):
            held[b] += size
        assert all(min(c for c in capacities if c >= held[b]) == final[b] for b in held)
        over.append(sum(map(packing.cost, final)) / least_possible(sizes, capacities))
    assert max(over) < 1.2 and np.mean(over) < 1.01


def test_the_least_cost_size_is_opened():
    left = lambda *sizes: (Counter(sizes), sum(1 << s for s in set(sizes)))
    assert packing.least_cost(1000, *left(), (1024, 2048, 4096)) == 1024
    assert packing.least_cost(1000, *left(1000, 1000, 1000), (1024, 2048, 4096)) == 4096
    assert packing.least_cost(1500, *left(1200), (1024, 2048, 4096)) == 2048
    assert packing.least_cost(1500, *left(1200, 1300), (1024, 2048, 4096)) == 4096


def test_downsizing_beats_one_size():
    sizes = sorted([900] * 3 + [2000] + [4000] * 2, reverse=True)
    _, final = packing.pack(sizes, (1024, 2048, 4096, 8192))
    assert sum(packing.cost(c) for c in final) <= min(packing.cost(8192) * 2, sum(packing.cost(c) for c in (1024, 1024, 1024, 2048, 4096, 4096)))


def test_packing_odd(spark, odd, none):
    rows = packing.pack_documents(odd, capacities=(64, 40_000)).collect()
    check_packing(rows, [(r["doc_id"], r["text"]) for r in odd.collect()], (64, 40_000))
    assert any(None in r["doc_ids"] for r in rows)
    assert packing.pack_documents(none).count() == 0


# 10 ------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("symbols,n", [(1, 700), (2, 513), (300, 5000), (50_257, 200_000)])
def test_huffman_round_trip(symbols, n):
    x = np.minimum(np.random.default_rng(symbols).zipf(1.3, n) - 1, symbols - 1).astype(np.uint16)
    counts = np.bincount(x, minlength=symbols)
    lengths = huffman.code_lengths(counts)
    assert lengths.max() <= huffman.LIMIT and np.ldexp(1.0, -lengths[lengths > 0].astype(int)).sum() <= 1
    stream, lanes = huffman.encode(x, lengths, huffman.canonical(lengths))
    got = huffman.Decoder(lengths).decode([stream, stream], [lanes, lanes], [n, n])
    assert all((g == x).all() for g in got)


def test_limited_lengths_are_optimal():
    import heapq

    rng = np.random.default_rng(2)
    for _ in range(20):
        counts = rng.integers(1, 1000, rng.integers(2, 60))
        heap = [(int(c), i, (i,)) for i, c in enumerate(counts)]
        heapq.heapify(heap)
        depth = np.zeros(len(counts), dtype=int)
        while len(heap) > 1:
            a, b = heapq.heappop(heap), heapq.heappop(heap)
            depth[list(a[2] + b[2])] += 1
            heapq.heappush(heap, (a[0] + b[0], min(a[1], b[1]), a[2] + b[2]))
        assert (huffman.code_lengths(counts, 30) * counts).sum() == (depth * counts).sum()
        assert huffman.code_lengths(counts, 6).max() <= 6


def reference():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.default_tokenizer())


def test_pieces_equal_whole_texts():
    r = random.Random(10)
    bits = [" ", "  ", "\n", "\t", "a", "B", "é", "ß", "'", "'s", "'ll", "1", "23", ".", ",", " ", " ", "　", "\u0085", "\x1c", "​", "\x00", "日", "ing", " the", "́", "😀", "\r\n", "<|endoftext|>"]
    texts = ["", " ", "  a", "a\n b"] + ["".join(r.choice(bits) for _ in range(r.randrange(1, 25))) for _ in range(4000)]
    want = [e.ids for e in reference().encode_batch(texts, add_special_tokens=False)]
    for room in (1 << 16, 40):
        tok = tokens.Tokens(tokens.default_tokenizer(), room)
        for _ in range(2):
            for lo in range(0, len(texts), 300):
                flat, n = tok.encode([t.encode() for t in texts[lo : lo + 300]])
                assert [x.tolist() for x in np.split(flat, np.cumsum(n)[:-1])] == want[lo : lo + 300]


def test_added_tokens_stand_alone():
    end = "<|endoftext|>"
    texts = [f"a {end} b", end, end * 3, f" {end}", f"{end} ", f"x{end}y z", f"{end[:-1]}{end}", "plain", "", f"é{end}\n"]
    flat, n = tokens.Tokens(tokens.default_tokenizer()).encode([t.encode() for t in texts])
    want = [e.ids for e in reference().encode_batch(texts, add_special_tokens=False)]
    assert [x.tolist() for x in np.split(flat, np.cumsum(n)[:-1])] == want and want[1] == [50256]


def test_pieces_are_told_apart_by_both_hashes(monkeypatch):
    """With one of the two hashes worn down to a few values."""
    monkeypatch.setattr(tokens, "mix", lambda x, n=[0]: (n.__setitem__(0, n[0] + 1), x & np.uint64(7) if n[0] % 2 else common.mix(x))[1])
    texts = [words(i, 50, 500) for i in range(20)]
    flat, n = tokens.Tokens(tokens.default_tokenizer()).encode([t.encode() for t in texts])
    assert [x.tolist() for x in np.split(flat, np.cumsum(n)[:-1])] == [e.ids for e in reference().encode_batch(texts, add_special_tokens=False)]


def check_tokens(rows, docs):
    """docs: (id, text) in order."""
    ref, start, want = reference(), 0, []
    for i, t in docs:
        ids = [*ref.encode(t or "", add_special_tokens=False).ids, 0]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes())))
        start += len(ids)
    got = sorted(((r["id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in rows), key=lambda r: r[1])
    assert got == want


def test_token_files(spark, tmp_path):
    texts = [words(i, random.Random(i).randrange(400), 9000) for i in range(120)] + [None, "", "é" * 3000, words(5, 5000)]
    order = list(range(len(texts)))
    random.Random(1).shuffle(order)
    df = spark.createDataFrame([(i * 3, texts[i]) for i in order], "doc_id long, text string").repartition(3)
    path = str(tmp_path / "t")
    tokens.write_tokens(df, path, tokens.default_tokenizer(), block_tokens=1000)
    check_tokens(tokens.read_documents(spark, path).collect(), [(i * 3, t) for i, t in enumerate(texts)])


def test_an_id_with_many_rows_has_many_parts(spark, tmp_path):
    texts = [words(i, 60, 9000) for i in range(90)]
    df = spark.createDataFrame([(7 if i % 3 else (None if i % 2 else i), t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3)
    path = str(tmp_path / "t")
    tokens.write_tokens(df, path, tokens.default_tokenizer(), part_bytes=1000)
    parts = {r["part"]: set(r["docs"]) for r in spark.read.parquet(f"{path}/blocks").collect()}
    assert sum(7 in d for d in parts.values()) > 5 and sum(None in d for d in parts.values()) > 1
    rows = sorted(tokens.read_documents(spark, path).collect(), key=lambda r: r["start"])
    assert [r["id"] or -1 for r in rows] == sorted(r["id"] or -1 for r in rows) and len(rows) == 90
    ref = reference()
    assert sorted(r["n_tokens"] for r in rows) == sorted(len(ref.encode(t).ids) + 1 for t in texts)


def test_token_files_odd(spark, odd, none, tmp_path):
    tokens.write_tokens(odd, str(tmp_path / "a"), tokens.default_tokenizer())
    rows = tokens.read_documents(spark, str(tmp_path / "a")).collect()
    assert len(rows) == 10 and min(rows, key=lambda r: r["start"])["id"] is None
    tokens.write_tokens(none, str(tmp_path / "b"), tokens.default_tokenizer())
    assert tokens.read_documents(spark, str(tmp_path / "b")).count() == 0
