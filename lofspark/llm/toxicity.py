"""Toxicity by a weighted lexicon.

Texts are folded first: compatibility forms and case, then letters that look alike across alphabets, then digits and
signs that stand for letters inside a word.  A lexicon of words and word stems with weights, and of exception phrases, is
learnt from labelled documents; an Aho-Corasick automaton finds its entries at word beginnings.  What lies inside an
exception phrase doesn't count.  The weights found, in proportion to the text's length, give the score through a logistic
curve that is fitted on the same labelled documents.

The lexicon is fitted on at most about ``train_rows`` labelled rows, taken by a hash of their id, of which one stands for each group
of near copies, so that copies of a few documents make no entry; all its terms and phrases that have the support count.
Scoring covers every text.

Defined results: null and empty texts score like a text without any entry; repeated rows are each answered; labels that
are null or without a document are ignored; without labelled rows of both kinds every score is the base rate
(0.5 without any); an empty table gives an empty result; an input column named like a result column is replaced by it.
"""

from __future__ import annotations

import math
import re
import unicodedata
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field
from itertools import accumulate

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_texts, plain, q, written
from .similar import drop_near_copies

TRAIN_ROWS = 20_000
SUPPORT = 5
PRECISION = 0.85
STEM = (4, 12)
LEAST_WORDS = 10

#: Letters of other alphabets by the Latin letter they look like.
LOOKALIKES = {
    "a": "аαɑ", "b": "Ьβ", "c": "сϲ", "d": "ԁ", "e": "еεҽ", "g": "ɡ", "h": "һ", "i": "іιı", "j": "јϳ", "k": "кκ", "l": "ӏ", "m": "м",
    "n": "ո", "o": "оο", "p": "рρ", "q": "ԛ", "r": "г", "s": "ѕ", "t": "тτ", "u": "υս", "v": "ѵν", "w": "ԝω", "x": "хχ", "y": "уγ", "z": "ᴢ",
}
#: Signs by the letter they stand for inside a word.
LEET = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s", "!": "i"}

_LOOK = str.maketrans({c: k for k, v in LOOKALIKES.items() for c in v})
_LEET = str.maketrans(LEET)
_MIXED = re.compile(r"(?<![^\W\d_])[0134578@$]*[^\W\d_][0134578@$!]*(?:[0134578@$!][^\W\d_]|[^\W\d_])[\w@$!]*")
_HAS_SIGN = re.compile(r"[^\W\d_][0134578@$!]+[^\W\d_]|(?<!\w)[0134578@$]+[^\W\d_]")
_WORD = re.compile(r"[^\W\d_]+")


def _unmask(m: re.Match) -> str:
    word = m.group().rstrip("!")
    return word.translate(_LEET) + m.group()[len(word) :]


def fold(text: str) -> str:
    """Words in folded form, one space around each."""
    if not text.isascii():
        text = unicodedata.normalize("NFKC", text)
    text = text.casefold()
    if not text.isascii():
        text = text.translate(_LOOK)
    if _HAS_SIGN.search(text):
        text = _MIXED.sub(_unmask, text)
    return " " + " ".join(_WORD.findall(text)) + " "


@dataclass
class Lexicon:
    """Entries begin with a space; one that ends in a space is a whole word, else a stem."""

    entries: dict[str, float] = field(default_factory=dict)
    exceptions: list[str] = field(default_factory=list)
    curve: tuple[float, float] = (0.0, 0.0)

    def automaton(self) -> ahocorasick.Automaton | None:
        found = ahocorasick.Automaton()
        for e, w in self.entries.items():
            found.add_word(e, (len(e.rstrip(" ")), len(e), w))
        for e in self.exceptions:
            found.add_word(e, (len(e.rstrip(" ")), len(e), 0.0))
        if not len(found):
            return None
        found.make_automaton()
        return found

    def measure(self, text: str, automaton: ahocorasick.Automaton | None) -> float:
        """The weight found in each hundred words, damped; shorter texts count as ``LEAST_WORDS`` words."""
        folded = fold(text)
        if automaton is None:
            return 0.0
        hits: dict[int, float] = {}
        spared: list[tuple[int, int]] = []
        for end, (size, whole, weight) in automaton.iter(folded):
            start = end - whole + 1
            if weight:
                hits[start] = max(hits.get(start, 0.0), weight)
            else:
                spared.append((start, start + size))
        if spared:
            spared.sort()
            starts = [a for a, _ in spared]
            reach = list(accumulate((b for _, b in spared), max))
            hits = {at: w for at, w in hits.items() if not (i := bisect_right(starts, at)) or at >= reach[i - 1]}
        words = max(LEAST_WORDS, folded.count(" ") - 1)
        return math.log1p(100 * sum(hits.values()) / words)


def word_counts(train: DataFrame) -> DataFrame:
    """(word, toxic, clean): in how many documents of each kind a folded word, or a pair of words, stands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, labels = plain(batch.column(0)).to_pylist(), batch.column(1).to_pylist()
            for lo in range(0, len(texts), 200):
                counts: dict[str, list[int]] = defaultdict(lambda: [0, 0])
                for t, y in zip(texts[lo : lo + 200], labels[lo : lo + 200], strict=True):
                    for w in set(fold(t).split()):
                        counts[w][y] += 1
                yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array([c[1] for c in counts.values()], pa.int64()), pa.array([c[0] for c in counts.values()], pa.int64())], names=["word", "toxic", "clean"])

    return train.select("t", "y").mapInArrow(run, "word string, toxic long, clean long").groupBy("word").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))


def _choose(terms: dict[str, tuple[int, int]], toxic: int, clean: int) -> dict[str, float]:
    """Of each family of stems and words, the widest that is still precise, made as long as its documents allow."""
    entries: dict[str, float] = {}
    stems: set[str] = set()
    longer: dict[str, list[str]] = defaultdict(list)
    for term in terms:
        longer[term[:-1]].append(term)
    for term in sorted(terms, key=lambda t: (len(t), t)):
        if any(term[:n] in stems for n in range(1, len(term) + 1)):
            continue
        while True:  # the one longer form that nearly all its documents have
            best = max(longer[term], key=lambda t: (terms[t][0], t), default=None)
            if best is None or terms[best][0] < 0.95 * terms[term][0]:
                break
            term = best
        a, b = terms[term]
        weight = math.log((a + 0.5) / (toxic + 1)) - math.log((b + 0.5) / (clean + 1))
        if weight > 0:
            entries[f" {term}"] = weight
            if not term.endswith(" "):
                stems.add(term)
    return entries


def _exceptions(train: DataFrame, lexicon: dict[str, float]) -> list[str]:
    """Pairs of an entry's word and the word after it that stand in clean documents mostly."""
    entries = list(lexicon)
    if not entries:
        return []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = Lexicon(dict.fromkeys(entries, 1.0)).automaton()
        for batch in batches:
            rows = []
            for t, y in zip(plain(batch.column(0)).to_pylist(), batch.column(1).to_pylist(), strict=True):
                folded, pairs = fold(t), set()
                for end, (_, whole, _) in found.iter(folded):
                    first = folded.index(" ", end - whole + 2)
                    second = folded.find(" ", first + 1)
                    pairs.add(folded[end - whole + 2 : second if second >= 0 else first])
                rows += [(f" {p} ", y) for p in pairs]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.int64())], names=["pair", "y"])

    pairs = train.select("t", "y").mapInArrow(run, "pair string, y long").groupBy("pair").agg(F.sum("y").alias("toxic"), F.sum(1 - F.col("y")).alias("clean"))
    rows = pairs.filter((F.col("clean") >= SUPPORT) & (F.col("clean") >= PRECISION * (F.col("clean") + F.col("toxic")))).select("pair").collect()
    return sorted(r["pair"] for r in rows)


def _fit(x: np.ndarray, y: np.ndarray, n: np.ndarray) -> tuple[float, float]:
    """Logistic regression of rows that stand n times each, with a small penalty, by Newton steps."""
    x = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(2)
    ridge = np.diag([1e-6, 1e-2])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (n * p * (1 - p))[:, None]).T @ x + ridge, x.T @ (n * (y - p)) - ridge @ w)
        w = w + np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_id: str = "doc_id", label: str = "toxic", train_rows: int = TRAIN_ROWS) -> Lexicon:
    """Fit on the labelled rows given, at most about ``train_rows`` of them; hold rows out before the call."""
    known = labels.filter(F.col(q(label)).isin(0, 1) & F.col(q(label_id)).isNotNull()).groupBy(F.col(q(label_id)).cast("long").alias("_id")).agg(F.max(F.col(q(label)).cast("int")).alias("y"))
    n = known.count()
    if n > train_rows:
        known = known.filter(F.pmod(F.xxhash64("_id"), F.lit(1 << 30)) < F.lit(int(train_rows / n * (1 << 30))))
    texts = docs.select(F.col(q(id_col)).cast("long").alias("_doc"), F.coalesce(F.col(q(text_col)).cast("string"), F.lit("")).alias("t"))
    # at most train_rows pairs of two numbers: a bounded broadcast; the rows found are written once, and copies are left out
    train = written(texts.join(F.broadcast(known), F.col("_doc") == F.col("_id")).select(F.col("_id").alias("doc_id"), F.col("t").alias("text"), "y"), "train")
    train = written(drop_near_copies(train).select(F.col("text").alias("t"), "y"), "apart")
    sizes = {r["y"]: r["n"] for r in train.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    toxic, clean = sizes.get(1, 0), sizes.get(0, 0)
    base = math.log((toxic + 0.5) / (clean + 0.5)) if toxic or clean else 0.0
    if not toxic or not clean:
        return Lexicon(curve=(base, 0.0))
    words = word_counts(train)
    lo, hi = STEM
    forms = F.concat(F.transform(F.sequence(F.lit(lo), F.lit(hi)), lambda n: F.when(F.length("word") >= n, F.substring("word", F.lit(1), n))), F.array(F.when(F.length("word") >= 3, F.concat("word", F.lit(" ")))))
    terms = words.filter("toxic > 0 OR clean > 0").select(F.explode(F.array_compact(forms)).alias("term"), "toxic", "clean").groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    rows = terms.filter((F.col("toxic") >= SUPPORT) & (F.col("toxic") >= PRECISION * (F.col("toxic") + F.col("clean")))).collect()
    entries = _choose({r["term"]: (r["toxic"], r["clean"]) for r in rows}, toxic, clean)
    out = Lexicon(entries, _exceptions(train, entries))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = out.automaton()
        for batch in batches:
            m = [out.measure(t, found) for t in plain(batch.column(0)).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(m, pa.float64()), batch.column(1).cast(pa.int32())], names=["a", "y"])

    fitted = train.select("t", "y").mapInArrow(run, "a double, y int").groupBy("a", "y").agg(F.count(F.lit(1)).alias("n")).collect()
    data = np.array(sorted((r["a"], r["y"], r["n"]) for r in fitted), dtype=np.float64)
    out.curve = _fit(data[:, 0], data[:, 1], data[:, 2])
    return out


FIELDS = T.StructType([T.StructField("score", T.DoubleType())])


def score(docs: DataFrame, lexicon: Lexicon, text_col: str = "text", carry: Sequence[str] = ("doc_id",)) -> DataFrame:
    """The ``carry`` columns with ``score``."""

    def make_kernel():
        found = lexicon.automaton()
        c, a = lexicon.curve

        def kernel(arr: pa.Array) -> list[pa.Array]:
            m = np.array([lexicon.measure(t, found) for t in arr.to_pylist()], dtype=np.float64)
            return [pa.array(1 / (1 + np.exp(-np.clip(c + a * m, -30, 30))))]

        return kernel

    return map_texts(docs, text_col, carry, make_kernel, FIELDS)


def op8_toxicity(spark, sf_dir: str) -> DataFrame:
    """Every document's score; labels of rows that are held out are never seen."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    held = lambda c: F.crc32(F.col(c).cast("string")) % 5 == 0
    lexicon = learn(docs, labels.filter(~held("doc_id")))
    return score(docs, lexicon).select("doc_id", held("doc_id").alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
