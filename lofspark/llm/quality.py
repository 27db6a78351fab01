"""Quality by importance resampling.

Two generative models over hashed n-grams are counted: the target's from documents that are labelled good, the raw one's
from all documents.  A document's log importance weight is the sum over its n-grams of the log ratio of the two.
k documents are drawn without replacement with chances by their weights: Gumbel noise is added to the log weights and the k
largest sums are taken (Gumbel top-k).

N-grams are case-folded words and marks (``[a-z0-9 and non-ASCII]+`` or a run of one mark), pairs of them, and pairs of
shapes (case, digits, marks, and whether the token repeats one of the two before it), hashed into ``BUCKETS``.

k is the caller's.  Without one it is the estimated number of documents that are like the target: the share of good ones among
labelled documents of about the same weight and a standard error more, summed over all documents.  Noise is a hash of seed, id and text, so a
run can be repeated and a lost task gives the same rows.  The k-th key is found by a radix search over counts, not by a sort;
rows that tie with it stay.

The target is fitted, and k estimated, on at most about ``train_rows`` labelled documents, taken by a hash of their id; the raw
model and all weights cover every document.  The model has a fixed number of buckets; its counts are sums over all
documents, combined before the shuffle.  Texts are read twice: to count and to weigh.

Defined results: null and empty texts have weight 0 and are drawn like any other of that weight; repeated rows get the same
key and share their fate; labels that are null or without a document are ignored; with fewer than ``RANGE_ROWS`` labelled
documents, or no good one, k is the number of rows; an empty table gives an empty result; an input column named like a result column is replaced by it.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import FILE, LOWER, PLACE, Words, byte_table, located, map_texts, missing, mix, plain, q, slices, trim, written

BUCKETS = 1 << 16
PRIOR = 50.0
TRAIN_ROWS = 200_000
#: Labelled documents at least in a range of weights whose share of good ones is taken.
RANGE_ROWS = 20

#: Letters, digits and non-ASCII bytes are one class; every other visible byte is its own.
_KIND = np.zeros(256, dtype=np.uint8)
for _b in range(33, 127):
    _KIND[_b] = _b
for _b in [*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]:
    _KIND[_b] = 1
_VISIBLE = byte_table(lambda b: b > 32 and b != 127)
_UPPER = byte_table(lambda b: 65 <= b <= 90)
_LETTER = byte_table(lambda b: 65 <= b <= 90 or 97 <= b <= 122 or b >= 128)
_DIGIT = byte_table(lambda b: 48 <= b <= 57)


class _Tokens(Words):
    """Words and runs of one mark, in lower case, with a shape."""

    def __init__(self, arr: pa.Array):
        super().__init__(arr, _VISIBLE)
        if not len(self):
            self.shape = np.zeros(0, np.uint64)
            return
        kind = _KIND[self.data]
        cut = np.zeros(len(self.data), dtype=bool)
        cut[1:] = kind[1:] != kind[:-1]
        cut |= self.first
        before = np.concatenate([[False], self.inside[:-1]])
        start = np.flatnonzero(self.inside & (~before | cut))
        cut_after = np.concatenate([cut[1:], [True]])
        after = np.concatenate([self.inside[1:], [False]])
        self.start, self.end = start, np.flatnonzero(self.inside & (~after | cut_after)) + 1
        self.count = np.bincount(np.searchsorted(self.offsets[1:], start, side="right"), minlength=self.n_docs).astype(np.int64)
        self.at = np.concatenate([[0], np.cumsum(self.count)])
        self.doc = np.repeat(np.arange(self.n_docs), self.count)
        upper = np.concatenate([[0], np.cumsum(_UPPER[self.data])])
        letter = np.concatenate([[0], np.cumsum(_LETTER[self.data])])
        digit = np.concatenate([[0], np.cumsum(_DIGIT[self.data])])
        ups, letters = upper[self.end] - upper[start], letter[self.end] - letter[start]
        case = np.where(ups == 0, 1, np.where((ups > 1) & (2 * ups >= letters), 3, 2))
        shape = np.where(letters > 0, case, np.where(digit[self.end] > digit[start], 4, 5))
        mark = np.where(shape == 5, self.data[start].astype(np.int64) * 4 + np.minimum(self.end - start, 3), 0)
        self.shape = (shape + 8 * mark).astype(np.uint64)
        self.data = LOWER[self.data]


def ngrams(arr: pa.Array, buckets: int = BUCKETS) -> tuple[np.ndarray, np.ndarray]:
    """(document, bucket) of every n-gram of every text."""
    t = _Tokens(arr)
    if not len(t):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    h, d = t.hashes(), t.doc
    again = np.zeros(len(h), dtype=np.uint64)
    again[1:] |= ((h[1:] == h[:-1]) & (d[1:] == d[:-1])).astype(np.uint64)
    again[2:] |= 2 * ((h[2:] == h[:-2]) & (d[2:] == d[:-2])).astype(np.uint64)
    shape = mix(t.shape * np.uint64(4) + again + np.uint64(1))
    next_to = d[1:] == d[:-1]
    pairs = [mix(x[:-1] * np.uint64(3) + x[1:] + np.uint64(k))[next_to] for k, x in ((11, h), (12, shape))]
    keys = np.concatenate([h, *pairs])
    docs = np.concatenate([d, d[:-1][next_to], d[:-1][next_to]])
    return docs, (keys % np.uint64(buckets)).astype(np.int64)


def ngram_counts(docs: DataFrame, text_col: str, good: str, buckets: int = BUCKETS) -> tuple[np.ndarray, np.ndarray]:
    """How often each bucket occurs in documents whose column ``good`` is true, and in all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, buckets), dtype=np.int64)
        for batch in batches:
            texts, flags = plain(batch.column(0)), batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
            for lo, hi in slices(texts):
                d, b = ngrams(texts.slice(lo, hi - lo), buckets)
                counts[1] += np.bincount(b, minlength=buckets)
                counts[0] += np.bincount(b[flags[lo:hi][d]], minlength=buckets)
            del batch, texts
            trim()
        used = np.flatnonzero(counts[1])
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(counts[0][used]), pa.array(counts[1][used])], names=["bucket", "good", "all"])

    rows = docs.select(F.col(q(text_col)).cast("string").alias("t"), F.col(q(good)).alias("g")).mapInArrow(run, "bucket int, good long, all long")
    out = np.zeros((2, buckets), dtype=np.int64)
    for r in rows.groupBy("bucket").agg(F.sum("good").alias("good"), F.sum("all").alias("all")).toLocalIterator():
        out[0, r["bucket"]], out[1, r["bucket"]] = r["good"], r["all"]
    return out[0], out[1]


def log_ratio(good: np.ndarray, every: np.ndarray, prior: float = PRIOR) -> np.ndarray:
    """Log ratio of the two models for each bucket, drawn towards 0 by ``prior`` counts; zero if either has nothing.

    A bucket that the target would hold only a few times, if it were like the raw text, says nothing: a document isn't
    held against its rare words because the labelled documents lack them.
    """
    if not good.sum() or not every.sum():
        return np.zeros(len(good))
    expected = every * (good.sum() / every.sum())
    return np.log((good + prior) / (expected + prior))


WEIGHTS = T.StructType([T.StructField("log_weight", T.DoubleType()), T.StructField("sort_key", T.LongType())])


def sort_key(log_weight: Column, noise: Column) -> Column:
    """The log weight plus Gumbel noise from a 64-bit hash, as an order-preserving whole number: to 2^-20, within the exact
    range of a double."""
    u = (F.shiftrightunsigned(noise, 11).cast("double") + 0.5) / F.lit(float(1 << 53))
    key = log_weight - F.log(-F.log(u))
    return F.floor(F.greatest(F.least(key, F.lit(4e9)), F.lit(-4e9)) * F.lit(float(1 << 20)))


def weights(docs: DataFrame, text_col: str, id_col: str, carry: Sequence[str], ratio: np.ndarray, seed: int = 1) -> DataFrame:
    """The ``carry`` columns with ``log_weight`` and ``sort_key``, which orders rows like their perturbed weight."""
    shared = docs.sparkSession.sparkContext.broadcast(ratio)
    keyed = docs.withColumn("_lofspark_noise", F.xxhash64(F.lit(seed), F.col(q(id_col)).cast("string"), F.col(q(text_col)).cast("string")))

    def make_kernel():
        table = shared.value

        def kernel(arr: pa.Array) -> list[pa.Array]:
            d, b = ngrams(arr, len(table))
            return [pa.array(np.bincount(d, weights=table[b], minlength=len(arr)).astype(np.float64))]

        return kernel

    scored = map_texts(keyed, text_col, [*[c for c in carry if c not in WEIGHTS.fieldNames()], "_lofspark_noise"], make_kernel, T.StructType([WEIGHTS[0]]))
    return scored.withColumn("sort_key", sort_key(F.col("log_weight"), F.col("_lofspark_noise"))).drop("_lofspark_noise")


def like_the_target(keys: DataFrame, known: DataFrame) -> int:
    """How many rows of ``keys`` (_id, log_weight) are good, by ``known`` (_known, y: a bounded set of labelled ids).

    Rows are put into ranges of the weight, wide ones far from 0; a range gets its own labelled rows' share of good ones and a
    standard error more, and ranges with few labelled rows are taken together with the next ones.
    """
    at = F.floor(2 * F.asinh("log_weight")).cast("int")
    both = keys.join(F.broadcast(known), F.col("_id") == F.col("_known"), "left").groupBy(at.alias("at"))
    rows = sorted(both.agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("good"), F.count("y").alias("labelled")).collect(), key=lambda r: r["at"])
    if sum(r["labelled"] for r in rows) < RANGE_ROWS:
        return sum(r["n"] for r in rows)
    ranges: list[list[int]] = []
    for r in rows:
        if not ranges or ranges[-1][2] >= RANGE_ROWS:
            ranges.append([0, 0, 0])
        ranges[-1] = [a + b for a, b in zip(ranges[-1], (r["n"], r["good"] or 0, r["labelled"]), strict=True)]
    if len(ranges) > 1 and ranges[-1][2] < RANGE_ROWS:
        last = ranges.pop()
        ranges[-1] = [a + b for a, b in zip(ranges[-1], last, strict=True)]
    return round(sum(n * _share(good, labelled) for n, good, labelled in ranges))


def _share(good: int, labelled: int) -> float:
    """The upper end of the Wilson interval of one standard error: documents like the target aren't lost to the estimate's error."""
    p, n = good / labelled, labelled
    return (p + 0.5 / n + (p * (1 - p) / n + 0.25 / n**2) ** 0.5) / (1 + 1 / n)


def kth_largest(keys: DataFrame, column: str, k: int, bits: int = 54, step: int = 12) -> int | None:
    """The k-th largest of a long column within +-2^(bits - 1), by counts over ever narrower ranges."""
    if k <= 0:
        return None
    low, width = -(1 << (bits - 1)), bits
    while width > 0:
        shift = max(0, width - step)
        inside = keys.filter((F.col(column) >= low) & (F.col(column) < low + (1 << width)))
        slot = F.shiftright(F.col(column) - F.lit(low), shift)
        counts = inside.groupBy(slot.alias("slot")).agg(F.count(F.lit(1)).alias("n")).collect()
        for row in sorted(counts, key=lambda r: -r["slot"]):
            if row["n"] >= k:
                low += row["slot"] << shift
                break
            k -= row["n"]
        else:
            return low
        width = shift
    return low


def importance_resample(
    docs: DataFrame,
    labels: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    label_id: str = "doc_id",
    label: str = "quality",
    carry: Sequence[str] = ("doc_id",),
    k: int | None = None,
    train_rows: int = TRAIN_ROWS,
    seed: int = 1,
) -> DataFrame:
    """The ``carry`` columns with ``log_weight``, ``sort_key`` and ``selected``."""
    known = labels.filter(F.col(q(label)).isin(0, 1) & F.col(q(label_id)).isNotNull()).groupBy(F.col(q(label_id)).cast("long").alias("_known")).agg(F.max(F.col(q(label)).cast("int")).alias("y"))
    n = known.count()
    if n > train_rows:
        known = known.filter(F.pmod(F.xxhash64("_known"), F.lit(1 << 30)) < F.lit(int(train_rows / n * (1 << 30))))
    marked = docs.select(F.col(q(id_col)).cast("long").alias("_id"), F.col(q(text_col)).cast("string").alias("_text"))
    # about train_rows ids at most: a broadcast of a known bound, so that the texts aren't shuffled
    marked = marked.join(F.broadcast(known.filter("y = 1")), F.col("_id") == F.col("_known"), "left").withColumn("_is", F.col("_known").isNotNull())
    ratio = log_ratio(*ngram_counts(marked, "_text", "_is"))
    carry = [c for c in carry if c not in (*WEIGHTS.fieldNames(), "selected")]
    source = docs.select(*[F.col(q(c)) for c in dict.fromkeys([*carry, text_col, id_col])], F.col(q(id_col)).cast("long").alias("_lofspark_id"))
    keys = written(weights(source, text_col, id_col, [*carry, "_lofspark_id"], ratio, seed), "keys")
    if k is None:
        k = like_the_target(keys.select(F.col("_lofspark_id").alias("_id"), "log_weight"), known) if ratio.any() else keys.count()
    least = kth_largest(keys, "sort_key", k)
    return keys.drop("_lofspark_id").withColumn("selected", F.lit(False) if least is None else F.col("sort_key") >= F.lit(least))


def keep_drawn(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that are drawn, with all their columns."""
    source = located(docs)
    drawn = importance_resample(source, labels, carry=[FILE, PLACE], **options)
    gone = drawn.filter("NOT selected").select(F.col(FILE).alias("file"), F.col(PLACE).alias("at"))
    return missing(source, gone).select(*[F.col(q(c)) for c in docs.columns])


def op3_quality(spark, sf_dir: str) -> DataFrame:
    """Every document's importance weight, and whether it is drawn."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return importance_resample(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).select("doc_id", "log_weight", "selected")
