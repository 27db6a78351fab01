"""Benchmark decontamination by winnowing.

Words are lower-cased (A-Z) runs of letters, digits and non-ASCII characters.  Of every ``window`` words of a training
text the least k-gram hash is kept as a fingerprint; the benchmark's windows are fingerprinted alike, so any shared
span of ``window`` words shares a fingerprint.  Fingerprints are joined, and each hit is extended to the windows
around it, which are compared word by word.  Items shorter than a window are looked up as one n-gram of their own
length.

The benchmark is a stated query set: it is read in blocks of at most ``block_bytes`` of text.  Each is indexed once, as
arrays of some five bytes a byte of text, and broadcast.  The documents meet ``BLOCKS`` blocks in one narrow pass without a
shuffle; a larger benchmark takes a pass for each so many, with the passes' results written in between.  Hot keys do
not matter: a row needs only itself.

Defined results: a null or empty text has no words and no hits; a null or empty item matches nothing; repeated rows
are each answered; items with equal texts are all reported; a null ``item_id`` is reported as ``null``; empty tables
give empty results or no hits; an input column named like a result column is replaced by the result.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, Words, grams, lists, map_texts, merged, q, winnow, written

FIELDS = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("hit_start", T.ArrayType(T.IntegerType())),
        T.StructField("hit_end", T.ArrayType(T.IntegerType())),
        T.StructField("items", T.ArrayType(T.StringType())),
    ]
)


#: Blocks that one pass holds at a time.
BLOCKS = 16


class BenchmarkBlock:
    """Fingerprints and windows of some items, sorted for lookup: word places and sorted hashes, no object a window."""

    def __init__(self, ids: Sequence[str], texts: Sequence[str], window: int, k: int):
        self.window, self.k, self.ids = window, k, list(ids)
        words = Words(pa.array(texts, pa.string()), ALNUM, lower=True)
        h, left = words.hashes(), words.left()
        g = grams(h, k, k)
        self.prints = np.unique(g[winnow(g, left, k, window)])
        #: for each length of window the sorted distinct hashes, where the places of each begin, and the places
        self.by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for n in sorted({window} | {int(c) for c in np.unique(words.count) if 0 < c < window}):
            owners = words.count >= window if n == window else words.count == n
            at = np.flatnonzero(owners[words.doc] & (left >= n)) if len(words) else np.zeros(0, np.int64)
            if len(at):
                key = grams(h, n, n)[at]
                order = np.argsort(key, kind="stable")
                keys, first = np.unique(key[order], return_index=True)
                self.by_length[n] = (keys, np.append(first, len(at)).astype(np.uint32), at[order].astype(np.uint32))
        self.data, self.at = words.data, words.at
        self.start, self.end = words.start.astype(np.uint32), words.end.astype(np.uint32)
        self.met: dict[tuple[int, int], dict[bytes, list[int]]] = {}

    def phrase(self, i: int, n: int) -> bytes:
        return b" ".join(self.data[self.start[j] : self.end[j]].tobytes() for j in range(i, i + n))

    def owners(self, n: int, j: int) -> dict[bytes, list[int]]:
        """Of the j-th hash of windows of n words: the items that have it, by the window's words.  Kept once it is asked for."""
        if (n, j) not in self.met:
            _, first, at = self.by_length[n]
            found: dict[bytes, list[int]] = {}
            for i in at[first[j] : first[j + 1]].tolist():
                owner = found.setdefault(self.phrase(i, n), [])
                item = int(np.searchsorted(self.at, i, side="right")) - 1
                if not owner or owner[-1] != item:
                    owner.append(item)
            self.met[n, j] = found
        return self.met[n, j]

    def hits(self, words: Words, h: np.ndarray, left: np.ndarray) -> Iterator[tuple[int, int, list[int]]]:
        """(place, length, items) of every window of the words that some item has."""
        for n, (keys, _, _) in self.by_length.items():
            near = np.flatnonzero(left >= n) if n != self.window else self._around(h, left)
            g = grams(h, n, n)[near]
            place = np.minimum(np.searchsorted(keys, g), len(keys) - 1)
            same = keys[place] == g
            for i, j in zip(near[same].tolist(), place[same].tolist(), strict=True):
                owner = self.owners(n, j).get(words.phrase(i, n))
                if owner:
                    yield i, n, owner

    def _around(self, h: np.ndarray, left: np.ndarray) -> np.ndarray:
        """Windows that hold a fingerprint which the benchmark has too."""
        g = grams(h, self.k, self.k)
        kept = winnow(g, left, self.k, self.window)
        kept = kept[np.isin(g[kept], self.prints)]
        around = (kept[:, None] - np.arange(self.window - self.k + 1)[None, :]).ravel()
        around = np.unique(around[around >= 0])
        return around[left[around] >= self.window]


def hits_of(arr: pa.Array, blocks: Sequence[BenchmarkBlock]) -> tuple[Words, list[np.ndarray], list[np.ndarray], list[list[str]]]:
    """Of each text: the merged ranges of hit words, and the items that own a window there."""
    words = Words(arr, ALNUM, lower=True)
    owners: list[set[str]] = [set() for _ in range(words.n_docs)]
    starts: list[list[int]] = [[] for _ in range(words.n_docs)]
    ends: list[list[int]] = [[] for _ in range(words.n_docs)]
    if len(words):
        h, left = words.hashes(), words.left()
        for block in blocks:
            for i, n, owner in block.hits(words, h, left):
                d = int(words.doc[i])
                owners[d].update(block.ids[o] for o in owner)
                starts[d].append(i - int(words.at[d]))
                ends[d].append(i - int(words.at[d]) + n)
    ranges = [merged(*_sorted(s, e)) for s, e in zip(starts, ends, strict=True)]
    return words, [r[0] for r in ranges], [r[1] for r in ranges], [sorted(x) for x in owners]


def _sorted(start: list[int], end: list[int]) -> tuple[np.ndarray, np.ndarray]:
    s, e = np.array(start, dtype=np.int64), np.array(end, dtype=np.int64)
    order = np.argsort(s, kind="stable")
    return s[order], e[order]


def _blocks(benchmark: DataFrame, item_id: str, text_col: str, block_bytes: int) -> Iterator[tuple[list[str], list[str]]]:
    ids: list[str] = []
    texts: list[str] = []
    size = 0
    for row in benchmark.select(F.coalesce(F.col(q(item_id)).cast("string"), F.lit("null")), F.coalesce(F.col(q(text_col)).cast("string"), F.lit(""))).toLocalIterator():
        if texts and size + len(row[1]) > block_bytes:
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(row[0])
        texts.append(row[1])
        size += len(row[1])
    yield ids, texts


def _groups(blocks: Iterator[tuple[list[str], list[str]]], size: int) -> Iterator[list[tuple[list[str], list[str]]]]:
    while some := list(islice(blocks, size)):
        yield some


def decontaminate(
    docs: DataFrame,
    benchmark: DataFrame,
    text_col: str = "text",
    carry: Sequence[str] = ("doc_id",),
    item_id: str = "item_id",
    item_text: str = "text",
    window: int = 10,
    k: int = 5,
    block_bytes: int = 4 << 20,
    blocks: int = BLOCKS,
) -> DataFrame:
    """The ``carry`` columns of every document with ``n_words``, the hit word ranges ``hit_start``/``hit_end`` (half
    open, ascending) and ``items`` (ids of items with an occurring window, sorted as strings)."""
    sc = docs.sparkSession.sparkContext
    passes = 0
    out = docs
    held: list = []
    for number, some in enumerate(_groups(_blocks(benchmark, item_id, item_text, block_bytes), blocks)):
        if number:  # one group of blocks is held at a time
            out = written(out, "pass")
            for block in held:
                block.unpersist()
        held = [sc.broadcast(BenchmarkBlock(ids, texts, window, k)) for ids, texts in some]

        def make_kernel(held=held):
            index = [block.value for block in held]

            def kernel(arr: pa.Array) -> list[pa.Array]:
                words, start, end, items = hits_of(arr, index)
                n = np.array([len(s) for s in start], dtype=np.int64)
                flat = [np.concatenate([np.zeros(0, np.int64), *x]) for x in (start, end)]
                return [
                    pa.array(words.count, pa.int64()),
                    *[lists(pa.array(x, pa.int32()), n) for x in flat],
                    pa.array(items, pa.list_(pa.string())),
                ]

            return kernel

        fields = FIELDS if number == 0 else T.StructType([T.StructField(f"_b{number}_{f.name}", f.dataType) for f in FIELDS])
        keep = list(dict.fromkeys([*carry, text_col] if number == 0 else [*out.columns]))
        out = map_texts(out, "_text" if number else text_col, keep, make_kernel, fields)
        if number == 0:
            out = out.select(F.col(q(text_col)).alias("_text"), *[F.col(q(c)).alias(f"_in{i}") for i, c in enumerate(x for x in carry if x not in FIELDS.fieldNames())], *FIELDS.fieldNames())
        passes += 1
    names = [x for x in carry if x not in FIELDS.fieldNames()]
    out = out.select(*[F.col(f"_in{i}").alias(c) for i, c in enumerate(names)], *_joined(passes))
    return out


def _joined(blocks: int) -> list[Column]:
    """The passes' answers as one: ranges merged again, items united."""
    if blocks == 1:
        return [F.col(f) for f in FIELDS.fieldNames()]
    name = lambda i, f: F.col(f if i == 0 else f"_b{i}_{f}")
    ranges = F.array_sort(F.flatten(F.array(*[F.arrays_zip(name(i, "hit_start").alias("s"), name(i, "hit_end").alias("e")) for i in range(blocks)])))
    kind = "array<struct<s:int,e:int>>"
    union = F.aggregate(
        ranges.cast(kind),
        F.array().cast(kind),
        lambda acc, x: F.when((F.size(acc) > 0) & (F.element_at(acc, -1)["e"] >= x["s"]), F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["s"].alias("s"), F.greatest(F.element_at(acc, -1)["e"], x["e"]).alias("e"))))).otherwise(F.concat(acc, F.array(x))),
    )
    return [
        F.col("n_words"),
        F.transform(union, lambda x: x["s"]).alias("hit_start"),
        F.transform(union, lambda x: x["e"]).alias("hit_end"),
        F.array_sort(F.array_distinct(F.flatten(F.array(*[name(i, "items") for i in range(blocks)])))).alias("items"),
    ]


def n_hit() -> Column:
    """Words under a hit range."""
    return F.aggregate(F.zip_with("hit_start", "hit_end", lambda s, e: (e - s).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)


def op1_decontaminate(spark, sf_dir: str) -> DataFrame:
    """Every document against the whole benchmark, as the contract's digest columns."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select(
        "doc_id",
        "n_words",
        n_hit().alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"),
        (F.size("hit_start") > 0).alias("contaminated"),
    )
