"""Substring deduplication with repeated-phrase automata.

Words are runs between ASCII white space.  A window is ``window`` consecutive words of one text.  Every word under a
window whose words also start anywhere else is removed.

1. Texts are dealt, compressed, into chunks of bounded bytes by a hash of the row's place in its file, so hot groups and equal
   rows spread out.  (Rows that don't come from files are dealt by a hash of their content: there rows that are equal in all
   carried columns share a chunk.)
2. Two confirming rounds find what recurs.  Round one counts anchors (the least 8-gram hash of each window), round
   two counts the hashes of those windows whose anchor recurs.  Each chunk sends every key once, in blobs by
   key range, marked if the chunk holds it twice; the range's owner answers each chunk with the keys that recur
   anywhere.  A key that a third of all rows share is one entry a chunk.
3. Each chunk compiles the recurring passages it was told of, tiled into windows and coded as one character a word,
   into its own Aho-Corasick automaton: a shard whose size is bounded by its chunk.  It streams all its texts through it
   and so locates every occurrence; a place that the automaton reports counts if its window's 64-bit hash is one of the
   confirmed.

The work and the data moved are linear in the text.  Windows are told apart by 64-bit hashes of both anchor and window
in rounds one and two.

Defined results: null and empty texts have no words; texts shorter than a window keep all words; repeated rows count
as places of their own, so all are affected alike; empty tables give empty results; a ``carry`` column named like a
result column is replaced by it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import ahocorasick
import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACED, Words, grams, lists, plain, q, rolling, row_key, slices, sliding, text_bytes, winnow

ANCHOR = 8
CHUNK_BYTES = 8 << 20
KEYS_A_BUCKET = 1 << 20
BYTES_A_WORD = 6

FIELDS = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("removed_start", T.ArrayType(T.IntegerType())),
        T.StructField("removed_end", T.ArrayType(T.IntegerType())),
        T.StructField("kept_text", T.StringType()),
    ]
)


def _packed(docs: DataFrame, text_col: str, carry: Sequence[str], chunks: int) -> DataFrame:
    """(chunk, kind = 1, carried columns, compressed text)."""
    text = F.coalesce(F.col(q(text_col)).cast("string"), F.lit(""))
    src = docs.select(F.pmod(row_key(docs, text, *[F.col(q(c)) for c in carry if _hashable(docs.schema[c].dataType)]), F.lit(chunks)).cast("int").alias("chunk"), text.alias("text"), *[F.col(q(c)).alias(f"_c{i}") for i, c in enumerate(carry)])
    out = T.StructType([T.StructField("chunk", T.IntegerType()), *[f for f in src.schema if f.name.startswith("_c")], T.StructField("payload", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            texts = plain(batch.column(1))
            for lo, hi in slices(texts):
                packed = pa.array([pack(t.as_buffer()) for t in texts.slice(lo, hi - lo).cast(pa.binary())], pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *[batch.column(i).slice(lo, hi - lo) for i in range(2, batch.num_columns)], packed], names=out.fieldNames())

    return src.mapInArrow(run, out).withColumn("kind", F.lit(1))


def _hashable(kind: T.DataType) -> bool:
    return not isinstance(kind, T.MapType | T.VariantType)


def _at_chunks(packed: DataFrame, answers: DataFrame | None, chunks: int) -> DataFrame:
    """Texts and the answers to their chunk, together, answers first."""
    rows = packed
    if answers is not None:
        rows = packed.unionByName(answers.withColumn("kind", F.lit(0)), allowMissingColumns=True)
    return rows.repartitionById(chunks, F.col("chunk")).sortWithinPartitions("chunk", "kind")


class Keys:
    """A set of keys; a table by their leading bits turns most others away before the search."""

    def __init__(self, keys: np.ndarray):
        self.keys = keys
        bits = min(24, max(10, len(keys).bit_length() + 3))
        self.shift = np.uint64(64 - bits)
        self.table = np.zeros(1 << bits, dtype=bool)
        self.table[keys >> self.shift] = True

    def __len__(self) -> int:
        return len(self.keys)

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = self.table[x >> self.shift]
        at = np.flatnonzero(out)
        if len(at):
            some = x[at]
            out[at] = self.keys[np.minimum(np.searchsorted(self.keys, some), len(self.keys) - 1)] == some
        return out


class Chunk:
    """What has been gathered of one chunk: the keys it was told, and its packed rows."""

    def __init__(self, number: int):
        self.number, self.keys, self.rows = number, [], []

    def told(self) -> Keys:
        return Keys(np.unique(np.concatenate([np.zeros(0, np.uint64), *self.keys])))

    def texts(self, limit: int = 2 << 20) -> Iterator[tuple[pa.Array, list[tuple]]]:
        unpack = zstandard.ZstdDecompressor().decompress
        held: list[bytes] = []
        size = first = 0
        for i, row in enumerate(self.rows):
            t = unpack(row[-1])
            if held and size + len(t) > limit:
                yield pa.array(held, pa.binary()).cast(pa.string()), self.rows[first:i]
                held, size, first = [], 0, i
            held.append(t)
            size += len(t)
        if held:
            yield pa.array(held, pa.binary()).cast(pa.string()), self.rows[first:]


def _by_chunk(batches: Iterator[pa.RecordBatch]) -> Iterator[Chunk]:
    chunk: Chunk | None = None
    for batch in batches:
        kinds, numbers = batch.column("kind").to_pylist(), batch.column("chunk").to_pylist()
        payload = batch.column("payload").to_pylist()
        carried = [batch.column(i).to_pylist() for i, n in enumerate(batch.schema.names) if n.startswith("_c")]
        for i, number in enumerate(numbers):
            if chunk is None or chunk.number != number:
                if chunk is not None:
                    yield chunk
                chunk = Chunk(number)
            if kinds[i]:
                chunk.rows.append((*[c[i] for c in carried], payload[i]))
            else:
                chunk.keys.append(np.frombuffer(payload[i], dtype=np.uint64))
    if chunk is not None:
        yield chunk


def _windows(texts: pa.Array, window: int) -> tuple[Words, np.ndarray, np.ndarray, np.ndarray]:
    """Words, their hashes, how many words are left at each, and the anchor of the window from each."""
    words = Words(texts, SPACED)
    h, left = words.hashes(), words.left()
    g = np.where(left >= ANCHOR, grams(h, ANCHOR, 1), np.uint64(2**64 - 1))
    return words, h, left, g


def _anchors(chunk: Chunk, window: int) -> Iterator[np.ndarray]:
    for texts, _ in chunk.texts():
        _, _, left, g = _windows(texts, window)
        yield g[winnow(g, left, ANCHOR, window)]


def _suspects(chunk: Chunk, window: int) -> Iterator[np.ndarray]:
    keys = chunk.told()
    if not len(keys):
        return
    for texts, _ in chunk.texts():
        _, h, left, g = _windows(texts, window)
        least = sliding(g, window - ANCHOR + 1, np.minimum)
        yield rolling(h, window, 7)[(left >= window) & keys.holds(least)]


def _ask(rows: DataFrame, what: Callable[[Chunk, int], Iterator[np.ndarray]], window: int, buckets: int) -> DataFrame:
    """(bucket, chunk, keys, twice): each chunk's distinct keys by range, marked if the chunk has one twice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in _by_chunk(batches):
            keys, count = np.unique(np.concatenate([np.zeros(0, np.uint64), *what(chunk, window)]), return_counts=True)
            bucket = ((keys >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)
            first = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])[: len(bucket)])
            blobs = list(zip(first.tolist(), np.append(first[1:], len(keys)).tolist(), strict=True)) if len(keys) else []
            twice = (count > 1).astype(np.uint8)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(bucket[first].astype(np.int32), pa.int32()),
                    pa.array(np.full(len(blobs), chunk.number), pa.int32()),
                    pa.array([keys[a:b].tobytes() for a, b in blobs], pa.binary()),
                    pa.array([twice[a:b].tobytes() for a, b in blobs], pa.binary()),
                ],
                names=["bucket", "chunk", "keys", "twice"],
            )

    return rows.mapInArrow(run, "bucket int, chunk int, keys binary, twice binary")


def _answer(asked: DataFrame, buckets: int) -> DataFrame:
    """(chunk, payload): of the keys that a chunk sent, those that recur anywhere."""

    def settle(chunks: list[int], keys: list[np.ndarray], twice: list[np.ndarray]) -> pa.RecordBatch:
        every = np.concatenate(keys)
        uniq, inverse, count = np.unique(every, return_inverse=True, return_counts=True)
        recurs = count > 1
        recurs[inverse[np.concatenate(twice).astype(bool)]] = True
        keep = recurs[inverse]
        at = np.cumsum([0, *map(len, keys)])
        blobs = [every[a:b][keep[a:b]].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]
        full = [i for i, b in enumerate(blobs) if b]
        return pa.RecordBatch.from_arrays([pa.array([chunks[i] for i in full], pa.int32()), pa.array([blobs[i] for i in full], pa.binary())], names=["chunk", "payload"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, chunks, keys, twice = None, [], [], []
        for batch in batches:
            for b, c, k, t in zip(*[batch.column(i).to_pylist() for i in range(4)], strict=True):
                if b != now and keys:
                    yield settle(chunks, keys, twice)
                    chunks, keys, twice = [], [], []
                now = b
                chunks.append(c)
                keys.append(np.frombuffer(k, dtype=np.uint64))
                twice.append(np.frombuffer(t, dtype=np.uint8))
        if keys:
            yield settle(chunks, keys, twice)

    return asked.repartitionById(buckets, F.col("bucket")).sortWithinPartitions("bucket").mapInArrow(run, "chunk int, payload binary")


def _coded(h: np.ndarray) -> str:
    """One character a word: 20 bits of its hash."""
    return ((h >> np.uint64(44)).astype("<u4") + np.uint32(0x10000)).tobytes().decode("utf-32-le")


def _located(chunk: Chunk, window: int) -> Iterator[tuple[list[tuple], Words, np.ndarray]]:
    """Each slice's rows, its words, and which words lie under an occurrence.

    The recurring passages of the whole chunk, each tiled into windows that recur, are compiled first.
    """
    keys, shard = chunk.told(), ahocorasick.Automaton()
    parts: list[tuple[list[tuple], Words, np.ndarray, str]] = []  # rows, words, which windows are confirmed, coded words
    for texts, rows in chunk.texts():
        words = Words(texts, SPACED)
        if not len(keys):  # nothing recurs here
            yield rows, words, np.zeros(len(words), dtype=bool)
            continue
        h, left = words.hashes(), words.left()
        code = _coded(h)
        sure = (left >= window) & keys.holds(rolling(h, window, 7))
        parts.append((rows, words, sure, code))
        hit = np.flatnonzero(sure)
        if len(hit):
            new = np.concatenate([[True], hit[1:] != hit[:-1] + 1])
            run = np.cumsum(new) - 1
            into = np.arange(len(hit)) - np.flatnonzero(new)[run]
            last = np.concatenate([new[1:], [True]])
            for s in hit[(into % window == 0) | last].tolist():
                shard.add_word(code[s : s + window], True)
    if len(shard):
        shard.make_automaton()
    for rows, words, sure, code in parts:
        gone = np.zeros(len(words), dtype=bool)
        if len(shard) and len(words) >= window:
            ends = np.fromiter((e for e, _ in shard.iter(code)), dtype=np.int64)
            start = ends - (window - 1)
            start = start[sure[start]]
            if len(start):
                edge = np.zeros(len(words) + 1, dtype=np.int64)
                np.add.at(edge, start, 1)
                np.add.at(edge, start + window, -1)
                gone = np.cumsum(edge)[:-1] > 0
        yield rows, words, gone


def _kept(words: Words, gone: np.ndarray) -> pa.Array:
    """The words that stay of each text, joined by one space."""
    keep = np.flatnonzero(~gone)
    start, size = words.start[keep], words.end[keep] - words.start[keep] + 1  # and a space
    total = np.concatenate([[0], np.cumsum(size)])
    take = np.arange(total[-1]) - np.repeat(total[:-1] - start, size)
    out = words.data[np.minimum(take, max(len(words.data) - 1, 0))] if len(words.data) else np.zeros(0, np.uint8)
    out[total[1:] - 1] = 32
    n = np.bincount(words.doc[keep], minlength=words.n_docs)
    at = total[np.concatenate([[0], np.cumsum(n)])]
    flat = out.tobytes()
    return pa.array([flat[a : max(a, b - 1)] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], pa.binary()).cast(pa.string())


def _ranges(words: Words, gone: np.ndarray) -> list[pa.Array]:
    """Merged ranges of removed words of each text."""
    first = np.zeros(len(words) + 1, dtype=bool)
    first[words.at[:-1]] = True
    before = np.concatenate([[False], gone[:-1]])[: len(gone)] & ~first[:-1]
    after = np.concatenate([gone[1:], [False]])[: len(gone)] & ~first[1:]
    start, end = np.flatnonzero(gone & ~before), np.flatnonzero(gone & ~after)
    n = np.bincount(words.doc[start], minlength=words.n_docs)
    base = words.at[words.doc[start]]
    return [lists(pa.array(x, pa.int32()), n) for x in (start - base, end + 1 - base)]


def remove_repeats(docs: DataFrame, text_col: str = "text", carry: Sequence[str] = ("doc_id",), window: int = 35, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """The ``carry`` columns of every row with ``n_words``, the removed word ranges and the text that is kept."""
    carry = [c for c in carry if c not in FIELDS.fieldNames()]
    _, size = text_bytes(docs, text_col)
    chunks = max(1, -(-size // chunk_bytes))
    words = size // BYTES_A_WORD
    packed = _packed(docs, text_col, carry, chunks)
    answers = None
    for what, keys in ((_anchors, words // 12), (_suspects, words)):
        buckets = max(1, -(-keys // KEYS_A_BUCKET))
        answers = _answer(_ask(_at_chunks(packed, answers, chunks), what, window, buckets), buckets)
    kinds = [docs.schema[c].dataType for c in carry]
    out = T.StructType([*[T.StructField(f"_c{i}", k) for i, k in enumerate(kinds)], *[T.StructField(f"_f{i}", f.dataType) for i, f in enumerate(FIELDS)]])
    from pyspark.sql.pandas.types import to_arrow_type

    arrow = [to_arrow_type(k) for k in kinds]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in _by_chunk(batches):
            for rows, found, gone in _located(chunk, window):
                yield pa.RecordBatch.from_arrays(
                    [*[pa.array([r[i] for r in rows], t) for i, t in enumerate(arrow)], pa.array(found.count, pa.int64()), *_ranges(found, gone), _kept(found, gone)],
                    names=out.fieldNames(),
                )

    done = _at_chunks(packed, answers, chunks).mapInArrow(run, out)
    return done.select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(carry)], *[F.col(f"_f{i}").alias(f.name) for i, f in enumerate(FIELDS)])


def n_removed():
    return F.aggregate(F.zip_with("removed_start", "removed_end", lambda s, e: (e - s).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)


def op5_substring(spark, sf_dir: str) -> DataFrame:
    """Every document with the words under repeated 35-word windows removed."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return remove_repeats(docs).select("doc_id", "n_words", n_removed().alias("n_removed"), F.sha2("kept_text", 256).alias("kept_sha256"))
