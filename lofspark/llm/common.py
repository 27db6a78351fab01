"""Shared plumbing of the training-data operators.

* ``shared_dir`` / ``written``: intermediate tables live in the folder that the session names in
  ``spark.checkpoint.dir``, so every executor can read them and a lost executor costs only its own tasks.
* ``located`` / ``missing``: each row's place in its file, and a table without some of its places.
* ``map_texts``: one narrow Arrow pass over whole texts, in slices of bounded bytes.
* ``Words``: vectorised word splitting and hashing on the UTF-8 bytes of an Arrow string column.
"""

from __future__ import annotations

import ctypes
import os
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLICE_BYTES = 1 << 20
_ONE = np.uint64(1)
BASE = np.uint64(0x9E3779B97F4A7C15)
BASE_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def shared_dir(spark: SparkSession) -> str:
    """A new folder under ``spark.checkpoint.dir``.

    Only a session on this machine alone may leave that unset; a cluster's session must name a folder that all share.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = os.path.join(tempfile.gettempdir(), "lofspark-checkpoints")
    return f"{base.rstrip('/')}/lofspark-llm/{uuid.uuid4().hex}"


def written(df: DataFrame, name: str, partition_by: Sequence[str] = ()) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: this cuts lineage and is computed once."""
    path = f"{shared_dir(df.sparkSession)}/{name}"
    df.write.partitionBy(*partition_by).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Columns that ``located`` adds.
FILE, PLACE = "_lofspark_file", "_lofspark_row"
#: So many places are broadcast at most; more are shuffled.
PLACES = 1_000_000


def located(docs: DataFrame) -> DataFrame:
    """``docs`` with each row's file and its place there; what isn't a plain scan of Parquet files is written first."""
    if FILE in docs.columns:
        return docs
    place = [F.col("_metadata.file_path").alias(FILE), F.col("_metadata.row_index").alias(PLACE)]
    if "_metadata" not in docs.columns and _scans(docs):
        try:
            return docs.select("*", *place)
        except AnalysisException:  # files without rows' places
            pass
    copy = written(docs.toDF(*[f"_c{i}" for i in range(len(docs.columns))]), "located")
    return copy.select("*", *place).toDF(*docs.columns, FILE, PLACE)


def _scans(docs: DataFrame) -> bool:
    """Whether rows are rows of files: columns are chosen and rows are filtered, and nothing else."""
    node = docs._jdf.queryExecution().analyzed()
    while node.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        node = node.children().head()
    return node.nodeName() == "LogicalRelation"


def row_key(docs: DataFrame, *content: Column) -> Column:
    """A hash of each row's place, where rows are rows of files, so that equal rows differ; else of its content."""
    if FILE in docs.columns:
        return F.xxhash64(FILE, PLACE)
    if "_metadata" not in docs.columns and _scans(docs):
        place = ["_metadata.file_path", "_metadata.row_index"]
        try:
            docs.select(*place)
            return F.xxhash64(*place)
        except AnalysisException:
            pass
    return F.xxhash64(*content)


def place_key(file: Column, at: Column) -> list[Column]:
    """A place as three numbers, the file by two hashes of its path."""
    return [F.xxhash64(file), F.xxhash64(F.lit(1), file), at]


def at_places(source: DataFrame, places: DataFrame, how: str = "inner", most: int = PLACES) -> DataFrame:
    """Join of a located table with ``places`` (file, at, and more): broadcast where they are few, else a shuffle."""
    keys = places.select(*[c.alias(f"_p{i}") for i, c in enumerate(place_key(F.col("file"), F.col("at")))], *[c for c in places.columns if c not in ("file", "at")])
    keys = F.broadcast(keys) if places.count() <= most else keys
    here = place_key(F.col(FILE), F.col(PLACE))
    return source.join(keys, (here[0] == F.col("_p0")) & (here[1] == F.col("_p1")) & (here[2] == F.col("_p2")), how).drop("_p0", "_p1", "_p2")


#: Keys at most that are so frequent that their rows aren't shuffled, and how many rows a frequent one has at least.
HOT, HOT_ROWS = 10_000, 32


def spread(rows: DataFrame, answer: DataFrame, n: int, on: str = "key") -> DataFrame:
    """``rows`` with the ``answer`` (key, copies, more) to their column ``on``, null where there is none.  The few keys that many
    of the ``n`` rows share are broadcast, so that no task gets all rows of one."""
    answer = answer.withColumnRenamed("key", "same")
    hot = F.broadcast(answer.filter(F.col("copies") > max(HOT_ROWS, n // HOT)).drop("copies"))
    same = F.col(on) == F.col("same")
    rest = rows.join(hot.select("same"), same, "left_anti").join(answer.drop("copies"), same, "left")
    return rest.unionByName(rows.join(hot, same)).drop("same")


def missing(source: DataFrame, places: DataFrame) -> DataFrame:
    """The rows of a located table that aren't at ``places`` (file, at)."""
    return at_places(source, places.select("file", "at"), "left_anti")


def q(name: str) -> str:
    """Backtick-quote a column name, so that dots and odd characters are safe."""
    return "`" + name.replace("`", "``") + "`"


def text_bytes(df: DataFrame, text_col: str) -> tuple[int, int]:
    """Rows and UTF-8 bytes of a text column: sizes partitions, never results."""
    row = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length(F.col(q(text_col)).cast("string"))).alias("b")).first()
    return int(row["n"]), int(row["b"] or 0)


def slices(arr: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes of text each (a longer single text stands alone)."""
    if not len(arr):
        return
    offs = np.frombuffer(arr.buffers()[1], dtype=np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    lo = 0
    while lo < len(arr):
        hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), len(arr))
        yield lo, hi
        lo = hi


_libc = ctypes.CDLL(None) if sys.platform.startswith("linux") else None


def trim() -> None:
    """Give freed memory back, so that a worker that waits for its next task leaves it to the others."""
    pa.default_memory_pool().release_unused()
    if hasattr(_libc, "malloc_trim"):
        _libc.malloc_trim(0)


def map_texts(
    df: DataFrame,
    text_col: str,
    carry: Sequence[str],
    make_kernel: Callable[[], Callable[[pa.Array], list[pa.Array]]],
    fields: T.StructType,
    flush: bool = False,
    limit: int = SLICE_BYTES,
) -> DataFrame:
    """Run ``kernel`` over every text, in slices of ``limit`` bytes, and return the ``carry`` columns plus ``fields``.

    Null texts reach the kernel as empty ones.  ``make_kernel`` runs once a task.  A ``carry`` column with the name
    of a result field is left out: the operator's own column wins.
    """
    carry = [c for c in carry if c not in fields.fieldNames()]
    src = df.select(
        F.coalesce(F.col(q(text_col)).cast("string"), F.lit("")).alias("_t"),
        *[F.col(q(c)).alias(f"_c{i}") for i, c in enumerate(carry)],
    )
    out = T.StructType([T.StructField(f"_c{i}", df.schema[c].dataType) for i, c in enumerate(carry)] + [T.StructField(f"_f{i}", f.dataType) for i, f in enumerate(fields)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = make_kernel()
        for batch in batches:
            texts = plain(batch.column(0))
            for lo, hi in slices(texts, limit):
                cols = [batch.column(i).slice(lo, hi - lo) for i in range(1, batch.num_columns)]
                cols += kernel(texts.slice(lo, hi - lo))
                yield pa.RecordBatch.from_arrays(cols, names=out.fieldNames())
                del cols
            del batch, texts
            trim()

    done = src.mapInArrow(run, out)
    return done.select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(carry)], *[F.col(f"_f{i}").alias(f.name) for i, f in enumerate(fields)])


def plain(arr: pa.Array) -> pa.Array:
    """A string array with 32-bit offsets and no nulls."""
    if arr.type != pa.string():
        arr = arr.cast(pa.string())
    return arr.fill_null("") if arr.null_count else arr


def mix(x: np.ndarray) -> np.ndarray:
    """The finaliser of SplitMix64 (public domain), elementwise on uint64."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def byte_table(is_word: Callable[[int], bool]) -> np.ndarray:
    return np.array([is_word(b) for b in range(256)], dtype=bool)


#: Bytes of words between ASCII white space, and of words of letters, digits and non-ASCII characters.
SPACED = byte_table(lambda b: not (b == 0x20 or 9 <= b <= 13))
ALNUM = byte_table(lambda b: 48 <= b <= 57 or 97 <= b <= 122 or b >= 128)
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], dtype=np.uint8)

_powers: dict[str, np.ndarray] = {}


def power(n: int, base: np.uint64, key: str) -> np.ndarray:
    have = _powers.get(key)
    if have is None or len(have) < n:
        size = 1 << (n - 1).bit_length()
        step = np.full(size, base, dtype=np.uint64)
        step[0] = _ONE
        have = np.cumprod(step, dtype=np.uint64)
        if size <= 4 * SLICE_BYTES:  # a giant text's table isn't kept
            _powers[key] = have
    return have[:n]


class Words:
    """Words of each text of a null-free string array: byte ranges ``start``/``end`` in ``data``, and ``doc`` per word."""

    def __init__(self, arr: pa.Array, table: np.ndarray, lower: bool = False):
        offs = np.frombuffer(arr.buffers()[1], dtype=np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
        raw = arr.buffers()[2]
        data = np.frombuffer(raw, dtype=np.uint8)[offs[0] : offs[-1]] if raw is not None else np.zeros(0, np.uint8)
        offs = offs - offs[0]
        if lower:
            data = LOWER[data]
        self.data, self.offsets, self.n_docs = data, offs, len(arr)
        n = len(data)
        inside = table[data]
        first = np.zeros(n + 1, dtype=bool)
        first[offs[:-1]] = True  # where a text begins
        before = np.empty(n, dtype=bool)
        before[:1] = False
        before[1:] = inside[:-1]
        self.start = np.flatnonzero(inside & (~before | first[:n]))
        after = np.empty(n, dtype=bool)
        after[-1:] = False
        after[:-1] = inside[1:]
        self.end = np.flatnonzero(inside & (~after | first[1:])) + 1
        self.inside, self.first = inside, first[:n]
        self.doc = np.searchsorted(offs[1:], self.start, side="right")
        self.count = np.bincount(self.doc, minlength=self.n_docs).astype(np.int64)
        self.at = np.concatenate([[0], np.cumsum(self.count)])  # each text's first word

    def __len__(self) -> int:
        return len(self.start)

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word, from a polynomial prefix sum of the bytes."""
        n = len(self.data)
        total = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum((self.data.astype(np.uint64) + _ONE) * power(n, BASE, "p"), out=total[1:])
        h = (total[self.end] - total[self.start]) * power(n + 1, BASE_INV, "i")[self.start]
        return mix(h + (self.end - self.start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))

    def left(self) -> np.ndarray:
        """How many words of the same text stand at or after each word."""
        return self.at[self.doc + 1] - np.arange(len(self))

    def word(self, i: int) -> bytes:
        return self.data[self.start[i] : self.end[i]].tobytes()

    def phrase(self, i: int, n: int) -> bytes:
        return b" ".join(self.word(j) for j in range(i, i + n))


def multipliers(n: int, seed: int) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64) * BASE + np.uint64(seed)) | _ONE


def grams(h: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Hash of the ``n`` words from each word on; the last ``n - 1`` places hold nothing of use."""
    out = np.zeros(len(h), dtype=np.uint64)
    for j, m in enumerate(multipliers(n, seed)[: len(h)]):
        out[: len(h) - j] += h[j:] * m
    return mix(out)


def rolling(h: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Like ``grams`` at a cost that does not grow with ``n``: a polynomial over the words' hashes."""
    size = len(h)
    base = np.uint64(int(multipliers(1, seed)[0]))
    step = np.full(size + 1, base, dtype=np.uint64)
    step[0] = _ONE
    power = np.cumprod(step, dtype=np.uint64)
    step[1:] = np.uint64(pow(int(base), -1, 1 << 64))
    back = np.cumprod(step, dtype=np.uint64)
    total = np.zeros(size + 1, dtype=np.uint64)
    np.cumsum(h * power[:size], out=total[1:])
    out = np.zeros(size, dtype=np.uint64)
    if size >= n:
        out[: size - n + 1] = mix((total[n:] - total[: size - n + 1]) * back[: size - n + 1])
    return out


def sliding(x: np.ndarray, width: int, pick: np.ufunc) -> np.ndarray:
    """``pick`` (minimum or maximum) over the ``width`` places from each place on; shorter at the end."""
    out, have = x.copy(), 1
    while have < width:
        step = min(have, width - have)
        if step >= len(x):
            break
        nxt = out.copy()
        nxt[: len(x) - step] = pick(out[: len(x) - step], out[step:])
        out, have = nxt, have + step
    return out


def winnow(g: np.ndarray, left: np.ndarray, k: int, window: int) -> np.ndarray:
    """Places of k-grams that are the least of some window of ``window`` words of one text, ties included.

    ``g`` has the k-gram hash at each word and ``left`` how many words the text still has there.  Any two equal spans
    of ``window`` words select the same places, whatever stands around them.
    """
    if not len(g):
        return np.zeros(0, dtype=np.int64)
    width = window - k + 1
    whole = left >= window
    least = np.where(whole, sliding(np.where(left >= k, g, np.uint64(2**64 - 1)), width, np.minimum), np.uint64(0))
    reach = sliding(least[::-1], width, np.maximum)[::-1]  # over the windows that hold the place
    covered = sliding(whole[::-1].astype(np.uint8), width, np.maximum)[::-1].astype(bool)
    return np.flatnonzero(covered & (left >= k) & (reach == g))


def merged(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of half-open ranges that are sorted by start."""
    if not len(start):
        return start, end
    top = np.maximum.accumulate(end)
    new = np.concatenate([[True], start[1:] > top[:-1]])
    at = np.flatnonzero(new)
    return start[at], top[np.concatenate([at[1:] - 1, [len(start) - 1]])]


def lists(values: pa.Array, counts: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), values)
