"""Token-id files: texts in the order of their ids, tokenised, and stored under one canonical length-limited Huffman code.

A data set is a folder with two Parquet tables.  ``codebook`` (symbol, bits) restores the canonical code.  ``blocks`` has
rows that can each be decoded alone: ``part``/``block`` (their order), ``docs``/``counts`` (ids and numbers of tokens of
its documents, which are whole), ``n``, ``stream`` (the bits) and ``lanes`` (bit-offset checkpoints).

1. Texts are dealt to parts by ranges of ids (compressed for the shuffle), tokenised once, and cut into blocks of raw ids.
   A part is sorted outside memory and streamed, so its size costs time only; an id with more rows than a part holds is
   dealt to several parts by a hash of the text.
2. Global counts of all ids are summed; the codebook has at most as many rows as the vocabulary.
3. Blocks are encoded where they are and written; the table of raw blocks is deleted.

Tokenising splits a text where the tokenizer always splits: at white space after anything else, and at what isn't a letter
after an ASCII letter.  Distinct pieces are encoded once, by the tokenizers library, and looked up after that by 128 bits of hash.
Strings of added tokens, such as the end of text's, are tokens of their own, as the library has it by default.

Defined results: null and empty texts have only the end id; rows with equal ids stand in order of a hash of their text;
null ids come first; an empty table gives an empty data set; other columns are not returned.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator, Sequence
from itertools import chain

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import BASE, BASE_INV, byte_table, mix, plain, power, q, shared_dir, slices
from .huffman import LIMIT, Decoder, canonical, code_lengths, encode

END = 0
BLOCK_TOKENS = 1 << 16
PART_BYTES = 12 << 20
#: Parts at most, for the driver's list of their bounds: from 1.2 TB on parts grow beyond ``PART_BYTES``.
MOST_PARTS = 100_000
ROOM = 1 << 20

RAW = "part int, block int, docs array<long>, counts array<int>, n int, ids binary"
STORED = "part int, block int, docs array<long>, counts array<int>, n int, stream binary, lanes array<long>"

#: So many pieces are given to the tokenizer on end.
_JOIN = 16
_SPACE = byte_table(lambda b: b == 32 or 9 <= b <= 13)
_LETTER = byte_table(lambda b: 65 <= b <= 90 or 97 <= b <= 122)
_OTHER = byte_table(lambda b: b < 128 and not (65 <= b <= 90 or 97 <= b <= 122))
_SECOND = np.uint64(0xC2B2AE3D27D4EB4F)
_SECOND_INV = np.uint64(pow(0xC2B2AE3D27D4EB4F, -1, 1 << 64))


def wide_space_ends(data: np.ndarray) -> np.ndarray:
    """Places of the last bytes of white space characters outside ASCII (fixed by Unicode's White_Space property)."""
    out = []
    two = np.flatnonzero(data[:-1] == 0xC2)
    out.append(two[np.isin(data[two + 1], (0x85, 0xA0))] + 1)
    if len(data) > 2:
        for lead, mid, last in ((0xE1, 0x9A, (0x80,)), (0xE2, 0x80, (*range(0x80, 0x8B), 0xA8, 0xA9, 0xAF)), (0xE2, 0x81, (0x9F,)), (0xE3, 0x80, (0x80,))):
            at = np.flatnonzero(data[:-2] == lead)
            out.append(at[(data[at + 1] == mid) & np.isin(data[at + 2], last)] + 2)
    return np.concatenate(out)


def piece_starts(data: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Where pieces begin that the tokenizer never joins: at each text's first byte, at white space after anything else,
    and at what isn't a letter after an ASCII letter.  ``first``: where texts begin."""
    space = _SPACE[data]
    gap = space.copy()
    if len(data) > 1 and data.max() >= 0xC2:
        gap[wide_space_ends(data)] = True
    cut = np.zeros(len(data), dtype=bool)
    cut[1:] = (space[1:] & ~gap[:-1]) | (_OTHER[data[1:]] & _LETTER[data[:-1]])
    cut[first] = True
    return np.flatnonzero(cut)


class Memory:
    """A hash table of pieces by two 64-bit hashes, in arrays with open addressing; it takes ``room`` pieces."""

    def __init__(self, room: int):
        self.mask = np.uint64((1 << (2 * room - 1).bit_length()) - 1)
        self.room, self.size = room, 0
        self.keys = np.zeros((int(self.mask) + 1, 2), dtype=np.uint64)
        self.index = np.full(int(self.mask) + 1, -1, dtype=np.int32)

    def find(self, h: np.ndarray, g: np.ndarray) -> np.ndarray:
        """Each piece's number, or -1."""
        out = np.full(len(h), -1, dtype=np.int32)
        open_ = np.arange(len(h))
        slot = h & self.mask
        while len(open_):
            at = slot.astype(np.int64)
            number = self.index[at]
            keys = self.keys[at]
            hit = (number >= 0) & (keys[:, 0] == h[open_]) & (keys[:, 1] == g[open_])
            out[open_[hit]] = number[hit]
            more = (number >= 0) & ~hit
            open_, slot = open_[more], (slot[more] + np.uint64(1)) & self.mask
        return out

    def add(self, h: np.ndarray, g: np.ndarray, number: np.ndarray) -> None:
        """New, distinct pieces."""
        slot = h & self.mask
        left = np.arange(len(h))
        while len(left):
            at = slot[left].astype(np.int64)
            _, winner = np.unique(at, return_index=True)
            free = winner[self.index[at[winner]] < 0]
            self.index[at[free]] = number[left[free]]
            self.keys[at[free], 0], self.keys[at[free], 1] = h[left[free]], g[left[free]]
            lost = np.ones(len(left), dtype=bool)
            lost[free] = False
            left = left[lost]
            slot[left] = (slot[left] + np.uint64(1)) & self.mask
        self.size += len(h)


class Tokens:
    """Ids of texts by one tokenizer file, with a memory of at most ``room`` pieces.

    A full memory is kept as it is; what is new then is learnt for the texts at hand only.
    """

    def __init__(self, path: str, room: int = ROOM):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        added = self.tokenizer.get_added_tokens_decoder()
        if any(t.lstrip or t.rstrip or t.single_word or t.normalized for t in added.values()):
            raise ValueError("added tokens must stand for their strings as they are")
        self.added = {t.content.encode(): number for number, t in added.items()}
        # the first in the text, and of those that begin there the longest
        self.cut = re.compile(b"(" + b"|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + b")") if added else None
        self.memory = Memory(room)
        self.flat = np.zeros(1 << 16, dtype=np.uint16)
        self.at = np.zeros(1 << 14, dtype=np.int64)
        self.fill = self.count = 0
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.width = np.zeros(max(vocabulary.values()) + 1, dtype=np.int64)
        for token, number in vocabulary.items():  # byte-level tokens have a character a byte
            self.width[number] = len(token)

    def _together(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces that each begin with a space and end with none, many at a time, and how many each has.

        The tokenizer splits between them; the tokens' widths in bytes tell where.
        """
        got = self.tokenizer.encode_batch_fast(["".join(pieces[lo : lo + _JOIN]) for lo in range(0, len(pieces), _JOIN)], add_special_tokens=False)
        ids = np.fromiter(chain.from_iterable(e.ids for e in got), dtype=np.int64)
        width = np.fromiter((len(p) if p.isascii() else len(p.encode()) for p in pieces), dtype=np.int64, count=len(pieces))
        return ids, np.diff(np.searchsorted(np.cumsum(self.width[ids]), np.cumsum(width), side="left") + 1, prepend=0)

    def _apart(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = [e.ids for e in self.tokenizer.encode_batch_fast(pieces, add_special_tokens=False)]
        n = np.fromiter(map(len, ids), dtype=np.int64, count=len(ids))
        return np.fromiter(chain.from_iterable(ids), dtype=np.int64, count=int(n.sum())), n

    def _learn(self, pieces: list[str]) -> None:
        """Append the ids of the pieces, in order."""
        easy = np.array([p[0] == " " and len(p) > 1 and not p[1].isspace() and not p[-1].isspace() for p in pieces], dtype=bool)
        n = np.zeros(len(pieces), dtype=np.int64)
        got = []
        for group, encode in ((easy, self._together), (~easy, self._apart)):
            at = np.flatnonzero(group)
            ids, size = encode([pieces[i] for i in at.tolist()]) if len(at) else (np.zeros(0, np.int64), np.zeros(0, np.int64))
            n[at] = size
            got.append((at, ids, size))
        while self.count + len(pieces) + 1 > len(self.at):
            self.at = np.concatenate([self.at, np.zeros_like(self.at)])
        total = int(n.sum())
        while self.fill + total > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        ends = self.fill + np.cumsum(n)
        self.at[self.count + 1 : self.count + 1 + len(pieces)] = ends
        for at, ids, size in got:
            if len(ids):
                start = ends[at] - size
                before = np.cumsum(size) - size
                self.flat[np.arange(len(ids)) + np.repeat(start - before, size)] = ids
        self.fill += total
        self.count += len(pieces)

    def encode(self, texts: Sequence[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts on end, and how many each has."""
        if self.cut is None or not any(self.cut.search(t) for t in texts):
            return self._ordinary(texts)
        cut = [self.cut.split(t) for t in texts]  # ordinary text at even places, added tokens at odd ones
        flat, n = self._ordinary([s for parts in cut for s in parts[::2]])
        stretch = iter(np.split(flat, np.cumsum(n)[:-1]))
        out = [[next(stretch) if i % 2 == 0 else np.array([self.added[s]], dtype=np.uint16) for i, s in enumerate(parts)] for parts in cut]
        return np.concatenate([s for parts in out for s in parts]), np.array([sum(map(len, parts)) for parts in out], dtype=np.int64)

    def _ordinary(self, texts: Sequence[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The same for texts without added tokens."""
        size = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
        blob = b"".join(texts)
        data = np.frombuffer(blob, dtype=np.uint8)
        if not len(data):
            return np.zeros(0, np.uint16), np.zeros(len(texts), np.int64)
        ends = np.cumsum(size)
        start = piece_starts(data, (ends - size)[size > 0])
        stop = np.append(start[1:], len(data))
        wide = data.astype(np.uint64) + np.uint64(1)
        keys = []
        for base, back, name in ((BASE, BASE_INV, ""), (_SECOND, _SECOND_INV, "2")):
            total = np.zeros(len(data) + 1, dtype=np.uint64)
            np.cumsum(wide * power(len(data), base, "p" + name), out=total[1:])
            keys.append(mix((total[stop] - total[start]) * power(len(data) + 1, back, "i" + name)[start] + (stop - start).astype(np.uint64)))
        h, g = keys
        number = self.memory.find(h, g)
        new = np.flatnonzero(number < 0)
        before = (self.count, self.fill)
        keep = True
        if len(new):
            order = np.lexsort((g[new], h[new]))
            a, b = h[new][order], g[new][order]
            first_of = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
            back_to = np.empty(len(new), dtype=np.int64)
            back_to[order] = np.cumsum(first_of) - 1
            at = new[order[first_of]]
            pieces = [blob[a:b].decode() for a, b in zip(start[at].tolist(), stop[at].tolist(), strict=True)]
            keep = self.memory.size + len(at) <= self.memory.room
            fresh = np.arange(self.count, self.count + len(at), dtype=np.int32)
            self._learn(pieces)
            if keep:
                self.memory.add(h[at], g[at], fresh)
            number[new] = fresh[back_to]
        first = self.at[number]
        n = self.at[number + 1] - first
        total = np.concatenate([[0], np.cumsum(n)])
        out = self.flat[np.arange(total[-1]) + np.repeat(first - total[:-1], n)]
        if not keep:
            self.count, self.fill = before
        edge = total[np.searchsorted(start, np.concatenate([[0], ends]), side="left")]
        return out, np.diff(edge)


_held: dict[tuple[str, int], Tokens] = {}


def tokens_of(path: str, room: int = ROOM) -> Tokens:
    """This Python worker's tokens: what it learnt in earlier tasks stays."""
    if (path, room) not in _held:
        _held[path, room] = Tokens(path, room)
    return _held[path, room]


def release() -> None:
    """Give back what this worker's tokens hold, when their work is over."""
    _held.clear()


def _raw_blocks(docs: DataFrame, id_col: str, text_col: str, tokenizer: str, block_tokens: int, part_bytes: int) -> DataFrame:
    text = F.coalesce(F.col(q(text_col)).cast("string"), F.lit(""))
    rows = docs.select(F.col(q(id_col)).cast("long").alias("id"), text.alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = min(MOST_PARTS, max(1, -(-size // part_bytes)))
    quantiles = rows.agg(F.percentile_approx(F.coalesce("id", F.lit(-(2**63)).cast("long")), [i / parts for i in range(1, parts)] or [0.5], 20 * parts)).first()[0]
    bounds = np.sort(np.array(quantiles if quantiles and parts > 1 else [], dtype=np.int64))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            texts = plain(batch.column(2))
            for lo, hi in slices(texts):
                ids = batch.column(0).slice(lo, hi - lo)
                known = ids.fill_null(-(2**63)).to_numpy(zero_copy_only=False)
                h = batch.column(1).slice(lo, hi - lo).to_numpy()
                part = np.searchsorted(bounds, known, side="left")
                # an id that is several bounds has as many parts, by ranges of the hash
                more = np.maximum(np.searchsorted(bounds, known, side="right") - part, 1)
                part = part + np.minimum(((h / 2.0**64 + 0.5) * more).astype(np.int64), more - 1)
                packed = pa.array([squeeze(t.as_buffer()) for t in texts.slice(lo, hi - lo).cast(pa.binary())], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), ids, batch.column(1).slice(lo, hi - lo), packed], names=["part", "id", "h", "z"])

    packed = rows.select("id", F.xxhash64("text").alias("h"), "text").mapInArrow(pack, "part int, id long, h long, z binary")
    ordered = packed.repartitionById(len(bounds) + 1, F.col("part")).sortWithinPartitions("id", "h").select("part", "id", "z")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = tokens_of(tokenizer)
        unpack = zstandard.ZstdDecompressor().decompress
        number, part = 0, None
        docs_in: list[int] = []
        counts: list[int] = []
        held: list[np.ndarray] = []
        size = 0
        end = np.array([END], dtype=np.uint16)

        def block() -> pa.RecordBatch:
            nonlocal number, docs_in, counts, held, size
            row = [[part], [number], [docs_in], [counts], [size], [np.concatenate(held).astype("<u2").tobytes()]]
            number, docs_in, counts, held, size = number + 1, [], [], [], 0
            kinds = (pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.int32(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(row, kinds, strict=True)], names=["part", "block", "docs", "counts", "n", "ids"])

        def texts(batch: pa.RecordBatch) -> Iterator[tuple[list, list[bytes]]]:
            ids, some, chars = [], [], 0
            for i, z in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                t = unpack(z)
                ids.append(i)
                some.append(t)
                chars += len(t)
                if chars > 1 << 19:
                    yield ids, some
                    ids, some, chars = [], [], 0
            if ids:
                yield ids, some

        for batch in batches:
            if batch.num_rows:
                part = batch.column(0)[0].as_py()
            for ids, some in texts(batch):
                flat, n = tokens.encode(some)
                at = 0
                for i, m in zip(ids, n.tolist(), strict=True):
                    docs_in.append(i)
                    counts.append(m + 1)
                    held += [flat[at : at + m], end]
                    at += m
                    size += m + 1
                    if size >= block_tokens:
                        yield block()
        if size:
            yield block()

    return ordered.mapInArrow(run, RAW)


def id_counts(blocks: DataFrame) -> dict[int, int]:
    """How often each id stands in all blocks; at most as many as the vocabulary has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        total = np.zeros(1 << 16, dtype=np.int64)
        for batch in batches:
            for ids in batch.column(0).to_pylist():
                total += np.bincount(np.frombuffer(ids, dtype="<u2"), minlength=1 << 16)
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(total[used], pa.int64())], names=["id", "n"])

    rows = blocks.select("ids").mapInArrow(run, "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    return {r["id"]: r["n"] for r in rows}


def write_tokens(docs: DataFrame, path: str, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, block_tokens: int = BLOCK_TOKENS, part_bytes: int = PART_BYTES) -> None:
    """Write the data set to ``path``; ``tokenizer`` is the path of a byte-level tokenizer file with at most 65,536 ids."""
    spark = docs.sparkSession
    temp = f"{shared_dir(spark)}/raw"
    _raw_blocks(docs, id_col, text_col, tokenizer, block_tokens, part_bytes).write.option("compression", "zstd").parquet(temp)
    raw = spark.read.schema(RAW).parquet(temp)
    counts = id_counts(raw)
    dense = np.zeros(max(counts, default=0) + 1, dtype=np.int64)
    dense[list(counts)] = list(counts.values())
    lengths = code_lengths(dense, limit)
    used = np.flatnonzero(lengths)
    spark.createDataFrame([(int(s), int(lengths[s])) for s in used], "symbol int, bits int").coalesce(1).write.parquet(f"{path}/codebook")
    shared = spark.sparkContext.broadcast(lengths)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        bits = shared.value
        codes = canonical(bits)
        for batch in batches:
            for r in range(batch.num_rows):
                stream, lanes = encode(np.frombuffer(batch.column(5)[r].as_py(), dtype="<u2"), bits, codes)
                yield pa.RecordBatch.from_arrays([*[batch.column(i).slice(r, 1) for i in range(5)], pa.array([stream], pa.binary()), pa.array([lanes.astype(np.int64)], pa.list_(pa.int64()))], names=["part", "block", "docs", "counts", "n", "stream", "lanes"])

    raw.mapInArrow(run, STORED).write.option("compression", "none").parquet(f"{path}/blocks")
    jvm = spark._jvm.org.apache.hadoop.fs
    jvm.Path(temp).getFileSystem(spark._jsc.hadoopConfiguration()).delete(jvm.Path(temp), True)


def read_blocks(spark: SparkSession, path: str) -> DataFrame:
    """(part, block, docs, counts, n, ids): the decoded blocks; ids are 16-bit little-endian."""
    book = spark.read.schema("symbol int, bits int").parquet(f"{path}/codebook").collect()
    lengths = np.zeros(max((r["symbol"] for r in book), default=0) + 1, dtype=np.uint8)
    for r in book:
        lengths[r["symbol"]] = r["bits"]
    shared = spark.sparkContext.broadcast(lengths)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        decoder = Decoder(shared.value)
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                some = batch.slice(lo, 64)
                got = decoder.decode(some.column(5).to_pylist(), [np.array(x, dtype=np.int64) for x in some.column(6).to_pylist()], some.column(4).to_pylist())
                yield pa.RecordBatch.from_arrays([*[some.column(i) for i in range(5)], pa.array([x.astype("<u2").tobytes() for x in got], pa.binary())], names=["part", "block", "docs", "counts", "n", "ids"])

    return spark.read.schema(STORED).parquet(f"{path}/blocks").mapInArrow(run, RAW)


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """(id, start, n_tokens, ids_crc32) of every document, from the files; start counts the ids of all documents before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, number, docs, counts, ids in zip(*[batch.column(i).to_pylist() for i in (0, 1, 2, 3, 5)], strict=True):
                view = memoryview(np.frombuffer(ids, dtype="<u2").astype("<u4").tobytes())
                at = np.concatenate([[0], np.cumsum(counts)]).astype(np.int64)
                crc = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
                n = len(docs)
                columns = [pa.array(np.full(n, part), pa.int32()), pa.array(np.full(n, number), pa.int32()), pa.array(docs, pa.int64()), pa.array(at[:-1]), pa.array(counts, pa.int64()), pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["part", "block", "id", "at", "n", "crc"])

    found = read_blocks(spark, path).mapInArrow(run, "part int, block int, id long, at long, n long, crc long")
    blocks = spark.read.schema(STORED).parquet(f"{path}/blocks").select("part", "block", "n")
    parts = blocks.groupBy("part").agg(F.sum("n").alias("total"))  # one row a part, of some ten megabytes of text each
    before = parts.select("part", (F.sum("total").over(Window.orderBy("part")) - F.col("total")).alias("before"))
    inside = F.sum("n").over(Window.partitionBy("part").orderBy("block")) - F.col("n")
    placed = blocks.withColumn("inside", inside).join(before, "part").select("part", "block", (F.col("before") + F.col("inside")).alias("offset"))
    return found.join(placed, ["part", "block"]).select("id", (F.col("offset") + F.col("at")).alias("start"), F.col("n").alias("n_tokens"), F.col("crc").alias("ids_crc32"))


def default_tokenizer() -> str:
    from lofspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op10_tokens(spark, sf_dir: str) -> DataFrame:
    """Every document's place, size and checksum, read back from the files that its ids were written to."""
    path = f"{shared_dir(spark)}/tokens"
    write_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), path, default_tokenizer())
    return read_documents(spark, path).withColumnRenamed("id", "doc_id")
