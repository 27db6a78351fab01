"""Variable-capacity best-fit packing of token sequences.

Documents are tokenised, each with an end token.  What is longer than the largest capacity is cut into full pieces and a
rest.  Pieces are packed by falling length, each into the open bin that it fills best.  If none has room a bin is opened,
of the permitted size that is the least cost: for each size the bin's contents are foreseen, the largest pieces left that
still fit, and what it would cost a token after downsizing is compared.  In the end every bin is downsized to the least size
that holds its contents.  The same is done with one size, or the least that holds the piece, for every bin that is opened,
and the cheapest way of all is kept.

A sequence comes out with its ids and, for each of its pieces, the document, the piece's number and place in it, and its place
in the sequence; so segment boundaries can be masked and every document restored.

Tokens go from the tokenizer straight into the shuffle that deals rows to shards by a hash; they are on disk once.  Bytes of
text tell the number of shards, and a shard packs at most ``SHARD_TOKENS`` tokens at a time whatever it gets, so memory is
bounded whatever the keys and texts are; each batch leaves at most a few bins that are not full.

Defined results: null and empty texts have only the end token; repeated rows are packed each; a null id is kept; an empty
table gives no rows; other columns are not returned.  Every token of every text is in exactly one piece.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lists, plain, q, slices, text_bytes, trim
from .tokens import END, default_tokenizer, release, tokens_of

CAPACITIES = (1024, 2048, 4096, 8192)
OVERHEAD = 64.0
SHARD_TOKENS = 4 << 20
#: Bytes of text that count as a token in the number of shards.
TOKEN_BYTES = 2
#: Pieces that a worker remembers, so that it leaves room for what ran before it.
ROOM = 1 << 18

SEQUENCES = "bin_id long, capacity int, used int, doc_ids array<long>, pieces array<int>, starts array<long>, offsets array<int>, lengths array<int>, ids array<int>"


def cost(capacity: int) -> float:
    """Of a bin: its length and a fixed part."""
    return capacity + OVERHEAD


def _fits(size: int, fits: Sequence[int]) -> int:
    return next(c for c in fits if c >= size)


def least_cost(size: int, left: Counter, mask: int, fits: Sequence[int]) -> int:
    """The size to open for a piece: the cheapest a token if it is filled with the largest pieces left.

    ``mask`` has a bit for each size that is left.
    """
    best, chosen = float("inf"), fits[-1]
    for capacity in fits:
        if capacity < size:
            continue
        room, most = capacity - size, capacity - size
        while most > 0 and (below := mask & ((1 << (most + 1)) - 1)):
            t = below.bit_length() - 1
            room -= t * min(left[t], room // t)
            most = min(room, t - 1)
        used = capacity - room
        price = cost(_fits(used, fits)) / used
        if price < best - 1e-12:
            best, chosen = price, capacity
    return chosen


def best_fit(sizes: Sequence[int], capacities: Sequence[int], opening: int | str | None) -> tuple[list[int], list[int]]:
    """Bin of each size (given in falling order) and what each bin holds; bins are opened at ``opening`` or, if that is
    None or too small, at the least capacity that holds the piece, or by ``least_cost``."""
    fits = sorted(capacities)
    room: dict[int, list[int]] = {}
    mask = 0  # which rooms some bin has
    bins: list[int] = []
    chosen: list[int] = []
    left, waiting = Counter(sizes), 0
    for size in left:
        waiting |= 1 << size
    for size in sizes:
        left[size] -= 1
        if not left[size]:
            waiting &= ~(1 << size)
        above = mask >> size
        if above:
            r = size + (above & -above).bit_length() - 1
            b = room[r].pop()
            if not room[r]:
                mask &= ~(1 << r)
        else:
            if opening == "cost":
                capacity = least_cost(size, left, waiting, fits)
            else:
                capacity = opening if opening is not None and opening >= size else _fits(size, fits)
            b, r = len(bins), capacity
            bins.append(0)
        bins[b] += size
        chosen.append(b)
        if r > size:
            room.setdefault(r - size, []).append(b)
            mask |= 1 << (r - size)
    return chosen, bins


def pack(sizes: Sequence[int], capacities: Sequence[int]) -> tuple[list[int], list[int]]:
    """The cheapest packing over all ways of opening: each size's bin, and each bin's final capacity."""
    fits = np.array(sorted(capacities))
    best: tuple[float, list[int], list[int]] | None = None
    for opening in ["cost", *sorted(capacities, reverse=True), None]:
        chosen, held = best_fit(sizes, capacities, opening)
        final = fits[np.searchsorted(fits, held)]
        total = float(sum(cost(int(c)) * n for c, n in zip(*np.unique(final, return_counts=True), strict=True)))
        if best is None or total < best[0]:
            best = (total, chosen, final.tolist())
    return (best[1], best[2]) if best else ([], [])


def tokenised(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n, ids): each text's tokens with the end token, as 16-bit little-endian numbers; a narrow pass."""
    rows = docs.select(F.col(q(id_col)).cast("long").alias("id"), F.col(q(text_col)).cast("string").alias("text"))
    end = np.array([END], dtype=np.uint16)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = tokens_of(tokenizer, ROOM)
        for batch in batches:
            texts = plain(batch.column(1))
            for lo, hi in slices(texts, 1 << 19):
                flat, n = tokens.encode([t.as_buffer().to_pybytes() for t in texts.slice(lo, hi - lo).cast(pa.binary())])
                ids = [np.concatenate([x, end]).astype("<u2").tobytes() for x in np.split(flat, np.cumsum(n)[:-1])]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(n + 1), pa.array(ids, pa.binary())], names=["id", "n", "ids"])
            del batch, texts
            trim()

    return rows.mapInArrow(run, "id long, n long, ids binary")


def _sequences(shard: int, base: int, known: np.ndarray, doc: np.ndarray, lengths: np.ndarray, flat: np.ndarray, capacities: Sequence[int]) -> tuple[pa.RecordBatch, int]:
    """The packed bins of a batch of documents, whose tokens stand on end in ``flat``, and their number."""
    largest = max(capacities)
    parts = -(-lengths // largest)
    of = np.repeat(np.arange(len(lengths)), parts)
    number = np.arange(len(of)) - np.repeat(np.cumsum(parts) - parts, parts)
    start = number * largest
    size = np.minimum(lengths[of] - start, largest)
    order = np.argsort(-size, kind="stable")
    chosen, final = pack(size[order].tolist(), capacities)
    by = np.argsort(np.array(chosen), kind="stable")
    piece, bins = order[by], np.array(chosen)[by]  # pieces in the order of bins, and of filling within one
    n, final = np.bincount(bins, minlength=len(final)), np.array(final)
    held = size[piece]
    before = np.cumsum(held) - held
    first = np.cumsum(n) - n
    place = before - np.repeat(before[first], n)
    source = (np.cumsum(lengths) - lengths)[of[piece]] + start[piece]
    ids = np.concatenate([flat[a : a + m] for a, m in zip(source.tolist(), held.tolist(), strict=True)]).astype(np.int32)
    used = np.add.reduceat(held, first)
    columns = [
        pa.array((np.int64(shard) << 32) + base + np.arange(len(final))),
        pa.array(final, pa.int32()),
        pa.array(used, pa.int32()),
        lists(pa.array(doc[of[piece]], mask=~known[of[piece]]), n),
        lists(pa.array(number[piece], pa.int32()), n),
        lists(pa.array(start[piece]), n),
        lists(pa.array(place, pa.int32()), n),
        lists(pa.array(held, pa.int32()), n),
        lists(pa.array(ids), used),
    ]
    return pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in SEQUENCES.split(", ")]), len(final)


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacities: Sequence[int] = CAPACITIES, shard_tokens: int = SHARD_TOKENS, tokenizer: str | None = None) -> DataFrame:
    """A row a sequence: ``bin_id``, ``capacity``, tokens ``used``, its ``ids``, and of its pieces, in order, ``doc_ids``, ``pieces``
    (number in the document), ``starts`` (place in the document), ``offsets`` (place in the sequence) and ``lengths``."""
    n, size = text_bytes(docs, text_col)
    shards = max(1, -(-(n + size // TOKEN_BYTES) // shard_tokens))
    dealt = tokenised(docs, tokenizer or default_tokenizer(), id_col, text_col)
    dealt = dealt.repartition(shards, F.xxhash64("id", "ids")).sortWithinPartitions("id", "n", "ids").withColumn("shard", F.spark_partition_id())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []
        count = base = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            shard = batch.column("shard")[0].as_py()
            known = batch.column("id").is_valid().to_numpy(zero_copy_only=False)
            ids, n = batch.column("id").fill_null(0).to_numpy(), batch.column("n").to_numpy()
            tokens = batch.column("ids").to_pylist()
            lo = size = 0
            for i, m in enumerate(n.tolist()):
                size += m
                if count + size >= shard_tokens or i == len(n) - 1:
                    held.append((known[lo : i + 1], ids[lo : i + 1], n[lo : i + 1], np.frombuffer(b"".join(tokens[lo : i + 1]), dtype="<u2")))
                    count, lo, size = count + size, i + 1, 0
                    if count >= shard_tokens:
                        out, made = _sequences(shard, base, *[np.concatenate(x) for x in zip(*held, strict=True)], capacities)
                        held, count, base = [], 0, base + made
                        yield out
                        del out
                        trim()
        if held:
            yield _sequences(shard, base, *[np.concatenate(x) for x in zip(*held, strict=True)], capacities)[0]

    return dealt.mapInArrow(run, SEQUENCES)


def op9_packing(spark, sf_dir: str) -> DataFrame:
    """All documents as packed sequences."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
