"""SimHash near-duplicates: fingerprints, their links within a Hamming radius, and groups.

Candidate search is a generalised pigeonhole.  The 64 bits are dealt into partitions, correlated bits together; the
radius is shared out among the partitions as unequal thresholds whose sum guarantees that any pair in reach agrees
within some partition's threshold.  Partitions and thresholds come from a dynamic programme over estimated
candidate counts, so a larger table gets fewer, wider partitions with some thresholds above zero.  Every candidate is verified.

Equal fingerprints are one node.  A bucket of any size is cut into blocks and each pair of blocks is one unit of work; a
unit emits a spanning forest of its links, never all pairs, so large groups stay linear in rows.  Nothing but bit
counts (64 x 64 sums) reaches the driver.

Defined results: a null or empty text has fingerprint 0 and is linked like any other; repeated rows are each
answered; a null id is answered but names no group (its group's least other id does, null if it has none);
fewer words than a shingle make one shingle; empty tables give empty results; input columns
other than id and text are not returned.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACED, Words, map_texts, mix, q, spread, written
from .components import connected_components

BITS = 64
BLOCK = 4096
#: Cost of a shuffled probe row in units of one verified candidate pair.
ROW_COST = 300.0

_LANES = ((np.arange(256, dtype=np.uint64)[:, None] >> np.arange(8, dtype=np.uint64)[None, :]) & np.uint64(1)) << (np.arange(8, dtype=np.uint64) * np.uint64(8))[None, :]
_LANES = np.bitwise_or.reduce(_LANES, axis=1)
_BYTE_ONES = np.array([bin(i).count("1") for i in range(256)], dtype=np.uint8)


def fingerprints_of(arr: pa.Array, shingle: int = 3, seed: int = 42) -> np.ndarray:
    """The unsigned 64-bit SimHash of each text of a null-free string array."""
    words = Words(arr, SPACED, lower=True)
    if not len(words):
        return np.zeros(words.n_docs, dtype=np.uint64)
    after = np.concatenate([[False], words.inside[:-1]]) & ~words.inside & ~words.first  # one space a word
    keep = words.inside | after
    place = np.cumsum(keep)
    text = np.where(words.inside, words.data, np.uint8(32))[keep].tobytes()
    start, end = place[words.start] - 1, place[words.end - 1]
    n = np.where(words.count == 0, 0, np.maximum(words.count - shingle + 1, 1))  # shingles of each text
    at = np.concatenate([[0], np.cumsum(n)])
    doc = np.repeat(np.arange(words.n_docs), n)
    first = np.arange(at[-1]) - at[doc] + words.at[doc]
    last = np.minimum(first + shingle - 1, words.at[doc + 1] - 1)
    view, digest = memoryview(text), xxhash.xxh64_intdigest
    h = np.fromiter((digest(view[s:e], seed) for s, e in zip(start[first].tolist(), end[last].tolist(), strict=True)), dtype=np.uint64, count=int(at[-1]))
    return majority(h, n)


def majority(h: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The bits that over half of each run of ``n`` hashes have, 0 for an empty run; the runs stand on end in ``h``."""
    out, at = np.zeros(len(n), dtype=np.uint64), np.concatenate([[0], np.cumsum(n)])
    full = np.flatnonzero(n)
    if not len(full):
        return out
    # pieces of at most 255 hashes of one run, summed in eight lanes of a byte each
    runs = -(-n // 255)
    run_at = np.concatenate([[0], np.cumsum(runs)])
    run_doc = np.repeat(np.arange(len(n)), runs)
    run_start = at[run_doc] + 255 * (np.arange(run_at[-1]) - run_at[run_doc])
    octets = h.view(np.uint8).reshape(-1, 8)
    for byte in range(8):
        sums = np.add.reduceat(_LANES[octets[:, byte]], run_start).view(np.uint8).reshape(-1, 8).astype(np.int64)
        ones = np.add.reduceat(sums, run_at[full], axis=0)
        bits = (2 * ones > n[full][:, None]).astype(np.uint64)
        out[full] |= (bits << (np.arange(8, dtype=np.uint64) + np.uint64(8 * byte))[None, :]).sum(axis=1, dtype=np.uint64)
    return out


def simhash(docs: DataFrame, text_col: str = "text", carry: Sequence[str] = ("doc_id",), shingle: int = 3) -> DataFrame:
    """The ``carry`` columns of every row with ``fp``, the fingerprint as a signed long."""

    def make_kernel():
        return lambda arr: [pa.array(fingerprints_of(arr, shingle).view(np.int64), pa.int64())]

    return map_texts(docs, text_col, carry, make_kernel, T.StructType([T.StructField("fp", T.LongType())]))


def bit_counts(fps: DataFrame) -> tuple[int, np.ndarray]:
    """Rows, and how often each two bits are both set, over all fingerprints."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros((BITS, BITS)), 0
        for batch in batches:
            x = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint8).reshape(-1, 8)
            for lo in range(0, len(x), 4096):
                bits = np.unpackbits(x[lo : lo + 4096], axis=1, bitorder="little").astype(np.float32)
                total += bits.T @ bits
            n += len(x)
        if n:
            ij = np.arange(BITS * BITS)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(ij, -1), pa.int32()), pa.array(np.append(total.ravel(), n).astype(np.int64), pa.int64())], names=["ij", "n"])

    rows = fps.select("fp").mapInArrow(run, "ij int, n long").groupBy("ij").agg(F.sum("n").alias("n")).collect()
    counts, n = np.zeros(BITS * BITS), 0
    for r in rows:
        if r["ij"] < 0:
            n = r["n"]
        else:
            counts[r["ij"]] = r["n"]
    return n, counts.reshape(BITS, BITS)


def partitions(counts: np.ndarray, n: int, m: int) -> list[list[int]]:
    """Deal the bits into ``m`` groups of near-equal width, each grown greedily from the bits most correlated with it."""
    p = np.diag(counts) / max(n, 1)
    cov = counts / max(n, 1) - np.outer(p, p)
    sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
    corr = np.abs(cov / np.outer(sd, sd))
    free, groups = set(range(BITS)), []
    for g in range(m):
        width = len(free) // (m - g)
        seed = max(sorted(free), key=lambda b: float(sum(corr[b, c] for c in free if c != b)))
        group = [seed]
        free.remove(seed)
        while len(group) < width:
            nxt = max(sorted(free), key=lambda b: float(sum(corr[b, c] for c in group)))
            group.append(nxt)
            free.remove(nxt)
        groups.append(sorted(group))
    return groups


def meetings(width: int, t: int, apart: int) -> int:
    """In how many buckets two values of ``width`` bits meet that differ in ``apart`` bits, if both are spread to distance ``t``."""
    return sum(math.comb(apart, i) * math.comb(width - apart, j) for i in range(apart + 1) for j in range(width - apart + 1) if i + j <= t and apart - i + j <= t)


def expected_pairs(counts: np.ndarray, n: int, group: Sequence[int], t: int) -> float:
    """Candidate pairs that the probes emit, as often as they meet: values up to 2 t apart, taking the bits' differences as
    independent."""
    p = np.diag(counts)[list(group)] / max(n, 1)
    most = min(2 * t, len(group))
    dist = np.zeros(most + 2)
    dist[0] = 1.0
    for d in 2 * p * (1 - p):
        dist[1:] = dist[1:] * (1 - d) + dist[:-1] * d
        dist[0] *= 1 - d
    return n * n / 2 * float(sum(dist[apart] * meetings(len(group), t, apart) for apart in range(most + 1)))


def allocate(counts: np.ndarray, n: int, radius: int, most: int = 8) -> list[tuple[list[int], int]]:
    """Partitions with thresholds of the least estimated cost; partitions that need no probe are left out.

    A threshold t spends t + 1 units; radius + 1 units in all leave no way to exceed every threshold.
    """
    best: tuple[float, list[tuple[list[int], int]]] = (math.inf, [])
    for m in range(1, most + 1):
        groups = partitions(counts, n, m)
        cost = {(g, 0): 0.0 for g in range(m)}
        for g, group in enumerate(groups):
            for units in range(1, radius + 2):
                variants = sum(math.comb(len(group), j) for j in range(units))
                cost[g, units] = expected_pairs(counts, n, group, units - 1) + ROW_COST * n * variants
        table: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
        for g in range(m):
            step: dict[int, tuple[float, list[int]]] = {}
            for spent, (c, chosen) in table.items():
                for units in range(radius + 2 - spent):
                    now = (c + cost[g, units], [*chosen, units])
                    if spent + units not in step or now[0] < step[spent + units][0]:
                        step[spent + units] = now
            table = step
        c, chosen = table.get(radius + 1, (math.inf, []))
        if c < best[0]:
            best = (c, [(group, units - 1) for group, units in zip(groups, chosen, strict=True) if units])
    return best[1]


def variants(width: int, t: int) -> list[int]:
    """Masks of at most ``t`` of the low ``width`` bits."""
    masks = [0]
    frontier = [(0, 0)]
    for _ in range(t):
        frontier = [(m | 1 << b, b + 1) for m, lo in frontier for b in range(lo, width)]
        masks += [m for m, _ in frontier]
    return masks


def probes(fps: DataFrame, plan: Sequence[tuple[list[int], int]]) -> DataFrame:
    """(bucket, fp): a row for each fingerprint and each value of a partition up to its threshold away.

    Two values at distance t or less would share a bucket if one side alone were spread.  Both sides are spread alike here, so
    values up to 2 t apart meet, some in several buckets; the plan counts these meetings, and verification rejects them.
    """
    masks = [np.array(variants(len(g), t), dtype=np.uint64) for g, t in plan]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            whole = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for lo in range(0, len(whole), 4096):
                fp = whole[lo : lo + 4096]
                for number, ((group, _), flips) in enumerate(zip(plan, masks, strict=True)):
                    value = np.zeros(len(fp), dtype=np.uint64)
                    for at, bit in enumerate(group):
                        value |= ((fp >> np.uint64(bit)) & np.uint64(1)) << np.uint64(at)
                    spread = value[:, None] ^ flips[None, :]
                    bucket = mix(mix(spread.ravel()) + np.uint64(number + 1)).view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(bucket), pa.array(np.repeat(fp, len(flips)).view(np.int64))], names=["bucket", "fp"])

    return fps.select("fp").mapInArrow(run, "bucket long, fp long")


def distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return _BYTE_ONES[(a ^ b).view(np.uint8).reshape(-1, 8)].sum(axis=1, dtype=np.int64) if not hasattr(np, "bitwise_count") else np.bitwise_count(a ^ b)


def forest(x: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links among distinct values ``x``."""
    a, b = [], []
    rest = np.unique(x)
    while len(rest):
        queue, rest = [rest[0]], rest[1:]
        while queue and len(rest):
            here = queue.pop()
            near = distance(rest, here) <= radius
            if near.any():
                got, rest = rest[near], rest[~near]
                a.append(np.full(len(got), here, dtype=np.uint64))
                b.append(got)
                queue += list(got)
    none = np.zeros(0, dtype=np.uint64)
    return np.concatenate([none, *a]), np.concatenate([none, *b])


def _links(batches: Iterator[pa.RecordBatch], radius: int, small: int = 12) -> Iterator[pa.RecordBatch]:
    """Rows sorted by unit of work in; links out.  A unit that a batch breaks off is carried to the next one."""
    held_unit = np.zeros((0, 3), dtype=np.int64)
    held_fp = np.zeros(0, dtype=np.uint64)

    def done(unit: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        if not len(fp):
            return
        new = np.concatenate([[True], (unit[1:] != unit[:-1]).any(axis=1)])
        number = np.cumsum(new) - 1
        size = np.bincount(number)
        few = size[number] <= small
        a, b = [], []
        x, k = fp[few], number[few]
        for gap in range(1, small):
            if len(x) <= gap:
                break
            hit = (k[gap:] == k[:-gap]) & (x[gap:] != x[:-gap]) & (distance(x[gap:], x[:-gap]) <= radius)
            a.append(x[:-gap][hit])
            b.append(x[gap:][hit])
        at = np.flatnonzero(new)
        for g in np.flatnonzero(size > small):
            p, r = forest(fp[at[g] : at[g] + size[g]], radius)
            a.append(p)
            b.append(r)
        if sum(map(len, a)):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(s).view(np.int64)) for s in (a, b)], names=["a", "b"])

    for batch in batches:
        unit = np.concatenate([held_unit, np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)], axis=1)])
        fp = np.concatenate([held_fp, batch.column(3).to_numpy(zero_copy_only=False).view(np.uint64)])
        cut = len(fp)
        if cut:
            cut = int(np.argmax((unit == unit[-1]).all(axis=1)))
        yield from done(unit[:cut], fp[:cut])
        held_unit, held_fp = unit[cut:], fp[cut:]
    yield from done(held_unit, held_fp)


def hamming_links(fps: DataFrame, radius: int = 3, block: int = BLOCK) -> DataFrame:
    """(a, b): links between distinct fingerprints ``fp`` within ``radius``, enough of them to connect whatever is connected."""
    n, counts = bit_counts(fps)
    if n < 2:
        return fps.sparkSession.createDataFrame([], "a long, b long")
    rows = written(probes(fps, allocate(counts, n, radius)), "probes")
    sizes = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    sized = rows.join(sizes, "bucket")
    blocks = F.ceil(F.col("size") / F.lit(block)).cast("long")
    own = F.pmod(F.xxhash64("fp"), blocks)
    units = sized.select("bucket", "fp", own.alias("own"), blocks.alias("blocks")).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    units = units.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "fp")
    units = units.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j")
    return units.mapInArrow(lambda it: _links(it, radius), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = 3, shingle: int = 3) -> DataFrame:
    """(id, fp, root) for every row; root is the least id that links reach, the row's own included."""
    ids = docs.select(F.col(q(id_col)).cast("long").alias("id"), F.col(q(text_col)).alias("text"))
    prints = written(simhash(ids, "text", ["id"], shingle), "prints")
    nodes = written(prints.groupBy("fp").agg(F.min("id").alias("least"), F.count(F.lit(1)).alias("copies")), "nodes")
    links = hamming_links(nodes, radius)
    groups = connected_components(links)
    # components of fingerprints, then the least document id in each
    rooted = groups.join(nodes, groups["node"] == nodes["fp"]).select("node", "root", "least")
    least = rooted.groupBy("root").agg(F.min("least").alias("root_id"))
    named = written(rooted.join(least, "root").select(F.col("node").alias("fp"), "root_id"), "named")
    answer = written(nodes.join(named, "fp", "left").select(F.col("fp").alias("key"), "copies", F.coalesce("root_id", "least").alias("root")), "answer")
    return spread(prints, answer, prints.count(), on="fp").select("id", "fp", "root")


def hex16(fp: str = "fp"):
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def op2_simhash(spark, sf_dir: str) -> DataFrame:
    """Fingerprint and near-duplicate component of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs).select(F.col("id").alias("doc_id"), hex16().alias("fingerprint"), F.col("root").alias("component_id"))
