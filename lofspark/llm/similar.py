"""Near copies by the Jaccard similarity of word shingles: links of at least ``similarity``, and groups.

First come SimHash links: each set's fingerprint is the majority of its shingles' bits, fingerprints within ``RADIUS`` bits are found
by the partitions with thresholds of ``simhash``, and what they link is verified.  That connects the closest copies at a cost
linear in rows, but can't find all: at similarity 0.8 two fingerprints differ in about ten bits, often in fifteen, and
partitions for such a radius compare nearly all pairs.  So the search goes on between the groups that are found by then, and pairs
inside a group aren't compared again.  Its candidates share a bucket, one of ``BANDS`` bands of ``ROWS`` minima of hashed
shingles; a pair of similarity s shares none with chance (1 - s^ROWS)^BANDS, which is 0.000003 at s = 0.8 and less
above.  Every link is verified on both whole shingle sets, whatever found it.

Equal shingle sets are one node.  All pairs of a small bucket are compared.  For the members of large buckets an exact
prefix filter takes over: of each set only the rarest shingles are kept, so many that two sets similar enough must share one
of them, and no pair is left out.  Each member is first compared with one centre, the member with the fewest shingles of
its own that it shares a kept shingle with; that connects a group of alike documents at a cost linear in rows.  Then
pairs that no verified links connect yet are compared, if the places of the shared shingle, the sizes and the numbers of
shingles of their own still allow the similarity.

Defined results: texts without words are one node; repeated rows are each answered; a null id is answered but names
no group (its group's least other id does, null if it has none); of a group's rows one is kept, that of the least id and,
if it has several, the least place; fewer words than a shingle make one shingle; empty tables give empty results;
``near_copies`` returns no other columns, ``drop_near_copies`` returns all as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import FILE, PLACE, PLACES, SPACED, Words, at_places, lists, located, map_texts, missing, mix, multipliers, q, spread, written
from .components import connected_components
from .simhash import hamming_links, majority

#: Bytes of text that are shingled at a time: the stage comes late in the pipeline, when executors are at their fullest.
SLICE = 1 << 19
#: Bits that fingerprints of a SimHash link differ in at most.
RADIUS = 3
BANDS, ROWS = 24, 4
#: Members of a bucket up to which all its pairs are compared at once; eight times as many are a block of a large one.
SMALL = 32


def shingles_of(arr: pa.Array, shingle: int, seed: int = 42) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashed shingles of each text of a null-free string array, sorted text by text, and their number."""
    words = Words(arr, SPACED, lower=True)
    h, left = words.hashes(), words.left()
    g = np.zeros(len(h), dtype=np.uint64)
    for j, m in enumerate(multipliers(shingle, seed)[: len(h)].tolist()):
        more = left > j
        g[more] += h[np.flatnonzero(more) + j] * np.uint64(m)
    short = (words.count[words.doc] < shingle) & (left == words.count[words.doc])
    at = np.flatnonzero((left >= shingle) | short)
    g, doc = mix(g[at]), words.doc[at]
    order = np.lexsort((g, doc))
    g, doc = g[order], doc[order]
    new = np.ones(len(g), dtype=bool)
    new[1:] = (g[1:] != g[:-1]) | (doc[1:] != doc[:-1])
    return g[new], np.bincount(doc[new], minlength=words.n_docs).astype(np.int64)


def keys_of(g: np.ndarray, n: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each shingle set; 0 for an empty one."""
    out, full = np.zeros(len(n), dtype=np.uint64), np.flatnonzero(n)
    if len(full):
        out[full] = mix(np.add.reduceat(mix(g + np.uint64(1)), (np.cumsum(n) - n)[full]) + n[full].astype(np.uint64))
    return out


def bands_of(g: np.ndarray, n: np.ndarray) -> np.ndarray:
    """``BANDS`` buckets of each nonempty set, a row a set."""
    full = np.flatnonzero(n)
    if not len(full):
        return np.zeros((0, BANDS), dtype=np.uint64)
    start, factor = (np.cumsum(n) - n)[full], multipliers(BANDS * ROWS, 7)
    out = np.zeros((len(full), BANDS), dtype=np.uint64)
    for band in range(BANDS):
        value = np.full(len(full), band + 1, dtype=np.uint64)
        for m in factor[band * ROWS : (band + 1) * ROWS]:
            value = mix(value + np.minimum.reduceat(g * m, start))
        out[:, band] = value
    return out


def _prints(ids: DataFrame, shingle: int) -> DataFrame:
    """(id, file, at, key, n, fp, bands) of every row."""

    def make_kernel():
        def kernel(arr: pa.Array) -> list[pa.Array]:
            g, n = shingles_of(arr, shingle)
            return [pa.array(keys_of(g, n).view(np.int64)), pa.array(n), pa.array(majority(g, n).view(np.int64)), lists(pa.array(bands_of(g, n).ravel().view(np.int64)), np.where(n > 0, BANDS, 0))]

        return kernel

    longs = T.LongType()
    return map_texts(ids, "text", ["id", "file", "at"], make_kernel, T.StructType([T.StructField("key", longs), T.StructField("n", longs), T.StructField("fp", longs), T.StructField("bands", T.ArrayType(longs))]), limit=SLICE)


def _sets(ids: DataFrame, shingle: int) -> DataFrame:
    """(key, shingles) of every row."""

    def make_kernel():
        def kernel(arr: pa.Array) -> list[pa.Array]:
            g, n = shingles_of(arr, shingle)
            return [pa.array(keys_of(g, n).view(np.int64)), lists(pa.array(g.view(np.int64)), n)]

        return kernel

    return map_texts(ids, "text", [], make_kernel, T.StructType([T.StructField("key", T.LongType()), T.StructField("shingles", T.ArrayType(T.LongType()))]), limit=SLICE)


def _verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose sets are similar enough."""
    one = sets.select(F.col("key").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("key").alias("b"), F.col("shingles").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    return pairs.join(one, "a").join(two, "b").filter(both / (F.size("sa") + F.size("sb") - both) >= similarity).select("a", "b")


def fingerprint_pairs(nodes: DataFrame) -> DataFrame:
    """(a, b): pairs of nodes (key, fp) that connect all whose fingerprints are equal or within ``RADIUS`` bits, by way of one node a
    fingerprint."""
    firsts = written(nodes.groupBy("fp").agg(F.min("key").alias("first"), F.count(F.lit(1)).alias("copies")), "fps")
    links = hamming_links(firsts.select("fp"), RADIUS)
    one, two = (firsts.select(F.col("fp").alias(c), F.col("first").alias(f"first_{c}")) for c in ("a", "b"))
    pairs = links.join(one, "a").join(two, "b").select(F.least("first_a", "first_b").alias("a"), F.greatest("first_a", "first_b").alias("b"))
    again = spread(nodes.select("key", "fp"), firsts.filter("copies > 1").withColumnRenamed("fp", "key"), nodes.count(), on="fp").filter("first != key")
    return pairs.unionByName(again.select(F.col("first").alias("a"), F.col("key").alias("b")))


def _between(pairs: DataFrame, groups: DataFrame) -> DataFrame:
    """The pairs (a, b) that ``groups`` (node, root) don't connect."""
    few = groups.count() <= PLACES
    for c in ("a", "b"):
        known = groups.select(F.col("node").alias(c), F.col("root").alias(f"root_{c}"))
        pairs = pairs.join(F.broadcast(known) if few else known, c, "left")
    return pairs.filter(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")


def _bucket_pairs(members: DataFrame, similarity: float) -> DataFrame:
    """Distinct pairs (a, b) of members of one bucket whose sizes allow the similarity."""
    other = members.select("bucket", F.col("key").alias("b"), F.col("n").alias("n2"))
    met = members.join(other, "bucket").filter((F.col("key") < F.col("b")) & (F.least("n", "n2") / F.greatest("n", "n2") >= similarity))
    return met.select(F.col("key").alias("a"), "b").distinct()


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """The shingles of a batch's sets on end, and how many each set has."""
    column = batch.column("shingles")
    return column.flatten().to_numpy(zero_copy_only=False), column.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)


def _counted(sets: DataFrame) -> DataFrame:
    """(s, copies): shingles with the number of sets that have them, counted batch by batch and yet to be summed, so that what
    copies share is one row a batch and not one a set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s, n = np.unique(_flat(batch)[0], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(s, pa.int64()), pa.array(n, pa.int64())], names=["s", "copies"])

    return sets.select("shingles").mapInArrow(run, "s long, copies long")


def _prefixes_by(sets: DataFrame, shared: DataFrame, similarity: float) -> DataFrame:
    """``prefixes`` where the shared shingles are few enough to be broadcast: only what is kept becomes rows."""
    table = shared.select("s", "copies").toArrow()
    s, df = (table.column(c).to_numpy() for c in ("s", "copies"))
    order = np.argsort(s, kind="stable")
    known = sets.sparkSession.sparkContext.broadcast((s[order], df[order]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, df = known.value
        for batch in batches:
            g, n = _flat(batch)
            row = np.repeat(np.arange(len(n)), n)
            at = np.minimum(np.searchsorted(s, g), max(len(s) - 1, 0))
            hit = s[at] == g if len(s) else np.zeros(len(g), dtype=bool)
            g, row, often = g[hit], row[hit], df[at[hit]] if len(s) else at[hit]
            order = np.lexsort((g, often, row))
            g, row = g[order], row[order]
            common = np.bincount(row, minlength=len(n))
            own = n - common
            take = n - np.ceil(similarity * n - 1e-9).astype(np.int64) + 1 - own
            place = np.arange(len(row)) - (np.cumsum(common) - common)[row]
            keep = place < take[row]
            g, row, place = g[keep], row[keep], place[keep]
            key = batch.column("key").to_numpy(zero_copy_only=False)[row]
            yield pa.RecordBatch.from_arrays([pa.array(g, pa.int64()), pa.array(key, pa.int64()), pa.array(n[row], pa.int64()), pa.array(own[row], pa.int64()), pa.array(own[row] + place, pa.int64())], names=["s", "key", "n", "own", "p"])

    return sets.select("key", "shingles").mapInArrow(run, "s long, key long, n long, own long, p long")


def prefixes(sets: DataFrame, similarity: float) -> DataFrame:
    """(s, key, n, own, p): each set's rarest shingles that another set has, with its size, the number of shingles that are its
    own alone, and the place of the shingle in the order of rarity.

    Two sets of that similarity have one of these in common: of n shingles n - ceil(similarity n) + 1 can't all be lost.
    """
    shared = _counted(sets).groupBy("s").agg(F.sum("copies").alias("copies")).filter("copies > 1")
    shared = written(shared, "shared")
    if shared.count() <= PLACES:
        return _prefixes_by(sets, shared, similarity)
    each = sets.select("key", F.size("shingles").alias("n"), F.explode("shingles").alias("s"))
    total = shared.agg(F.sum("copies")).first()[0] or 0
    found = spread(each, shared.select(F.col("s").alias("key"), "copies", F.col("copies").alias("df")), total, on="s").filter("df IS NOT NULL")
    ranked = found.groupBy("key", "n").agg(F.array_sort(F.collect_list(F.struct("df", "s"))).alias("common"))
    ranked = ranked.withColumn("own", F.col("n") - F.size("common"))
    take = F.col("n") - F.ceil(F.lit(similarity) * F.col("n") - 1e-9) + 1 - F.col("own")
    kept = ranked.filter(take > 0).select("key", "n", "own", F.posexplode(F.slice("common", F.lit(1), take.cast("int"))).alias("at", "c"))
    return kept.select("c.s", "key", "n", "own", (F.col("own") + F.col("at")).alias("p"))


def _centre_pairs(rows: DataFrame, total: int) -> DataFrame:
    """(a, b): each member with the one of the fewest own shingles that it shares a kept one with."""
    sizes = rows.groupBy("s").agg(F.count(F.lit(1)).alias("copies"), F.min(F.struct("own", "key")).alias("centre")).filter("copies > 1")
    best = spread(rows.select("s", "key"), sizes.withColumnRenamed("s", "same_s").select(F.col("same_s").alias("key"), "copies", "centre"), total, on="s")
    best = best.filter(F.col("centre.key") != F.col("key")).groupBy("key").agg(F.min("centre").alias("centre"))
    return best.select(F.least("key", "centre.key").alias("a"), F.greatest("key", "centre.key").alias("b"))


def _open_pairs(rows: DataFrame, groups: DataFrame, similarity: float) -> DataFrame:
    """Distinct pairs (a, b) of unconnected members that share a kept shingle and may be similar enough."""
    now = rows.join(groups.select(F.col("node").alias("key"), F.col("root").alias("comp")), "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    now = written(now, "open")
    # of each shingle all but the largest component are compared with all members, in blocks
    comps = now.groupBy("s", "comp").agg(F.count(F.lit(1)).alias("m"))
    most = comps.groupBy("s").agg(F.max(F.struct("m", "comp")).alias("most"), F.sum("m").alias("size"), F.count(F.lit(1)).alias("parts")).filter("parts > 1")
    most = most.select("s", F.col("most.comp").alias("most"), F.ceil(F.col("size") / F.lit(SMALL * 8)).cast("long").alias("blocks"))
    inside = now.join(F.broadcast(most) if most.count() <= PLACES else most, "s")
    one = inside.filter("comp != most").withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    two = inside.withColumn("block", F.pmod(F.xxhash64("key"), "blocks")).select("s", "block", *[F.col(c).alias(f"{c}2") for c in ("key", "n", "own", "p", "comp")])
    n, m = F.col("n"), F.col("n2")
    least = F.lit(similarity / (1 + similarity)) * (n + m) - 1e-9  # shingles that must be in common
    may = (F.least(n, m) >= F.lit(similarity) * F.greatest(n, m) - 1e-9) & (1 + F.least(n - 1 - F.col("p"), m - 1 - F.col("p2")) >= least)
    may = may & (n - F.col("own") >= F.lit(similarity) * (n + F.col("own2")) - 1e-9) & (m - F.col("own2") >= F.lit(similarity) * (m + F.col("own")) - 1e-9)
    met = one.join(two, (one["s"] == two["s"]) & (one["block"] == two["block"]) & (F.col("comp") != F.col("comp2")) & may)
    return met.select(F.least("key", "key2").alias("a"), F.greatest("key", "key2").alias("b")).distinct()


def similar_links(members: DataFrame, close: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(node, root): components of the nodes of ``members`` (bucket, key, n, size) and of the SimHash pairs ``close`` (a, b) that verified
    links connect."""
    links = written(_verified(close, sets, similarity), "links")
    groups = written(connected_components(links), "groups")
    pairs = _bucket_pairs(members.filter(F.col("size") <= SMALL).select("bucket", "key", "n"), similarity)
    large = members.filter(F.col("size") > SMALL).select("key").distinct()
    rows = written(prefixes(sets.join(large, "key", "left_semi"), similarity), "prefixes")
    total = rows.count()
    if total:
        pairs = pairs.unionByName(_centre_pairs(rows, total)).distinct()
    links = links.unionByName(written(_verified(_between(pairs, groups), sets, similarity), "links"))
    groups = written(connected_components(links), "groups")
    if total:
        more = written(_verified(_open_pairs(rows, groups, similarity), sets, similarity), "links")
        if not more.isEmpty():
            groups = written(connected_components(links.unionByName(more)), "groups")
    return groups


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = 0.8, shingle: int = 5) -> DataFrame:
    """(id, root, kept, file, at) for every row; root is the least id that links reach, the row's own included."""
    source = located(docs)
    ids = source.select(F.col(q(id_col)).cast("long").alias("id"), F.col(q(text_col)).alias("text"), F.col(FILE).alias("file"), F.col(PLACE).alias("at"))
    prints = written(_prints(ids, shingle), "prints")
    first = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "file", "at")).alias("first")
    nodes = written(prints.groupBy("key").agg(first, F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("bands").alias("bands"), F.count(F.lit(1)).alias("copies")), "nodes")
    rows = nodes.select("key", "n", F.explode("bands").alias("bucket"))
    sizes = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    sizes = written(sizes, "sizes")
    members = spread(rows, sizes.select(F.col("bucket").alias("key"), F.col("size").alias("copies"), "size"), BANDS * nodes.count(), on="bucket")
    members = written(members.filter("size IS NOT NULL"), "members")
    close = written(fingerprint_pairs(nodes.filter("n > 0").select("key", "fp")), "close")
    wanted = members.select("key").union(close.select("a")).union(close.select("b")).distinct()
    asked = nodes.join(wanted, "key", "left_semi").select("key", "first.file", "first.at")
    texts = at_places(source.select(F.col(q(text_col)).alias("text"), FILE, PLACE), written(asked, "asked").select("file", "at"))
    sets = written(_sets(texts, shingle), "sets")
    groups = similar_links(members, close, sets, similarity)
    rooted = groups.select(F.col("node").alias("key"), F.col("root").alias("comp")).join(nodes.select("key", "first"), "key")
    named = rooted.join(rooted.groupBy("comp").agg(F.min("first").alias("least")), "comp").select("key", "least")
    # what is alone needs no answer: only rows of groups and copies meet theirs
    many = nodes.join(named, "key", "left").filter("copies > 1 OR least IS NOT NULL").select("key", "copies", F.coalesce("least", "first").alias("least"))
    answer = written(many, "answer")
    found = prints.select("id", "file", "at", "key")
    return spread(found, answer, found.count()).select("id", F.when(F.col("least").isNull(), F.col("id")).otherwise(F.col("least.id")).alias("root"), (F.col("least").isNull() | ((F.col("least.file") == F.col("file")) & (F.col("least.at") == F.col("at")))).alias("kept"), "file", "at")


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = 0.8, shingle: int = 5) -> DataFrame:
    """The rows of ``docs`` that stay, one of each group, with all their columns."""
    source = located(docs)
    gone = near_copies(source, id_col, text_col, similarity, shingle).filter("NOT kept").select("file", "at")
    return missing(source, written(gone, "gone")).select(*[F.col(q(c)) for c in docs.columns])
