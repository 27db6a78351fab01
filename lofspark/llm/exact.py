r"""Exact deduplication as a stateful stream.

Texts are equal when identical after each run of ``[\x20\x09-\x0D]`` becomes one space.  A stream of (digest, id, file, at)
rows is folded into state that RocksDB keeps on disk, keyed by digest and without expiry: the number of rows seen, the
least id, and the locator of that row's bytes, which is its file and its row's place in it.  A caller who names a ``state``
folder goes on from it with the next call.

A digest that was seen before is only a hit.  The text that the state's locator points to is fetched and the full normalised
bytes of every hit are compared with it; a group whose bytes differ is split by its bytes.

Only hits are read again, and the shuffle gets each text of a group once a task.  The fold is a combinable aggregate, so a
digest that a third of all rows share is one row a task in its shuffle, too; the rows of such a digest get their answer from
a broadcast of at most ``common.HOT`` digests.  Locators of hits are broadcast up to ``common.PLACES`` rows and shuffled beyond.

Defined results: a null text counts as empty; repeated rows are members like any other, and one of them is kept; of rows
with equal least ids the one with the least locator stays; a null id is kept only if its group has no other id; an empty
table gives an empty result; ``exact_duplicates`` returns no other columns, ``drop_duplicates`` returns all as they are.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import FILE, PLACE, at_places, located, missing, q, shared_dir, spread, written

#: State on disk; its small files neither reserve room ahead nor are uploaded whole with each batch.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
}
ARRIVALS = "digest string, id long, file string, at long"


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), r"[\x20\x09-\x0D]+", " ")


def sha256(text: Column) -> Column:
    return F.sha2(text, 256)


def _first() -> Column:
    """The least id's row; a null id comes last."""
    return F.min(F.struct(F.col("id").isNull().alias("none"), "id", "file", "at"))


def fold_stream(spark: SparkSession, arrivals: str, state: str, groups: str) -> None:
    """Fold what has arrived under ``arrivals`` (Parquet of digest, id, file, at) into the state and write the changed groups.

    Exactly once: the checkpoint under ``state`` remembers files read and holds the groups; ``groups`` gets one
    folder a batch, overwritten if that batch runs again.
    """
    before = {key: spark.conf.get(key, None) for key in STATE}
    for key, value in STATE.items():
        spark.conf.set(key, value)
    try:
        stream = spark.readStream.schema(ARRIVALS).option("recursiveFileLookup", "true").parquet(arrivals)
        folded = stream.groupBy("digest").agg(F.count(F.lit(1)).alias("size"), _first().alias("first"))
        query = (
            folded.writeStream.outputMode("update")
            .option("checkpointLocation", state)
            .trigger(availableNow=True)
            .foreachBatch(lambda df, batch: df.write.mode("overwrite").parquet(f"{groups}/batch={batch}"))
            .start()
        )
        query.awaitTermination()
    finally:
        for key, value in before.items():
            if value is None:
                spark.conf.unset(key)
            else:
                spark.conf.set(key, value)


def read_groups(spark: SparkSession, path: str) -> DataFrame:
    """(digest, size, first): the latest of each digest, for sizes only grow and first rows only come down."""
    changed = spark.read.schema("digest string, size long, first struct<none:boolean,id:long,file:string,at:long>, batch int").parquet(path)
    return changed.groupBy("digest").agg(F.max("size").alias("size"), F.min("first").alias("first"))


def _apart(source: DataFrame, text_col: str, id_col: str, found: DataFrame, digest: Callable[[Column], Column]) -> DataFrame:
    """(file, at, own_first, own_size) of rows whose group falls apart by its bytes; none if digests hold what they promise.

    ``found``: digest, file, at, first of this call's hits.  Only places are broadcast; each text of a group is compared with
    the one that the state's locator points to, which is among the hits or is fetched from the files of an earlier call.
    """
    row = F.struct(F.col("id").isNull().alias("none"), "id", "file", "at")
    rows = source.select(normalised(F.col(q(text_col))).alias("text"), F.col(q(id_col)).cast("long").alias("id"), FILE, PLACE)
    hits = at_places(rows, found.select("file", "at")).withColumnRenamed(FILE, "file").withColumnRenamed(PLACE, "at")
    texts = written(hits.groupBy("text").agg(F.count(F.lit(1)).alias("n"), F.min(row).alias("least")).withColumn("digest", digest(F.col("text"))), "texts")
    texts = texts.join(found.groupBy("digest").agg(F.min("first").alias("first")), "digest")
    held = texts.filter(F.col("least") == F.col("first")).select("digest", "text")
    far = texts.groupBy("digest").agg(F.min("first").alias("first"), F.max(F.col("least") == F.col("first")).alias("near")).filter("NOT near")
    files = [r["file"] for r in far.select("first.file").distinct().collect()]
    if files:
        there = located(source.sparkSession.read.parquet(*files)).select(normalised(F.col(q(text_col))).alias("text"), FILE, PLACE)
        held = held.unionByName(at_places(there, far.select("first.file", "first.at", "digest")).select("digest", "text"))
    differ = written(texts.join(held, ["digest", "text"], "left_anti").select("digest").distinct(), "differ")
    if differ.isEmpty():
        return found.select("file", "at", F.col("first").alias("own_first"), F.lit(0).cast("long").alias("own_size")).limit(0)
    parts = texts.join(differ, "digest", "left_semi").join(held.withColumn("held", F.lit(True)), ["digest", "text"], "left")
    parts = parts.select("text", F.when(F.col("held"), F.col("first")).otherwise(F.col("least")).alias("own_first"), F.col("n").alias("own_size"))
    return written(hits.select("text", "file", "at").join(parts, "text").select("file", "at", "own_first", "own_size"), "members")


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest: Callable[[Column], Column] = sha256, state: str | None = None) -> DataFrame:
    """(id, digest, keep_id, group_size, kept, file, at) for every row; ``kept`` marks one row a group, the one with the least id.

    ``docs``: Parquet files, or else rows are written to the shared folder first, so that each has a locator.
    ``state``: a folder of an earlier call to go on from, whose rows count as members.  The sizes of a group that was split
    because its digest deceived count this call's rows only.
    """
    spark = docs.sparkSession
    source = located(docs)
    base = state or shared_dir(spark)
    run = shared_dir(spark).rsplit("/", 1)[1]
    key = digest(normalised(F.col(q(text_col))))
    source.select(key.alias("digest"), F.col(q(id_col)).cast("long").alias("id"), F.col(FILE).alias("file"), F.col(PLACE).alias("at")).write.parquet(f"{base}/arrivals/{run}")
    arrivals = spark.read.schema(ARRIVALS).parquet(f"{base}/arrivals/{run}")
    rows = arrivals.count()
    if not rows:
        return arrivals.select("id", "digest", F.col("id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "file", "at")
    fold_stream(spark, f"{base}/arrivals", f"{base}/state", f"{base}/groups")
    groups = read_groups(spark, f"{base}/groups").select(F.col("digest").alias("key"), F.col("size").alias("copies"), "size", "first")
    found = written(spread(arrivals, groups, rows, on="digest"), "found")
    apart = _apart(source, text_col, id_col, found.filter("size > 1"), digest)
    if not apart.isEmpty():
        found = found.join(apart, ["file", "at"], "left")
        found = found.withColumn("first", F.coalesce("own_first", "first")).withColumn("size", F.coalesce("own_size", "size"))
    kept = (F.col("file") == F.col("first.file")) & (F.col("at") == F.col("first.at"))
    return found.select("id", "digest", F.col("first.id").alias("keep_id"), F.col("size").alias("group_size"), kept.alias("kept"), "file", "at")


def drop_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", state: str | None = None) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    source = located(docs)
    gone = exact_duplicates(source, id_col, text_col, state=state).filter("NOT kept").select("file", "at")
    return missing(source, written(gone, "gone")).select(*[F.col(q(c)) for c in docs.columns])


def op7_exact(spark, sf_dir: str) -> DataFrame:
    """Every document with the row that stays for its text."""
    found = exact_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select(F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256"))


OP7_SQL = r"""
WITH t AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM t WINDOW w AS (PARTITION BY text_sha256)
"""
