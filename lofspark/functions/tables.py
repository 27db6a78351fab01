"""Intermediate tables in the shared folder, and conversions between Arrow batches and arrays."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A new place under ``spark.checkpoint.dir``.

    Only a session on this machine alone may leave that unset; a cluster's session must name a folder that all share.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = os.path.join(tempfile.gettempdir(), "lofspark-checkpoints")
    return f"{base.rstrip('/')}/lofspark/{uuid.uuid4().hex}"


def written(df: DataFrame, paths: list[str] | None = None) -> DataFrame:
    """Write to the shared folder and read back: computed once, lineage cut, safe from lost executors.

    ``paths`` collects the place, for ``remove`` when the table is no longer needed.
    """
    path = shared_dir(df.sparkSession)
    df.write.parquet(path)
    if paths is not None:
        paths.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def coords(df: DataFrame) -> list[str]:
    """The coordinate columns x0, x1, ... in order."""
    return sorted((c for c in df.columns if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def matrix(table: pa.Table | pa.RecordBatch, columns: Sequence[str]) -> np.ndarray:
    return np.column_stack([table.column(c).to_numpy(zero_copy_only=False) if isinstance(table, pa.RecordBatch) else table.column(c).to_numpy() for c in columns]) if table.num_rows else np.zeros((0, len(columns)))


def array2d(values: np.ndarray, kind: pa.DataType) -> pa.Array:
    """Rows of a matrix as lists; the neighbour lists of the engine all have length k."""
    n, k = values.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * k, pa.int32()), pa.array(values.ravel(), kind))


def remove(spark: SparkSession, paths: list[str]) -> None:
    """Delete tables that ``written`` made."""
    fs = spark._jvm.org.apache.hadoop.fs
    for path in paths:
        place = fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    paths.clear()


def shuffled_bytes(spark: SparkSession) -> int | None:
    """Bytes that the finished tasks of this session have written to shuffles, as far as the status store still has their stages;
    None where it can't be asked."""
    try:
        sc = spark.sparkContext
        store = sc._jsc.sc().statusStore()
        stages = store.stageList(None, False, False, sc._gateway.new_array(sc._gateway.jvm.double, 0), sc._gateway.jvm.java.util.ArrayList())
        return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))
    except Exception:  # noqa: BLE001 - an inner interface; a measure must not break a search
        return None
