"""The searches for SQL users: views of a finished search, and a table function for small groups.

``lof_topn`` as a table function scores each partition of its table argument on its own, in memory, by brute force; it is for groups
of at most ``MAX_GROUP`` rows.  Large sets go through ``plans.search`` and the views.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from lofspark.functions import kernels
from lofspark.plans.search import Search

MAX_GROUP = 50_000


def register_views(found: Search, n: int, prefix: str = "lof") -> None:
    """``<prefix>_scores`` (id, lof of what was kept), ``<prefix>_topn`` (rank, id, lof), ``<prefix>_boxes`` (counters)."""
    from lofspark.operators.core import counters

    found.scored.createOrReplaceTempView(f"{prefix}_scores")
    found.top(n).select("rank", "id", "lof").createOrReplaceTempView(f"{prefix}_topn")
    counters(found.core).createOrReplaceTempView(f"{prefix}_boxes")


def register_neighbours(nn: DataFrame, prefix: str = "lof") -> None:
    """``<prefix>_knn`` (id, nid, d, rank)."""
    nn.createOrReplaceTempView(f"{prefix}_knn")


class LofTopN:
    """Rows of (id, x0, ...) in, the n largest scores out."""

    def __init__(self):
        self.rows: list[tuple] = []
        self.k, self.n = 6, 10

    def eval(self, row, k: int, n: int):
        self.k, self.n = k, n
        if len(self.rows) >= MAX_GROUP:
            raise ValueError(f"a group has more than {MAX_GROUP} rows")
        self.rows.append((row["id"], *[float(row[c]) for c in sorted((c for c in row.__fields__ if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))]))

    def terminate(self):
        if len(self.rows) <= self.k:
            return
        ids = np.array([r[0] for r in self.rows], dtype=np.int64)
        x = np.array([r[1:] for r in self.rows])
        nid, nd = kernels.Index(ids, x).search(ids, x, self.k)
        order = np.argsort(ids, kind="stable")
        at = order[np.searchsorted(ids[order], nid)]
        lrd = kernels.divide(np.ones(len(ids)), np.maximum(nd, nd[at][:, :, -1]).mean(axis=1))
        lof = kernels.divide(lrd[at], lrd[:, None]).mean(axis=1)
        for rank, i in enumerate(np.lexsort((ids, -np.round(lof, 6)))[: self.n], 1):
            yield rank, int(ids[i]), float(lof[i])


def register_functions(spark: SparkSession, name: str = "lof_topn") -> None:
    """``SELECT * FROM lof_topn(TABLE(points) PARTITION BY (key), 6, 10)``."""
    spark.udtf.register(name, udtf(LofTopN, returnType="rank int, id long, lof double"))
