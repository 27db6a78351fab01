"""Connected components of a link table, by alternating star contractions on DataFrames.

Each round replaces a node's larger neighbours' links by links to its least neighbour, then does the same for the
smaller ones; the number of rounds grows with the logarithm of the largest component.  Only joins and combinable
minima are used, so a hub's links are split like any skewed join's; nothing is collected but a count a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _star(links: DataFrame, large: bool) -> DataFrame:
    """links: (u, v) with u > v, distinct."""
    if large:
        both = links.unionAll(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
        out = both.filter("v > u").join(least, F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        least = links.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), "m")
        moved = links.join(least, F.col("u") == F.col("k")).filter("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        out = moved.unionAll(least.select(F.col("k").alias("u"), F.col("m").alias("v")))
    return out.filter("u > v").distinct()


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node that has a link; root is the least node reachable.  Ids are long.

    Null ends and self-links are left out; repeated links count once; no links give an empty table.
    """
    ends = links.filter(F.col(a).isNotNull() & F.col(b).isNotNull())
    now = ends.select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")).filter("u > v").distinct()
    now = written(now, "links")
    seen = None
    while True:
        state = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        state = (state["n"], state["h"])
        if state == seen or not state[0]:
            break
        seen = state
        now = written(_star(_star(now, True), False), "links")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionAll(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
