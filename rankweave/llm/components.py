"""Connected components of an edge table by alternating star contractions; every step is a join and an aggregation.

Up to ``FEW`` edges are contracted on the driver, as each step costs several shuffles however few they are.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import stored

#: Edges that the driver takes at most: 16 bytes each.
FEW = 100_000


def _towards_minimum(edges: DataFrame) -> DataFrame:
    """Every node's larger neighbours are linked to the least node around it."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
    return both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()


def _among_smaller(edges: DataFrame) -> DataFrame:
    """Every node and its smaller neighbours are linked to the least of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    joined = down.join(least, "a")
    moved = joined.filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(joined.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()


def _contracted(table: pa.Table) -> pa.Table:
    """node and root, by the least label around each node and jumps along labels until nothing changes."""
    ends = [table.column(c).to_numpy() for c in ("a", "b")]
    node, at = np.unique(np.concatenate(ends), return_inverse=True)
    a, b = at[: len(ends[0])], at[len(ends[0]) :]
    root = np.arange(len(node))
    while True:
        least = np.minimum(root[a], root[b])
        now = root.copy()
        for x in (a, b, root[a], root[b]):
            np.minimum.at(now, x, least)
        now = now[now]
        if (now == root).all():
            return pa.table({"node": pa.array(node, pa.int64()), "root": pa.array(node[root], pa.int64())})
        root = now


def components(edges: DataFrame, folder: str, name: str) -> DataFrame:
    """node and root (the least node of its component), for every node that has an edge."""
    now = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    few = now.limit(FEW + 1).toArrow()
    if len(few) <= FEW:
        return edges.sparkSession.createDataFrame(_contracted(few))
    mark = lambda e: tuple(e.agg(F.count("*"), F.coalesce(F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40))), F.lit(0))).first())
    seen, step = None, 0
    while True:
        step += 1
        now = stored(_among_smaller(_towards_minimum(now)), folder, f"{name}_{step}")
        latest = mark(now)
        if latest == seen or not latest[0]:
            break
        seen = latest
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
