"""Connected components by alternating large-star and small-star steps on an edge table.

Each step is one grouped minimum and one join, so no component is ever gathered in a task or the
driver; the edge table is written to the shared folder after each round. An edge table within a
checked bound is joined up by one task instead, as many small rounds would only cost time.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import staged

#: Edges that one task may join up: about 100 MB of its memory.
SMALL_EDGES = 400_000


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 40) -> DataFrame:
    """Rows (node, root) for every node of an edge that is not its own root; root is the least node of the component."""
    now = staged(edges.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).where("hi <> lo").distinct())
    mark = _mark(now)
    if mark[0] <= SMALL_EDGES:
        return staged(_in_one_task(now))
    for _ in range(max_rounds):
        # Large star: every larger neighbour of u points at the least of u's neighbourhood.
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        # Small star: u and its smaller neighbours point at the least of them.
        low = large.groupBy(F.col("hi").alias("u")).agg(F.min("lo").alias("m"))
        small = large.withColumnRenamed("hi", "u").join(low, "u").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        now = staged(small.unionByName(low.select(F.col("u").alias("hi"), F.col("m").alias("lo"))).where("hi <> lo").distinct())
        was, mark = mark, _mark(now)
        if was == mark:
            break
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root"))


def _in_one_task(edges: DataFrame) -> DataFrame:
    """Union-find over at most SMALL_EDGES edges."""

    def run(table: pa.Table) -> pa.Table:
        ends = np.column_stack([table.column("hi").to_numpy(), table.column("lo").to_numpy()])
        nodes, at = np.unique(ends, return_inverse=True)
        root = list(range(len(nodes)))

        def find(k: int) -> int:
            while root[k] != k:
                root[k] = root[root[k]]
                k = root[k]
            return k

        for x, y in at.reshape(-1, 2).tolist():
            x, y = find(x), find(y)
            root[max(x, y)] = min(x, y)  # nodes are sorted, so the least one wins
        top = np.array([find(k) for k in range(len(nodes))], np.int64)
        moved = top != np.arange(len(nodes))
        return pa.table({"node": nodes[moved], "root": nodes[top[moved]]})

    return edges.withColumn("g", F.lit(0)).groupBy("g").applyInArrow(run, "node long, root long")


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())
