"""Connected components of a graph whose edges are a DataFrame.

Two steps alternate until nothing changes: each node hands its larger neighbours to its smallest
one, then its smaller neighbours (and itself) to the smallest. Both are an aggregation by node,
combined before the shuffle, and a join, which Spark splits where a node has very many edges. In
the end each node points to the smallest node of its component.

A graph of at most ``TASK_EDGES`` edges, counted first, is walked by one task with a union-find of
bounded size instead: for so few edges the rounds would only move empty partitions.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage_table


#: Edges that one task walks: 16 bytes each in its table, some hundreds of MB in its union-find.
TASK_EDGES = 1_000_000


def _walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(a, b) to (node, root) by union-find, the smaller root kept."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        top = x
        while root[top] != top:
            top = root[top]
        while root[x] != top:
            root[x], x = top, root[x]
        return top

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            root.setdefault(a, a)
            root.setdefault(b, b)
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    nodes = np.fromiter(root, np.int64, len(root))
    tops = np.fromiter(map(find, list(root)), np.int64, len(root))
    for i in range(0, len(nodes), 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(nodes[i : i + 100_000]), pa.array(tops[i : i + 100_000])], names=["node", "root"])


def _fingerprint(edges: DataFrame) -> tuple:
    """Count and sum of the edges' hashes: equal for equal sets."""
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def connected_components(edges: DataFrame) -> DataFrame:
    """(a, b) in any direction to (node, root) for each node of an edge; root: the smallest node."""
    own = edges.where(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges = stage_table(own, "edges")
    if edges.count() <= TASK_EDGES:
        return stage_table(edges.coalesce(1).mapInArrow(_walk, "node bigint, root bigint"), "roots")
    before = _fingerprint(edges)
    while before[0]:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        edges = stage_table(both.join(low, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct(), "edges")
        low = edges.groupBy("a").agg(F.min("b").alias("m"))
        small = edges.join(low, "a").where(F.col("b") != F.col("m")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = stage_table(small.union(low.select("a", "m")).distinct(), "edges")
        after = _fingerprint(edges)
        if after == before:
            break
        before = after
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(edges.select("b", "b").distinct())
