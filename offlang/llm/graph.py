"""Connected components over an edge table: local contractions, then alternating star contractions.

Every task first replaces its own edges by stars, so that what meets across tasks is small.  While more
edges are left than one task may hold, each round is one partial-then-final aggregation and one equi-join
against its written result, so a node with very many neighbours is split by the skew-join rule rather than
met in one task.  Written tables have as many files as their rows ask for, whatever the session's number of partitions.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.storage import forget, spill

EDGE = "a bigint, b bigint"
#: Edges that one task holds: 16 bytes each, some five arrays of them.
HELD = 500_000


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``(node, smallest node of its component)`` of all nodes but the smallest ones."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(ids))
    while True:
        rx, ry = root[x], root[y]
        apart = rx != ry
        if not apart.any():
            break
        x, y, rx, ry = x[apart], y[apart], rx[apart], ry[apart]
        np.minimum.at(root, np.maximum(rx, ry), np.minimum(rx, ry))
        while (root[root] != root).any():
            root = root[root]
    moved = root != np.arange(len(ids))
    return ids[moved], ids[root[moved]]


class _Contract:
    """Edges of a task -> stars with the same components, a bounded number of edges at a time."""

    def __init__(self, held: int):
        self.held = held

    def __call__(self, batches):
        a, b, n = [], [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, self.held):
                part = batch.slice(at, self.held)
                a.append(np.asarray(part.column(0)))
                b.append(np.asarray(part.column(1)))
                n += part.num_rows
                if n >= self.held:
                    a, b = ([x] for x in stars(np.concatenate(a), np.concatenate(b)))
                    n = len(a[0])
                    if n > self.held // 2:  # what is left hardly shrinks: hand it on
                        yield self.rows(a[0], b[0])
                        a, b, n = [], [], 0
        if n:
            yield self.rows(*stars(np.concatenate(a), np.concatenate(b)))

    @staticmethod
    def rows(a, b):
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def component_roots(edges: DataFrame, folder: str, max_rounds: int = 60, held: int = HELD) -> DataFrame:
    """``edges(a, b)`` (longs) -> ``(node, root)``: root is the smallest node that can be reached.

    Only nodes that have an edge to another node appear; self loops, repeats and either direction are
    allowed, rows with a null end are ignored.  What ``held`` edges or fewer are left is contracted in one
    task.  Raises if ``max_rounds`` contractions don't settle.
    """
    keep = edges.where("a is not null and b is not null and a <> b").select(F.col("a").cast("long"), F.col("b").cast("long"))
    now = spill(keep.mapInArrow(_Contract(held), EDGE), folder)
    left, before = now.count(), None
    for _ in range(max_rounds):
        if left <= held:
            done = spill(now.coalesce(1).mapInArrow(_Contract(max(held, left) + 1), EDGE), folder)
            forget(now)
            now = done
            break
        files = -(-2 * left // held)
        both = now.union(now.select("b", "a"))
        low = spill(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("low")).coalesce(files), folder)
        large = spill(both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("low").alias("b")).distinct().coalesce(files), folder)
        least = spill(large.groupBy("a").agg(F.min("b").alias("low")).coalesce(files), folder)
        hung = large.join(least, "a").where("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b"))
        small = spill(hung.union(least).distinct().coalesce(files), folder)
        mark = small.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        for old in (now, low, large, least):
            forget(old)
        now, left = small, mark["n"]
        if tuple(mark) == before:
            break
        before = tuple(mark)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    leaves = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return leaves.union(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def least_in_component(nodes: DataFrame, edges: DataFrame, folder: str) -> DataFrame:
    """``nodes(node, least)`` and ``edges(a, b)`` -> ``(node, component)``, the smallest ``least`` reachable.

    ``least`` may be null: nulls lose against any value and give null only where nothing else is reachable.
    """
    roots = spill(component_roots(edges, folder), folder)
    tied = spill(nodes.join(roots, "node"), folder)
    lows = spill(tied.groupBy("root").agg(F.min("least").alias("low")), folder)
    named = tied.join(lows, "root").select(F.col("node").alias("of"), "low", F.lit(True).alias("tied"))
    return nodes.join(named, F.col("node") == F.col("of"), "left").select("node", F.when(F.col("tied"), F.col("low")).otherwise(F.col("least")).alias("component"))
