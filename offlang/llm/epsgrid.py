"""Embedding near-duplicates by an epsilon grid order join.

Unit vectors are turned to their principal axes, laid on a grid of cell length epsilon (the chord of the
wanted cosine) along the leading axes, and sorted by cell.  The sorted sequence is cut into blocks, and
blocks are gathered in groups; two blocks meet only if their boxes on the leading axes come within
epsilon, and a pair of blocks is joined by halving both sequences until intervals are provably apart,
provably within reach, or small.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.llm.graph import least_in_component
from offlang.llm.topk import matrix
from offlang.storage import shared_dir, spill

SLACK = 1e-9


def packed(m: np.ndarray) -> bytes:
    """Rows as 32-bit floats where that loses nothing, else as they are."""
    with np.errstate(over="ignore"):
        small = m.astype(np.float32)
    return b"f" + small.tobytes() if (small == m).all() else b"d" + m.tobytes()


def unpacked(b: bytes, width: int) -> np.ndarray:
    return np.frombuffer(b, np.float32 if b[:1] == b"f" else np.float64, offset=1).reshape(-1, width).astype(np.float64)


class _Moments:
    def __init__(self, width):
        self.width = width

    def __call__(self, batches):
        w, n = self.width, 0
        total, square = np.zeros(w), np.zeros((w, w))
        for b in batches:
            m = matrix(b.column(0), w)
            m = m / np.sqrt((m * m).sum(1))[:, None]
            total, square, n = total + m.sum(0), square + m.T @ m, n + len(m)
        if n:
            yield pa.RecordBatch.from_pydict({"cell": np.arange(w * w + w + 1), "x": np.concatenate([square.ravel(), total, [n]])})


def principal_axes(vectors: DataFrame, width: int) -> np.ndarray:
    """Axes by falling variance, from moments summed over all vectors (width^2 numbers reach the driver)."""
    sums = vectors.select("v").mapInArrow(_Moments(width), "cell long, x double").groupBy("cell").agg(F.sum("x").alias("x")).toPandas()
    flat = np.zeros(width * width + width + 1)
    flat[sums["cell"].to_numpy(np.int64)] = sums["x"]
    n = max(flat[-1], 1)
    mean = flat[width * width : -1] / n
    _, axes = np.linalg.eigh(flat[: width * width].reshape(width, width) / n - np.outer(mean, mean))
    return axes[:, ::-1]


class _Cells:
    """Unit vectors on their axes, with the grid cells of the leading ones."""

    def __init__(self, axes, epsilon, leading):
        self.axes, self.epsilon, self.leading = axes, epsilon, leading

    def __call__(self, batches):
        for b in batches:
            m = matrix(b.column(1), len(self.axes))
            turned = (m / np.sqrt((m * m).sum(1))[:, None]) @ self.axes[:, : self.leading]
            cells = np.floor(turned / self.epsilon).astype(np.int32)
            offsets = pa.array(np.arange(0, cells.size + 1, cells.shape[1], dtype=np.int32))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.ListArray.from_arrays(offsets, pa.array(cells.ravel()))], ["node", "v", "n", "cell"])


class _Blocks:
    """Sorted rows -> blocks of at most ``rows`` rows with their box on the leading axes and their place in the partition."""

    def __init__(self, axes, leading, rows):
        self.axes, self.leading, self.rows = axes, leading, rows

    def __call__(self, batches):
        held, n, at = [], 0, 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append((np.asarray(b.column(0)), np.asarray(b.column(2)), matrix(b.column(1), len(self.axes)), b.column(3)[0].as_py()))
            n += b.num_rows
            while n >= self.rows:
                block, held = self.split(held)
                n -= self.rows
                yield self.emit(block, at)
                at += self.rows
        if n:
            yield self.emit(held, at)

    def split(self, held):
        part = held[0][3]
        ids, mult, m = (np.concatenate([x[i] for x in held]) for i in range(3))
        return [(ids[: self.rows], mult[: self.rows], m[: self.rows], part)], [(ids[self.rows :], mult[self.rows :], m[self.rows :], part)]

    def emit(self, held, at):
        ids, mult, m = (np.concatenate([x[i] for x in held]) for i in range(3))
        box = (m / np.sqrt((m * m).sum(1))[:, None]) @ self.axes[:, : self.leading]
        return pa.RecordBatch.from_pydict({"part": pa.array([held[0][3]], pa.int32()), "at": pa.array([at], pa.int64()), "n": pa.array([len(ids)], pa.int64()), "low": [box.min(0).tolist()], "high": [box.max(0).tolist()], "ids": [np.array([ids, mult], np.int64).tobytes()], "vectors": [packed(m)]})


class _Join:
    """``(g, h, block, other, of, ids, vectors)`` by task, block pairs before blocks -> counts of links by node, and a forest of links.

    A task is a pair of groups: it holds no more rows than two groups have, each block once.
    """

    def __init__(self, axes, cosine, leaf):
        self.axes, self.cosine, self.leaf = axes, cosine, leaf
        self.reach = np.sqrt(max(2 - 2 * cosine, 0))

    def __call__(self, batches):
        now, pairs, blocks = None, [], []
        for b in batches:
            for g, h, block, other, of, ids, vectors in zip(*(b.column(i) for i in range(7)), strict=True):
                task = (g.as_py(), h.as_py())
                if task != now:
                    yield from self.close(now, pairs, blocks)
                    now, pairs, blocks = task, [], []
                if other.is_valid:
                    pairs.append((block.as_py(), other.as_py()))
                else:
                    blocks.append((block.as_py(), of.as_py(), ids.as_py(), vectors.as_py()))
        yield from self.close(now, pairs, blocks)

    def close(self, task, pairs, blocks):
        if not pairs:
            return
        same, sides, place = task[0] == task[1], [], {}
        for group in task[: 1 if same else 2]:
            ids, rows, at = [], [], 0
            for block, of, packed_ids, vectors in blocks:
                if of == group:
                    ids.append(np.frombuffer(packed_ids, np.int64).reshape(2, -1))
                    rows.append(unpacked(vectors, len(self.axes)))
                    place[block] = (at, at := at + len(rows[-1]))
            sides.append((np.concatenate(ids, axis=1), np.concatenate(rows)))
        (ids_a, a), (ids_b, b) = sides[0], sides[-1]
        todo = [(*place[x], *place[y]) for x, y in pairs]
        yield from _Pair(self, a, b, ids_a[1], ids_b[1], same).run(todo).rows(ids_a[0], ids_b[0])


class _Pair:
    """Two groups of rows, or one with itself."""

    def __init__(self, join: _Join, a, b, mult_a, mult_b, same: bool):
        self.j, self.same, self.mult_a, self.mult_b = join, same, mult_a, mult_b
        self.na, self.nb = (np.sqrt((x * x).sum(1)) for x in (a, b))
        self.raw_a, self.raw_b = a, b
        self.a, self.b = (a / self.na[:, None]) @ join.axes, (b / self.nb[:, None]) @ join.axes
        self.count_a, self.count_b = np.zeros(len(a), np.int64), np.zeros(len(b), np.int64)
        self.parent = np.arange(len(a) if same else len(a) + len(b))
        self.edges: list[tuple[int, int]] = []

    def run(self, stack):
        """Join the pairs of intervals in ``stack`` by halving."""
        while stack:
            a0, a1, b0, b1 = stack.pop()
            if self.same and b1 <= a0:
                continue  # its mirror image is joined
            x, y = self.a[a0:a1], self.b[b0:b1]
            gap = np.maximum(np.maximum(x.min(0) - y.max(0), y.min(0) - x.max(0)), 0)
            if (gap * gap).sum() > (self.j.reach + SLACK) ** 2:
                continue
            far = np.maximum(x.max(0) - y.min(0), y.max(0) - x.min(0))
            if (far * far).sum() < max(self.j.reach - SLACK, 0) ** 2 and self.all_within(a0, a1, b0, b1):
                continue
            if max(a1 - a0, b1 - b0) <= self.j.leaf:
                self.leaf(a0, a1, b0, b1)
                continue
            if a1 - a0 >= b1 - b0:
                m = (a0 + a1) // 2
                parts = [(a0, m, b0, b1), (m, a1, b0, b1)]
            else:
                m = (b0 + b1) // 2
                parts = [(a0, a1, b0, m), (a0, a1, m, b1)]
            stack += parts
        return self

    def all_within(self, a0, a1, b0, b1) -> bool:
        """Count and link two intervals of which every pair is within reach; False if they half overlap."""
        ma, mb = self.mult_a[a0:a1], self.mult_b[b0:b1]
        if not self.same or a1 <= b0:
            self.count_a[a0:a1] += mb.sum()
            self.count_b[b0:b1] += ma.sum()
            shift = 0 if self.same else len(self.a)
            self.union(np.full(b1 - b0, a0), np.arange(b0, b1) + shift)
            self.union(np.full(a1 - a0, b0 + shift), np.arange(a0, a1))
        elif a0 == b0 and a1 == b1:
            self.count_a[a0:a1] += ma.sum() - ma
            self.union(np.full(a1 - a0 - 1, a0), np.arange(a0 + 1, a1))
        else:
            return False
        return True

    def leaf(self, a0, a1, b0, b1):
        cos = (self.raw_a[a0:a1] @ self.raw_b[b0:b1].T) / (self.na[a0:a1, None] * self.nb[None, b0:b1])
        hit = cos >= self.j.cosine
        if self.same:
            hit &= np.arange(a0, a1)[:, None] < np.arange(b0, b1)[None, :]
        if not hit.any():
            return
        self.count_a[a0:a1] += hit @ self.mult_b[b0:b1]
        self.count_b[b0:b1] += self.mult_a[a0:a1] @ hit
        i, k = np.nonzero(hit)
        self.union(i + a0, k + b0 + (0 if self.same else len(self.a)))

    def union(self, i, k):
        p = self.parent
        while len(i):  # only pairs of unlike roots are left to join
            ri, rk = self.roots(i), self.roots(k)
            keep = ri != rk
            i, k, ri, rk = i[keep], k[keep], ri[keep], rk[keep]
            if not len(i):
                break
            _, first = np.unique(np.maximum(ri, rk), return_index=True)
            p[np.maximum(ri, rk)[first]] = np.minimum(ri, rk)[first]
            self.edges += list(zip(i[first].tolist(), k[first].tolist(), strict=True))

    def roots(self, x):
        p = self.parent
        r = p[x]
        while True:
            up = p[r]
            if (up == r).all():
                return r
            r = up

    def rows(self, ids_a, ids_b):
        every = ids_a if self.same else np.concatenate([ids_a, ids_b])
        counts = self.count_a + self.count_b if self.same else np.concatenate([self.count_a, self.count_b])
        e = np.array(self.edges, np.int64).reshape(-1, 2)
        hit = np.flatnonzero(counts)
        yield pa.RecordBatch.from_pydict({"a": np.concatenate([every[e[:, 0]], every[hit]]), "b": pa.array(np.concatenate([every[e[:, 1]], np.zeros(len(hit), np.int64)])), "n": np.concatenate([np.zeros(len(e), np.int64), counts[hit]]), "is_edge": np.concatenate([np.ones(len(e), bool), np.zeros(len(hit), bool)])})


def near_duplicates(vectors: DataFrame, *, cosine: float = 0.95, key: str = "vec_id", vector: str = "embedding", leading: int = 6, block: int = 1024, leaf: int = 256, group: int = 16384) -> DataFrame:
    """``key, n_links, component_id, kept`` for each row: links are pairs of cosine >= ``cosine`` > 0.

    Vectors that are null, zero or hold null or non-finite components have no link and are their own
    component, and so has a vector of another length: it is compared as if it ended in zeros.  Equal
    vectors are joined once and counted by their number.  A null key keeps its links and never names a
    component with other keys in it.

    Blocks hold ``block`` rows at most, and ``group`` rows of the sorted sequence make a group.  What crosses
    the network is the blocks' boxes, and each block once for each pair of groups that has work for it.
    """
    spark = vectors.sparkSession
    folder = shared_dir(spark, "epsgrid")
    single = vectors.schema[vector].dataType.simpleString() == "array<float>"  # kept as given: half the bytes
    every = vectors.select(F.col(key).alias("id"), F.col(vector).cast("array<float>" if single else "array<double>").alias("v"))
    length = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    good = every.where(F.col("v").isNotNull() & ~F.coalesce(bad, F.lit(False))).where((length > 0) & (length < float("inf")))
    kinds = good.groupBy("v").agg(F.count("*").alias("n"), F.min("id").alias("least")).withColumn("node", F.monotonically_increasing_id())
    kinds = spill(kinds, folder)
    width = kinds.agg(F.max(F.size("v")).alias("w")).first()["w"] or 1
    axes = principal_axes(kinds, width)
    leading = min(leading, width)
    epsilon = float(np.sqrt(2 - 2 * cosine)) or 1e-6
    number = "float" if single else "double"
    placed = kinds.select("node", "v", "n").mapInArrow(_Cells(axes, epsilon, leading), f"node long, v array<{number}>, n long, cell array<int>")
    ordered = placed.repartitionByRange("cell", "node").sortWithinPartitions("cell", "node").select("node", "v", "n", F.spark_partition_id().alias("part"))
    blocks = ordered.mapInArrow(_Blocks(axes, leading, block), "part int, at long, n long, low array<double>, high array<double>, ids binary, vectors binary")
    blocks = spill(blocks.withColumn("block", F.col("part").cast("long") * (1 << 40) + F.col("at")), folder)
    feed = _tasks(_numbered(blocks, group), blocks, epsilon, min(3, leading))
    found = spill(feed.mapInArrow(_Join(axes, cosine, leaf), "a long, b long, n long, is_edge boolean"), folder)
    linked = found.where("not is_edge").groupBy("a").agg(F.sum("n").alias("links")).withColumnRenamed("a", "node")
    some = spill(kinds.join(linked, "node", "left").where("n > 1 or links is not null"), folder)
    named = least_in_component(some.select("node", "least"), found.where("is_edge").select("a", "b"), folder)
    table = some.join(named, "node").select(F.col("v").alias("k_v"), (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("links"), "component")
    out = every.join(spill(table, folder), F.col("v") == F.col("k_v"), "left")
    component = F.coalesce("component", "id")
    return out.select(F.col("id").alias(key), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"))


def _numbered(blocks: DataFrame, group: int) -> DataFrame:
    """Blocks without their rows, with the number of the group that their place in the whole sequence gives."""
    index = blocks.select("block", "part", "at", "n", "low", "high")
    sizes = index.groupBy("part").agg(F.sum("n").alias("rows"))  # a row for each partition of the sort
    before = sizes.select("part", (F.sum("rows").over(Window.orderBy("part")) - F.col("rows")).alias("before"))
    return index.join(before, "part").select("block", F.floor((F.col("before") + F.col("at")) / group).alias("group"), "low", "high")


def _tasks(index: DataFrame, blocks: DataFrame, epsilon: float, axes: int) -> DataFrame:
    """Rows for ``_Join``: block pairs whose boxes come within epsilon, and the blocks that each pair of groups needs.

    Boxes meet by equality on cells of the first axes: one side lies in its own cells, the other also in
    those within epsilon of it.  A cell is at least an eighth wide, so a box has few.
    """
    side = max(epsilon, 0.125)

    def cells(rows: DataFrame, reach: float) -> DataFrame:
        for i in range(axes):
            low, high = (F.floor((F.get(c, F.lit(i)) + d) / side).cast("int") for c, d in (("low", -reach), ("high", reach)))
            rows = rows.withColumn(f"c{i}", F.explode(F.sequence(low, high)))
        return rows

    names = [f"c{i}" for i in range(axes)]
    left = cells(index, epsilon + SLACK).select(*names, *[F.col(c).alias(f"l_{c}") for c in index.columns])
    gaps = F.zip_with(F.arrays_zip(F.col("l_low").alias("a"), F.col("l_high").alias("b")), F.arrays_zip(F.col("low").alias("c"), F.col("high").alias("d")), lambda x, y: F.greatest(x["a"] - y["d"], y["c"] - x["b"], F.lit(0.0)))
    near = F.aggregate(gaps, F.lit(0.0), lambda s, z: s + z * z) <= (epsilon + SLACK) ** 2
    met = left.join(cells(index, 0.0), names).where((F.col("block") >= F.col("l_block")) & near)
    pairs = met.select(F.col("l_group").alias("g"), F.col("group").alias("h"), F.col("l_block").alias("block"), F.col("block").alias("other")).distinct()
    pairs = spill(pairs, shared_dir(blocks.sparkSession, "epsgrid-pairs"))
    needs = pairs.select("g", "h", "block", F.col("g").alias("of")).union(pairs.select("g", "h", "other", "h")).distinct()
    none = F.lit(None).cast("binary")
    rows = needs.join(blocks.select("block", "ids", "vectors"), "block").select("g", "h", "block", F.lit(None).cast("long").alias("other"), "of", "ids", "vectors")
    feed = pairs.select("g", "h", "block", "other", F.lit(None).cast("long").alias("of"), none.alias("ids"), none.alias("vectors")).union(rows)
    return feed.repartition("g", "h").sortWithinPartitions("g", "h", F.col("other").isNull(), "block", "other")
