"""SimHash near-duplicates under a generalised pigeonhole.

The 64 fingerprint bits are dealt to partitions so that correlated bits share one; the more distinct
fingerprints there are, the fewer and wider the partitions, so that a value's bucket stays small.  If two
fingerprints differ in at most r bits, then for any thresholds that sum to r + 1 less the partitions, some partition differs
in no more than its threshold (-1 leaves a partition out).  Each fingerprint gets its own thresholds by
dynamic programming on estimated candidate counts, probes the partitions' values within them, and
candidates are verified on all bits.  Inside a bucket only a spanning forest is kept.  Where the cheapest
thresholds still cost more than flipping every bit once, the fingerprint takes that way: two that do, and lie
within two bits of each other, meet in a value that is a flip or none from both.  A link is found by either
end's own probes, or by flips where both ends take them.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.llm.graph import least_in_component
from offlang.llm.lean import Lean
from offlang.llm.nearcopies import later_copies
from offlang.storage import shared_dir, spill

BITS, RADIUS = 64, 2
CELLS = 1 << 16
#: Rows that a fingerprint costs by flips: one for each bit and itself, written and met.  No bucket that is probed holds more members.
FLIPS = 2 * (BITS + 1)
ONE = np.uint64(1)


def fingerprint(text: str | None, words: int = 3) -> int:
    """64-bit fingerprint of a whole text: bit set where over half of its shingles' XXH64 have it set."""
    import xxhash

    parts = (text or "").encode().lower().split()  # bytes: A-Z only, ASCII white space only
    if not parts:
        return 0
    n = len(parts)
    if n <= words:
        return xxhash.xxh64_intdigest(b" ".join(parts), 42)
    whole = b" ".join(parts)
    sizes = np.fromiter(map(len, parts), np.int64, n) + 1
    ends = np.cumsum(sizes) - 1
    starts = (ends - sizes + 1)[: n - words + 1].tolist()
    stops = ends[words - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    votes = np.zeros(BITS, np.int64)
    total = len(starts)
    for at in range(0, total, 1 << 14):
        h = np.array([digest(whole[a:b], 42) for a, b in zip(starts[at : at + (1 << 14)], stops[at : at + (1 << 14)], strict=True)], np.uint64)
        votes += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    set_ = np.packbits(votes * 2 > total, bitorder="little")
    return int(set_.view(np.uint64)[0])


class _Fingerprints:
    def __init__(self, words: int):
        self.words = words

    def __call__(self, batches):
        for batch in batches:
            texts = batch.column(2)
            known: dict = {}
            out = np.empty(len(texts), np.uint64)
            for i, x in enumerate(texts):
                t = x.as_py()
                if t not in known:
                    known[t] = fingerprint(t, self.words)
                out[i] = known[t]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out.view(np.int64))], ["__key", "row", "fp"])


def fingerprints(docs: DataFrame, *, key: str = "doc_id", words: int = 3) -> DataFrame:
    """``(key, row, fp)`` for each row; null and empty texts have fingerprint 0.  ``row`` hashes key and text."""
    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key).alias("__key"), row_of(docs, key).alias("row"), F.col("text").cast("string"))
    return rows.mapInArrow(Lean(_Fingerprints(words)), f"__key {kind}, row bigint, fp bigint").withColumnRenamed("__key", key)


def row_of(docs: DataFrame, key: str):
    """What tells rows apart that have one key and different texts."""
    return F.xxhash64(docs[key], docs["text"].cast("string"))


def _joint_counts(batches):
    both, n = np.zeros((BITS, BITS)), 0
    for batch in batches:
        fp = np.asarray(batch.column(0)).view(np.uint64)
        bits = np.unpackbits(fp.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
        both += bits.T @ bits
        n += len(fp)
    if n:
        yield pa.RecordBatch.from_pydict({"cell": np.arange(BITS * BITS + 1), "n": np.append(both.ravel(), n).astype(np.int64)})


def parts_for(n: int, radius: int = RADIUS) -> int:
    """How many partitions cost least for ``n`` fingerprints of evenly spread bits: probes and the candidates they meet."""

    def cost(parts):
        width = BITS // parts
        probes = [len(near_values(width, t)) for t in range(radius + 1)]
        best = allocate(np.array([[[0.0, *(k * (1 + n / 2.0**width) for k in probes)]] * parts]), radius - parts + 1)[1]
        return best[0]

    return min(range(2, radius + 2), key=lambda p: (cost(p), p))


def partition_bits(distinct: DataFrame, parts: int = RADIUS + 1) -> list[list[int]]:
    """Bits by partition, correlated ones together; joint counts are summed over all distinct fingerprints."""
    sums = distinct.select("fp").mapInArrow(Lean(_joint_counts), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    table = np.zeros(BITS * BITS + 1)
    for r in sums:  # 4097 numbers, whatever the input
        table[r["cell"]] = r["n"]
    n = max(table[-1], 1)
    joint = table[:-1].reshape(BITS, BITS) / n
    mean = np.diag(joint)
    spread = np.sqrt(np.maximum(mean * (1 - mean), 1e-9))
    tie = np.abs((joint - np.outer(mean, mean)) / np.outer(spread, spread))
    np.fill_diagonal(tie, 0)
    free, groups = set(range(BITS)), []
    for left in range(parts, 0, -1):
        room = -(-len(free) // left)
        order = sorted(free)
        group = [max(order, key=lambda b: (tie[b, order].sum(), -b))]
        free.remove(group[0])
        while len(group) < room:
            b = max(sorted(free), key=lambda b: tie[b, group].sum())
            group.append(b)
            free.remove(b)
        groups.append(sorted(group))
    return groups


def gather(fp: np.ndarray, bits: list[int]) -> np.ndarray:
    """The value of a partition: its bits side by side."""
    out = np.zeros(len(fp), np.uint64)
    for i, b in enumerate(bits):
        out |= (fp >> np.uint64(b) & ONE) << np.uint64(i)
    return out


def cell_of(value: np.ndarray) -> np.ndarray:
    return ((value * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64)


class _Values:
    def __init__(self, groups):
        self.groups = groups

    def __call__(self, batches):
        for batch in batches:
            fp = np.asarray(batch.column(0)).view(np.uint64)
            for p, bits in enumerate(self.groups):
                yield pa.RecordBatch.from_pydict({"cell": p * CELLS + cell_of(gather(fp, bits))})


def count_cells(distinct: DataFrame, groups) -> np.ndarray:
    """How many distinct fingerprints fall in each of 65536 cells of each partition: the cost estimates."""
    rows = distinct.select("fp").mapInArrow(Lean(_Values(groups)), "cell long").groupBy("cell").agg(F.count("*").alias("n")).toPandas()
    table = np.zeros(len(groups) * CELLS, np.int64)
    table[rows["cell"].to_numpy(np.int64)] = rows["n"]
    return table.reshape(len(groups), CELLS)


def allocate(costs: np.ndarray, total: int) -> tuple[np.ndarray, np.ndarray]:
    """Thresholds by partition, from -1 up, that sum to ``total`` at the least cost, and that cost; one row each.

    ``costs[row, partition, t + 1]`` is the cost of threshold t.  The table runs over partitions and the
    sum so far; ties go to the lower threshold of the later partition.
    """
    rows, parts, levels = costs.shape
    span = total + parts + 1  # sums are kept shifted by the number of partitions done
    best = np.full((rows, span), np.inf)
    best[:, 0] = 0
    picks = []
    for p in range(parts):
        new, pick = np.full((rows, span), np.inf), np.zeros((rows, span), np.int8)
        for step in range(levels):
            shifted = np.full((rows, span), np.inf)
            shifted[:, step:] = best[:, : span - step] + costs[:, p, step, None]
            better = shifted < new
            new[better], pick[better] = shifted[better], step
        best = new
        picks.append(pick)
    out, at = np.zeros((rows, parts), np.int64), np.full(rows, total + parts)
    for p in reversed(range(parts)):
        step = picks[p][np.arange(rows), at]
        out[:, p], at = step.astype(np.int64) - 1, at - step
    return out, best[:, total + parts]


def near_values(width: int, radius: int) -> np.ndarray:
    """Masks of at most ``radius`` set bits."""
    return np.array([sum(1 << b for b in c) for r in range(radius + 1) for c in combinations(range(width), r)], np.uint64)


#: Roles of a row in a bucket: held only, probing from elsewhere, held and probing; and, in no bucket, taking flips.
HELD, PROBE, BOTH, FLIP = 0, 1, 2, 3


class _Postings:
    """Distinct fingerprints -> ``(bucket, fp, role)`` by partition value."""

    def __init__(self, groups, cells, radius: int, most: float):
        self.groups, self.cells, self.radius, self.most = groups, cells, radius, most
        self.masks = [[near_values(len(bits), r) for r in range(radius + 1)] for bits in groups]
        # A cell's fingerprints lie on so many values of its partition.
        self.share = [min(1.0, CELLS / 2.0 ** len(bits)) for bits in groups]

    def thresholds(self, values) -> tuple[np.ndarray, np.ndarray]:
        n, levels = len(values[0]), self.radius + 2
        costs = np.zeros((n, len(values), levels))
        for p, v in enumerate(values):
            single = [self.cells[p][cell_of(v ^ m)] * self.share[p] for m in self.masks[p][1]]
            costs[:, p, 1] = single[0] + 1.0
            costs[:, p, 2] = np.sum(single, axis=0) + len(single)
            for r in range(2, self.radius + 1):  # further out, by the mean occupancy of the value space
                costs[:, p, r + 1] = costs[:, p, 2] + (1.0 + self.cells[p].mean() * self.share[p]) * len(self.masks[p][r])
        return allocate(costs, self.radius - len(values) + 1)

    def __call__(self, batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1 << 14):
                fp = np.asarray(batch.column(0).slice(at, 1 << 14)).view(np.uint64)
                values = [gather(fp, bits) for bits in self.groups]
                chosen, cost = self.thresholds(values)
                chosen[cost > self.most] = -1
                if (cost > self.most).any():
                    yield self.rows(0, np.zeros((cost > self.most).sum(), np.uint64), fp[cost > self.most], FLIP)
                for p, v in enumerate(values):
                    yield self.rows(p, v, fp, np.where(chosen[:, p] >= 0, BOTH, HELD).astype(np.int8))
                    for t in range(1, self.radius + 1):
                        who = chosen[:, p] == t
                        if who.any():
                            for m in self.masks[p][t][1:]:
                                yield self.rows(p, v[who] ^ m, fp[who], PROBE)

    def rows(self, p, value, fp, role):
        n = len(fp)
        return pa.RecordBatch.from_pydict({"bucket": (value.astype(np.int64) * len(self.groups) + p), "fp": fp.view(np.int64), "role": np.broadcast_to(np.int8(role), n)})


def distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a[:, None] ^ b[None, :])


def forest(fp: np.ndarray, role: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """A spanning forest of the links within a bucket between those that probe and those that it holds."""
    members = np.unique(fp[role != PROBE])
    every = np.concatenate([members, np.setdiff1d(fp[role == PROBE], members)])
    probing = np.isin(every, fp[role != HELD])
    parent = list(range(len(every)))

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    edges = []
    for at in range(0, len(every), 512):
        close = (distance(every[at : at + 512], members) <= radius) & probing[at : at + 512, None]
        for i, j in zip(*np.nonzero(close), strict=True):
            a, b = root(i + at), root(j)
            if a != b:
                parent[a] = b
                edges.append((int(every[i + at].view(np.int64)), int(members[j].view(np.int64))))
    return edges


class _Verify:
    """Rows sorted by bucket -> links of each bucket; a bucket may run over several batches."""

    def __init__(self, radius: int):
        self.radius = radius

    def __call__(self, batches):
        rest = None
        for batch in batches:
            bucket, fp, role = (np.asarray(batch.column(i)) for i in range(3))
            if rest is not None:
                bucket, fp, role = (np.concatenate(x) for x in zip(rest, (bucket, fp, role), strict=True))
            if not len(bucket):
                continue
            last = np.searchsorted(bucket, bucket[-1])
            if last:
                yield from self.close(bucket[:last], fp[:last], role[:last])
            rest = bucket[last:], fp[last:], role[last:]
        if rest is not None:
            yield from self.close(*rest)

    def close(self, bucket, fp, role):
        starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        stops = np.r_[starts[1:], len(bucket)]
        out = []
        for a, b in zip(starts.tolist(), stops.tolist(), strict=True):
            if b - a > 1:
                out += forest(fp[a:b].view(np.uint64), role[a:b], self.radius)
        if out:
            e = np.array(out, np.int64)
            yield pa.RecordBatch.from_pydict({"a": e[:, 0], "b": e[:, 1]})


def flipped(rows: DataFrame, folder: str) -> DataFrame:
    """Links among ``rows(fp)`` by single flips: their closure is that of all pairs that differ in 1 or 2 bits."""
    masks = F.array(F.lit(0).cast("long"), *[F.lit(1 << b if b < 63 else -(1 << 63)).cast("long") for b in range(BITS)])
    met = rows.select("fp", F.explode(F.transform(masks, lambda m: F.col("fp").bitwiseXOR(m))).alias("near"))
    low = met.groupBy("near").agg(F.min("fp").alias("a"), F.max("fp").alias("z"), F.count("*").alias("n")).where("n > 1")
    low = spill(low, folder)
    pairs = low.where("n = 2").select("a", F.col("z").alias("b"))
    star = met.join(low.where("n > 2").select("near", "a"), "near").where("fp <> a").select("a", F.col("fp").alias("b"))
    return pairs.union(star)


def links(distinct: DataFrame, folder: str, *, radius: int = RADIUS, parts: int | None = None, most: int = FLIPS) -> DataFrame:
    """``distinct(fp)`` -> ``(a, b)``: links whose closure is that of all pairs within ``radius`` bits.

    No bucket of more than ``most`` members is probed: estimates steer thresholds away from it, and where they
    erred, counts tell, and those that would probe it take flips.
    """
    if radius != RADIUS:
        raise ValueError("the way by flips is exact for two bits")
    groups = partition_bits(distinct, parts or parts_for(distinct.count(), radius))
    cells = count_cells(distinct, groups)
    posted = spill(distinct.select("fp").mapInArrow(Lean(_Postings(groups, cells, radius, most)), "bucket long, fp long, role byte"), folder)
    inside = posted.where(F.col("role") != FLIP)
    held = F.count(F.when(F.col("role") != PROBE, 1))
    sizes = inside.groupBy("bucket").agg(held.alias("held"), F.count("*").alias("n"), F.max(F.col("role") != HELD).alias("probed"))
    busy = spill(sizes.where("probed and held > 0 and n > 1").select(F.col("bucket").alias("of"), "held"), folder)
    met = inside.join(busy, F.col("bucket") == F.col("of"))
    pairs = met.where(F.col("held") <= most).select("bucket", "fp", "role").repartition("bucket").sortWithinPartitions("bucket").mapInArrow(Lean(_Verify(radius)), "a long, b long")
    misled = met.where((F.col("held") > most) & (F.col("role") != HELD)).select("fp")
    crowd = spill(posted.where(F.col("role") == FLIP).select("fp").union(misled).distinct(), folder)
    return spill(pairs.union(flipped(crowd, folder)), folder)


def near_duplicates(docs: DataFrame, *, key: str = "doc_id", words: int = 3, radius: int = RADIUS) -> DataFrame:
    """``(key, row, fp, component)`` for each row of ``docs``; component is the smallest key that links reach.

    Texts without words have fingerprint 0 and link like any other.  A null key never is a component's
    name unless nothing else is in it; repeated rows share their fingerprint and component.
    """
    folder = shared_dir(docs.sparkSession, "simhash")
    rows = spill(fingerprints(docs, key=key, words=words), folder)
    nodes = spill(rows.groupBy("fp").agg(F.min(key).alias("least")).withColumnRenamed("fp", "node"), folder)
    found = links(nodes.select(F.col("node").alias("fp")), folder, radius=radius)
    named = spill(least_in_component(nodes, found, folder), folder)
    return rows.join(named, rows["fp"] == named["node"]).select(key, "row", "fp", "component")


def keep_one(docs: DataFrame, *, key: str = "doc_id", near: bool = False) -> DataFrame:
    """``docs`` with one row of each near-duplicate group: that with the smallest key.

    Groups are those of ``near_duplicates``; of what they leave, ``near`` also drops texts that share 0.8 of
    their five-word shingles with a kept one (``nearcopies``).  Rows without a key stay; of repeated rows,
    and of different texts of a group under one key, one stays.
    """
    folder = shared_dir(docs.sparkSession, "simhash-kept")
    found = spill(near_duplicates(docs, key=key).select(F.col(key).alias("__id"), F.col("row").alias("__row"), "component").where("__id is not null"), folder)
    picks = spill(found.where("__id = component").groupBy(F.col("component").alias("of")).agg(F.min("__row").alias("pick")), folder)
    gone = found.join(picks, F.col("component") == F.col("of")).where("__row <> pick").select("__row").distinct()
    gone = spill(gone, folder)
    left = lambda rows, gone: rows.join(gone, F.col("__of") == F.col("__row"), "left_anti")
    stay = left(docs.withColumn("__of", row_of(docs, key)), gone)
    if found.groupBy("__row").count().where("count > 1").limit(1).count():
        stay = stay.where(F.col(key).isNull()).unionByName(stay.where(F.col(key).isNotNull()).dropDuplicates(["__of"]))
    if near:
        rows = stay.where(F.col(key).isNotNull()).select(F.col("__of").alias("row"), F.col(key).alias("key"), "text")
        stay = left(stay, later_copies(rows, folder).withColumnRenamed("row", "__row"))
    return stay.drop("__of")
