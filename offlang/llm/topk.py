"""Exact top-k by inner product through a pivot-distance index.

Each vector is keyed by its nearest pivot and the distance to it, sorted by that key and packed into annuli
of one pivot.  By the triangle inequality a query at distance d from the pivot is at least ``gap`` away from
every vector of an annulus, so their inner product is at most (|q|^2 + |x|^2 - gap^2) / 2; and it is at most
q.p + |q| |x - p|.  Blocks of queries meet their most promising annuli first, which tightens what a result must reach.
Only annuli that may still hold one are then fetched, highest bound first, and a task stops at the first
annulus whose bound, and so every later one's, is too low.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.storage import shared_dir, spill

SAFE = 2.0**52
NONE = np.iinfo(np.int64).min


def clean_vectors(df: DataFrame, *, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """``(key, v array<double>)`` of rows whose vector is there and has only finite components."""
    v = F.col(vector).cast("array<double>")
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return df.select(F.col(key), v.alias("v")).where(F.col("v").isNotNull() & ~F.coalesce(bad, F.lit(False)))


def quantised(df: DataFrame, factor: float = 64.0, **names) -> DataFrame:
    """Components turned into floor(factor x component), kept as doubles that hold integers."""
    return clean_vectors(df, **names).withColumn("v", F.transform("v", lambda x: F.floor(x * factor).cast("double")))


def matrix(column, width: int) -> np.ndarray:
    """A list column as rows of ``width`` numbers; shorter vectors end in zeros."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = np.diff(np.asarray(column.offsets))
    flat = np.asarray(column.flatten(), np.float64)
    if (sizes == width).all():
        return flat.reshape(-1, width)
    out = np.zeros((len(sizes), width))
    out[np.arange(width) < sizes[:, None]] = flat
    return out


def pack(a: np.ndarray) -> bytes:
    small = a.astype(np.int16)
    if len(a) and (small == a).all():
        return b"h" + small.tobytes()
    return b"d" + np.ascontiguousarray(a, np.float64).tobytes()


def unpack(b: bytes, width: int) -> np.ndarray:
    kind = np.int16 if b[:1] == b"h" else np.float64
    return np.frombuffer(b, kind, offset=1).reshape(-1, width).astype(np.float64)


def scores_of(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Exact integer inner products; beyond 2**52 by unbounded integers, held within 64 bits."""
    reach = np.abs(q).max(initial=0) * np.abs(x).sum(axis=1).max(initial=0)
    if reach < SAFE:
        return (q @ x.T).astype(np.int64)
    wide = np.array([[int(v) for v in r] for r in q.tolist()], object) @ np.array([[int(v) for v in r] for r in x.tolist()], object).T
    return np.clip(wide, -(2**63), 2**63 - 1).astype(np.int64)


class Space:
    """The vectors' width, the pivots and a sample of real vectors (all bounded)."""

    def __init__(self, width: int, sample: np.ndarray, ids: np.ndarray, pivots: int):
        self.width, self.sample, self.ids = width, sample, ids
        chosen = [0] if len(sample) else []
        gap = ((sample - sample[0]) ** 2).sum(1) if chosen else None
        while len(chosen) < min(pivots, len(sample)) and gap.max() > 0:  # farthest-first
            chosen.append(int(gap.argmax()))
            gap = np.minimum(gap, ((sample - sample[chosen[-1]]) ** 2).sum(1))
        self.pivots = sample[chosen]

    def to_pivots(self, x: np.ndarray) -> np.ndarray:
        p = self.pivots
        return np.sqrt(np.maximum((x * x).sum(1)[:, None] + (p * p).sum(1) - 2 * x @ p.T, 0))


class _Keys:
    def __init__(self, space: Space):
        self.space = space

    def __call__(self, batches):
        for b in batches:
            d = self.space.to_pivots(matrix(b.column(1), self.space.width))
            near = d.argmin(1)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(near.astype(np.int32)), pa.array(d[np.arange(len(d)), near])], ["id", "v", "pivot", "dist"])


class _Pack:
    """Rows sorted by (pivot, dist, id) -> blocks; of one pivot each if they are to be kept apart."""

    def __init__(self, width: int, rows: int, apart: bool):
        self.width, self.rows, self.apart = width, rows, apart

    def __call__(self, batches):
        held: list = []
        pivot = None

        def block():
            ids, vs, ds = zip(*held, strict=True)
            m = np.array(vs)
            return pa.RecordBatch.from_pydict({"pivot": pa.array([pivot], pa.int32()), "low": [min(ds)], "high": [max(ds)], "square": [float((m * m).sum(1).max())], "n": pa.array([len(ids)], pa.int32()), "ids": [np.array(ids, np.int64).tobytes()], "vectors": [pack(m)]})

        for b in batches:
            m = matrix(b.column(1), self.width)
            for i, (p, d, x) in enumerate(zip(b.column(2).to_pylist(), b.column(3).to_pylist(), b.column(0).to_pylist(), strict=True)):
                if held and ((self.apart and p != pivot) or len(held) >= self.rows):
                    yield block()
                    held = []
                pivot = p
                held.append((x, m[i], d))
        if held:
            yield block()


BLOCK = "pivot int, low double, high double, square double, n int, ids binary, vectors binary"
STATE = "query long, ids binary, vectors binary, bounds binary, best binary"


def packed(rows: DataFrame, space: Space, size: int, folder: str, apart: bool = True) -> DataFrame:
    keyed = rows.mapInArrow(_Keys(space), "id long, v array<double>, pivot int, dist double")
    order = ["pivot", "dist", "id"]
    made = keyed.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(_Pack(space.width, size, apart), BLOCK)
    return spill(made.withColumn("block", F.monotonically_increasing_id()), folder)


class _Begin:
    """Query blocks -> the state of their search: scores that k rows are sure to reach, and no results yet."""

    def __init__(self, space: Space, k: int):
        self.space, self.k = space, k

    def __call__(self, batches):
        s = self.space
        for b in batches:
            for n, ids, vectors in zip(b["block"].to_pylist(), b["ids"].to_pylist(), b["vectors"].to_pylist(), strict=True):
                bounds = first_bound(s, np.frombuffer(ids, np.int64), unpack(vectors, s.width), self.k)
                yield pa.RecordBatch.from_pydict({"query": [n], "ids": [ids], "vectors": [vectors], "bounds": [bounds.tobytes()], "best": [b""]})


def first_bound(s: Space, ids: np.ndarray, q: np.ndarray, k: int) -> np.ndarray:
    """A score that k rows other than the query itself are sure to reach."""
    if len(s.sample) <= k:
        return np.full(len(q), NONE)
    own = scores_of(q, s.sample)
    own[ids[:, None] == s.ids[None, :]] = NONE
    return np.partition(own, len(s.sample) - k, axis=1)[:, len(s.sample) - k]


class _Reach:
    """States -> for each pivot, what bounds the block's inner products with an annulus, and the least score wanted."""

    def __init__(self, space: Space):
        self.space = space

    def __call__(self, batches):
        s = self.space
        for b in batches:
            for n, vectors, bounds in zip(b["query"].to_pylist(), b["vectors"].to_pylist(), b["bounds"].to_pylist(), strict=True):
                q = unpack(vectors, s.width)
                d, along, square = s.to_pivots(q), q @ s.pivots.T, float((q * q).sum(1).max())
                least = int(np.frombuffer(bounds, np.int64).min())
                k = len(s.pivots)
                yield pa.RecordBatch.from_pydict({"query": np.full(k, n), "at": np.arange(k, dtype=np.int32), "near": d.min(0), "far": d.max(0), "along": along.max(0), "q_square": np.full(k, square), "least": np.full(k, least)})


REACH = "query long, at int, near double, far double, along double, q_square double, least long"


def top_of(reach: DataFrame, index: DataFrame) -> DataFrame:
    """Annuli with the query blocks that may find a result in them: ``top`` bounds the score."""
    gap = F.greatest(F.col("low") - F.col("far"), F.col("near") - F.col("high"), F.lit(0.0))
    apart = (F.col("q_square") + F.col("square") - gap * gap) / 2
    along = F.col("along") + F.sqrt("q_square") * F.col("high")
    top = F.least(apart, along) + 1e-9 * (F.col("q_square") + F.col("square")) + 1e-6
    met = index.select("block", "pivot", "low", "high", "square").join(reach, F.col("pivot") == F.col("at"))
    return met.select("query", "block", top.alias("top"), "least").where("top >= least").drop("least")


class _Search:
    """A state, then its annuli by falling bound -> the state after them; it stops where no later one can help."""

    def __init__(self, space: Space, k: int):
        self.space, self.k = space, k

    def __call__(self, batches):
        s, state, now = self.space, None, None
        for b in batches:
            columns = [b[c] for c in ("query", "shard", "annulus", "top", "pivot", "low", "high", "square", "ids", "vectors", "bounds")]
            for query, shard, annulus, top, pivot, low, high, square, ids, vectors, bounds in zip(*columns, strict=True):
                key = query.as_py(), shard.as_py()
                if not annulus.is_valid:
                    if state:
                        yield self.row(state)
                    q, bound = unpack(vectors.as_py(), s.width), np.frombuffer(bounds.as_py(), np.int64).copy()
                    none = np.zeros(0, np.int64)
                    now, state = key, {"query": key[0], "ids": ids.as_py(), "vectors": vectors.as_py(), "q": q, "id": np.frombuffer(ids.as_py(), np.int64), "d": s.to_pivots(q), "along": q @ s.pivots.T, "square": (q * q).sum(1), "bound": bound, "best": (none, none, none)}
                elif key != now:
                    raise ValueError("an annulus came without its query block")
                elif top.as_py() >= state["bound"].min():
                    self.visit(state, pivot.as_py(), low.as_py(), high.as_py(), square.as_py(), ids.as_py(), vectors.as_py())
        if state:
            yield self.row(state)

    def visit(self, st, pivot, low, high, square, ids, vectors):
        d = st["d"][:, pivot]
        gap = np.maximum(np.maximum(low - d, d - high), 0)
        top = np.minimum((st["square"] + square - gap * gap) / 2, st["along"][:, pivot] + np.sqrt(st["square"]) * high)
        live = np.flatnonzero(top + 1e-9 * (st["square"] + square) + 1e-6 >= st["bound"])
        if not len(live):
            return
        ids = np.frombuffer(ids, np.int64)
        got = scores_of(st["q"][live], unpack(vectors, self.space.width))
        fit = (got >= st["bound"][live, None]) & (ids[None, :] != st["id"][live][:, None])
        i, j = np.nonzero(fit)
        if not len(i):
            return
        row, score, vec = (np.concatenate(x) for x in zip(st["best"], (live[i], got[i, j], ids[j]), strict=True))
        order = np.lexsort((vec, ~score, row))  # ~score falls as score rises, without overflow
        row, score, vec = row[order], score[order], vec[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row)
        keep = rank < self.k
        st["best"] = row[keep], score[keep], vec[keep]
        kth = rank == self.k - 1
        st["bound"][row[kth]] = np.maximum(st["bound"][row[kth]], score[kth])

    @staticmethod
    def row(st):
        return pa.RecordBatch.from_pydict({"query": [st["query"]], "ids": [st["ids"]], "vectors": [st["vectors"]], "bounds": [st["bound"].tobytes()], "best": [np.array(st["best"], np.int64).tobytes()]})


def _results(batches):
    for b in batches:
        for query, ids, best in zip(b["query"].to_pylist(), b["ids"].to_pylist(), b["best"].to_pylist(), strict=True):
            row, score, vec = np.frombuffer(best, np.int64).reshape(3, -1)
            yield pa.RecordBatch.from_pydict({"query": np.full(len(row), query), "row": row, "query_id": np.frombuffer(ids, np.int64)[row], "vec_id": vec, "score": score})


class Index:
    """The annuli of all rows, the blocks of all queries, and the two waves in which they meet."""

    def __init__(self, vectors: DataFrame, is_query, *, k=20, key="vec_id", vector="embedding", factor=64.0, pivots=48, sample=2048, annulus=512, block=512, first=16, shard=64):
        spark = vectors.sparkSession
        self.k, self.first, self.shard, self.folder = k, first, shard, shared_dir(spark, "topk")
        rows = quantised(vectors, factor, key=key, vector=vector).where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"), "v", is_query.alias("q"))
        rows = spill(rows, self.folder)
        width = rows.agg(F.max(F.size("v")).alias("width")).first()["width"]
        self.space = None
        if width is None:
            return
        width = max(width, 1)
        # Ranks first: only they come from every task, the vectors from the chosen rows alone.
        last = rows.select(F.xxhash64("id").alias("h")).distinct().orderBy("h").limit(sample).agg(F.max("h").alias("h")).first()["h"]
        some = rows.where(F.xxhash64("id") <= last).groupBy("id").agg(F.first("v").alias("v")).orderBy("id").toPandas()
        m = np.zeros((len(some), width))
        for i, v in enumerate(some["v"]):
            m[i, : len(v)] = v
        self.space = Space(width, m, some["id"].to_numpy(np.int64), pivots)
        self.index = packed(rows.select("id", "v"), self.space, annulus, self.folder)
        asked = packed(rows.where("q").select("id", "v"), self.space, block, self.folder, apart=False)
        self.states = spill(asked.mapInArrow(_Begin(self.space, k), STATE), self.folder)
        self.pairs = spill(top_of(self.reach(self.states), self.index), self.folder)
        best = Window.partitionBy("query").orderBy(F.desc("top"), "block")
        self.near = spill(self.pairs.withColumn("place", F.row_number().over(best)).where(F.col("place") <= first).select("query", "block", "top"), self.folder)
        self.after = spill(self.visit(self.states, self.near.withColumn("shard", F.lit(0).cast("long"))), self.folder)
        rest = top_of(self.reach(self.after), self.index).join(self.near.select("query", "block"), ["query", "block"], "left_anti")
        self.rest = spill(rest.withColumn("shard", F.pmod(F.xxhash64("block"), F.lit(max(1, -(-self.index.count() // shard))).cast("long"))), self.folder)

    def reach(self, states: DataFrame) -> DataFrame:
        return states.mapInArrow(_Reach(self.space), REACH)

    def visit(self, states: DataFrame, pairs: DataFrame) -> DataFrame:
        """States after their pairs; each shard of a block's annuli is a task's work and gives a state of its own."""
        none = [F.lit(None).cast(t).alias(c) for c, t in (("annulus", "long"), ("top", "double"), ("pivot", "int"), ("low", "double"), ("high", "double"), ("square", "double"))]
        lead = states.join(pairs.select("query", "shard").distinct(), "query").select("query", "shard", *none, "ids", "vectors", "bounds")
        rows = pairs.join(self.index, "block").select("query", "shard", F.col("block").alias("annulus"), "top", "pivot", "low", "high", "square", "ids", "vectors", F.lit(None).cast("binary").alias("bounds"))
        feed = lead.union(rows).repartition("query", "shard").sortWithinPartitions("query", "shard", F.col("annulus").isNotNull(), F.desc("top"), "annulus")
        return feed.mapInArrow(_Search(self.space, self.k), STATE)

    def results(self) -> DataFrame:
        found = self.after.union(self.visit(self.after, self.rest)).mapInArrow(_results, "query long, row long, query_id long, vec_id long, score long")
        best = Window.partitionBy("query", "row").orderBy(F.desc("score"), "vec_id")
        return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= self.k).select("query_id", "rank", "vec_id", "score")

    def shares(self) -> dict[str, float]:
        """How many pairs of a query block and an annulus there are, and the shares left by the first bounds and fetched by each wave."""
        n = self.states.count() * self.index.count()
        return {"pairs": n, **{name: df.count() / max(n, 1) for name, df in (("left", self.pairs), ("near", self.near), ("rest", self.rest))}}


def top_k(vectors: DataFrame, is_query, **how) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k rows of highest integer inner product with each query row.

    Queries are the rows where ``is_query`` holds, candidates all others; ties go to the smaller key.
    Vectors that are null or hold null or non-finite components take no part; shorter ones end in zeros.
    Ids are longs; rows without an id take no part, rows with the query's id are the query, and of several
    rows with one id each is a candidate.  The pivots come from ``sample`` hash-ranked rows, which also give
    each query its first bound.  ``how`` goes to ``Index``.
    """
    index = Index(vectors, is_query, **how)
    if index.space is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return index.results()
