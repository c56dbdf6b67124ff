"""A quality classifier: random-indexing word vectors, pooled per document, and a two-layer network.

Every word hashes to one of a fixed number of buckets.  A bucket has a sparse random index vector; its
word vector is the sum of the index vectors that stand next to it anywhere in the corpus (all rows, no
labels).  A document is the mean and the spread of its words' vectors.  A numpy network with one hidden
layer learns the label from a bounded sample of labelled rows, and a temperature, fitted on rows set
aside, turns its output into calibrated probabilities.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.llm.lean import Lean

TOKEN = re.compile(r"\w+|[^\w\s]+")
BUCKETS, WIDTH, BAND = 1 << 15, 64, 256
FEATURES = 2 * WIDTH + 2


def index_vectors(seed: int = 7, nonzero: int = 8) -> np.ndarray:
    """Sparse random signs, one row a bucket."""
    rng = np.random.default_rng(seed)
    out = np.zeros((BUCKETS, WIDTH), np.float32)
    at = rng.random((BUCKETS, WIDTH)).argpartition(nonzero, axis=1)[:, :nonzero]
    np.put_along_axis(out, at, rng.choice(np.array([-1, 1], np.float32), (BUCKETS, nonzero)), axis=1)
    return out


class Words:
    """Texts -> bucket numbers, through a bounded table of words already hashed."""

    def __init__(self, limit: int = 300_000):
        self.known, self.limit = {}, limit

    def __call__(self, text: str | None) -> np.ndarray:
        tokens = TOKEN.findall(text or "")
        known = self.known
        try:
            return np.fromiter(map(known.__getitem__, tokens), np.int64, len(tokens))
        except KeyError:
            if len(known) > self.limit:
                known.clear()
            for t in tokens:
                if t not in known:
                    known[t] = zlib.crc32(t.encode()) % BUCKETS
        return np.fromiter(map(known.__getitem__, tokens), np.int64, len(tokens))


class _Contexts:
    """Texts -> packed sums of neighbours' index vectors by band of buckets; sums stay in one bounded table."""

    def __init__(self, window: int, salts: int):
        self.window, self.salts = window, salts

    def __call__(self, batches):
        words, index = Words(), index_vectors()
        total = np.zeros((BUCKETS, WIDTH), np.float32)
        count = np.zeros(BUCKETS, np.int64)
        pairs: list[np.ndarray] = []
        held = part = 0
        for batch in batches:
            part = batch.column(1)[0].as_py() if batch.num_rows else part
            for x in batch.column(0):
                ids = words(x.as_py())
                count += np.bincount(ids, minlength=BUCKETS) if len(ids) > 4096 else 0
                if len(ids) <= 4096:
                    np.add.at(count, ids, 1)
                for step in range(1, self.window + 1):
                    if len(ids) > step:
                        pairs.append(ids[:-step] * BUCKETS + ids[step:])
                        held += len(ids) - step
                if held > 1 << 20:
                    self.add(total, index, pairs)
                    pairs, held = [], 0
        if held:
            self.add(total, index, pairs)
        used = np.flatnonzero(count)
        for band in np.unique(used // BAND):
            rows = used[used // BAND == band]
            yield pa.RecordBatch.from_pydict({"band": pa.array([int(band)], pa.int32()), "salt": pa.array([part % self.salts], pa.int32()), "rows": [rows.astype(np.int32).tobytes()], "n": [count[rows].tobytes()], "sums": [total[rows].astype(np.float32).tobytes()]})

    @staticmethod
    def add(total, index, pairs):
        key, n = np.unique(np.concatenate(pairs), return_counts=True)
        left, right = key // BUCKETS, key % BUCKETS
        for own, other in ((left, right), (right, left)):
            if own is right:
                order = np.argsort(own, kind="stable")
                own, other, n = own[order], other[order], n[order]
            for a in range(0, len(own), 1 << 16):
                o = own[a : a + (1 << 16)]
                starts = np.flatnonzero(np.r_[True, o[1:] != o[:-1]])
                part = index[other[a : a + (1 << 16)]] * n[a : a + (1 << 16), None].astype(np.float32)
                total[o[starts]] += np.add.reduceat(part, starts, axis=0)


PARTIAL = "band int, salt int, rows binary, n binary, sums binary"


def _merge(batches):
    held: dict = {}
    for batch in batches:
        for band, rows, n, sums in zip(*(batch.column(c) for c in (0, 2, 3, 4)), strict=True):
            band = band.as_py()
            rows = np.frombuffer(rows.as_py(), np.int32)
            count, total = held.setdefault(band, (np.zeros(BAND, np.int64), np.zeros((BAND, WIDTH), np.float64)))
            count[rows - band * BAND] += np.frombuffer(n.as_py(), np.int64)
            total[rows - band * BAND] += np.frombuffer(sums.as_py(), np.float32).reshape(-1, WIDTH)
    for band, (count, total) in held.items():
        rows = np.flatnonzero(count)
        yield pa.RecordBatch.from_pydict({"band": pa.array([band], pa.int32()), "salt": pa.array([0], pa.int32()), "rows": [(rows + band * BAND).astype(np.int32).tobytes()], "n": [count[rows].tobytes()], "sums": [total[rows].astype(np.float32).tobytes()]})


def word_vectors(docs: DataFrame, *, window: int = 2, salts: int = 16) -> np.ndarray:
    """Unit word vectors by bucket, from every text.

    Partial sums meet by (band, salt), then by band; what reaches the driver is the table itself, whose
    size is fixed (8 MB).  Buckets that no word falls in stay zero.
    """
    parts = docs.select(F.col("text").cast("string"), F.spark_partition_id().alias("part")).mapInArrow(Lean(_Contexts(window, salts)), PARTIAL)
    for keys in (["band", "salt"], ["band"]):
        parts = parts.repartition(*keys).mapInArrow(Lean(_merge), PARTIAL)
    table, count = np.zeros((BUCKETS, WIDTH)), np.zeros(BUCKETS)
    for r in parts.select("rows", "n", "sums").collect():
        rows = np.frombuffer(r["rows"], np.int32)
        count[rows] = np.frombuffer(r["n"], np.int64)
        table[rows] = np.frombuffer(r["sums"], np.float32).reshape(-1, WIDTH)
    norm = np.sqrt((table * table).sum(1))
    norm[norm == 0] = 1
    return (table / norm[:, None]).astype(np.float32)


def pool(ids: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """A document: mean and spread of its word vectors, its length, and how many of its words differ."""
    if not len(ids):
        return np.zeros(FEATURES, np.float32)
    which, n = np.unique(ids, return_counts=True)
    w = (n / len(ids)).astype(np.float32)
    v = vectors[which]
    mean = w @ v
    spread = np.sqrt(np.maximum(w @ (v * v) - mean * mean, 0))
    return np.concatenate([mean, spread, [np.log1p(len(ids)), len(which) / len(ids)]]).astype(np.float32)


class Network:
    """Two layers, trained by Adam on cross-entropy, with a temperature fitted on rows set aside."""

    def __init__(self, hidden: int = 32, epochs: int = 60, rate: float = 3e-3, seed: int = 11):
        self.hidden, self.epochs, self.rate, self.seed = hidden, epochs, rate, seed
        self.temperature, self.prior = 1.0, 0.5
        self.p = None

    def fit(self, x: np.ndarray, y: np.ndarray) -> Network:
        if len(y) == 0 or y.min() == y.max():
            self.prior = float(y.mean()) if len(y) else 0.5
            return self
        rng = np.random.default_rng(self.seed)
        order = rng.permutation(len(y))
        aside = order[: max(1, len(y) // 5)]
        use = order[len(aside) :]
        self.mean, self.scale = x[use].mean(0), x[use].std(0) + 1e-6
        z = (x - self.mean) / self.scale
        f, h = x.shape[1], self.hidden
        p = [rng.normal(0, 1 / np.sqrt(f), (f, h)), np.zeros(h), rng.normal(0, 1 / np.sqrt(h), h), np.zeros(1)]
        m, v = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p]
        step = 0
        for _ in range(self.epochs):
            rng.shuffle(use)
            for a in range(0, len(use), 128):
                i = use[a : a + 128]
                hid = np.maximum(z[i] @ p[0] + p[1], 0)
                d = (1 / (1 + np.exp(-(hid @ p[2] + p[3]))) - y[i]) / len(i)
                back = np.outer(d, p[2]) * (hid > 0)
                grads = [z[i].T @ back + 1e-4 * p[0], back.sum(0), hid.T @ d + 1e-4 * p[2], d.sum(keepdims=True)]
                step += 1
                for k, g in enumerate(grads):
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v[k] = 0.999 * v[k] + 0.001 * g * g
                    p[k] -= self.rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        self.p = p
        logit, target = self.logit(x[aside]), y[aside]
        loss = lambda t: np.logaddexp(0, -np.where(target > 0, 1, -1) * logit / t).mean()
        self.temperature = float(min(np.geomspace(0.25, 8, 61), key=loss))
        return self

    def logit(self, x: np.ndarray) -> np.ndarray:
        z = (x - self.mean) / self.scale
        return np.maximum(z @ self.p[0] + self.p[1], 0) @ self.p[2] + self.p[3]

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.p is None:
            return np.full(len(x), self.prior)
        return 1 / (1 + np.exp(-np.clip(self.logit(x) / self.temperature, -40, 40)))


class _Features:
    def __init__(self, vectors):
        self.vectors = vectors

    def __call__(self, batches):
        words = Words()
        for b in batches:
            x = [pool(words(t.as_py()), self.vectors).tobytes() for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(x, pa.binary())], ["label", "x"])


class _Score:
    def __init__(self, vectors, network):
        self.vectors, self.network = vectors, network

    def __call__(self, batches):
        words = Words()
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                x = np.array([pool(words(t.as_py()), self.vectors) for t in part.column(part.num_columns - 1)])
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(self.network.score(x))], [*part.schema.names[:-1], "__score"])


def learnable(labels: DataFrame) -> DataFrame:
    """``(doc_id, quality)`` of rows that may be learnt from: id outside the held-out third, one 0/1 label."""
    third = F.crc32(F.col("doc_id").cast("string")) % 3
    rows = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & (third != 1))
    one = rows.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("quality").alias("other"))
    return one.where("quality = other").select("doc_id", "quality")


class Classifier:
    """Word vectors and a network, fitted together; a few megabytes whatever the corpus."""

    def __init__(self, vectors: np.ndarray, network: Network):
        self.vectors, self.network = vectors, network

    @classmethod
    def fit(cls, docs: DataFrame, labels: DataFrame, *, sample: int = 12_000) -> Classifier:
        """Vectors from all rows of ``docs``; the network from at most ``sample`` hash-ranked labelled rows.

        No labels, or of one class only, give the constant prior as score.
        """
        vectors = word_vectors(docs)
        some = learnable(labels).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
        some = F.broadcast(some.select(F.col("doc_id").alias("__id"), F.col("quality").cast("int").alias("__y")))  # bounded by ``sample``
        rows = docs.select("doc_id", F.col("text").cast("string").alias("__t")).join(some, F.col("doc_id") == F.col("__id"))
        got = rows.select("__y", "__t").mapInArrow(Lean(_Features(vectors)), "label int, x binary").collect()
        got = sorted((r["x"], r["label"]) for r in got)
        x = np.frombuffer(b"".join(bytes(a) for a, _ in got), np.float32).reshape(-1, FEATURES).astype(np.float64)
        return cls(vectors, Network().fit(x, np.array([y for _, y in got], float)))

    def score(self, docs: DataFrame, keep: list[str]) -> DataFrame:
        """``keep`` columns and ``__score`` in [0, 1] for each row; null and empty texts are scored as no words."""
        rows = docs.select(*keep, F.col("text").cast("string").alias("__text"))
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema[:-1]) + ", `__score` double"
        return rows.mapInArrow(Lean(_Score(self.vectors, self.network)), schema)

    def score_whole(self, docs: DataFrame) -> DataFrame:
        """``docs`` with a column ``__score``; all columns pass through."""
        return self.score(docs, docs.columns)
