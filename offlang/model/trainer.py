"""One trainer for the detector and its learned baselines; they differ in one switch of the ``Spec``.

Training is local SGD: a task trains on its partition's batches - negatives never leave it - and emits
the change of the table rows it touched.  Changes meet by band of rows as a weighted mean; the driver
holds the table, whose size the Spec fixes, and hands it to the next round.
"""

from __future__ import annotations

import hashlib
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from offlang.functions import h32
from offlang.model import heads, losses
from offlang.model.encoder import Corpus, Counted, HashedSubword, Precomputed, pooled
from offlang.storage import shared_dir

BAND = 256
PART = "band int, rows binary, delta binary, n long"


@dataclass(frozen=True)
class Spec:
    """All that defines a run.  ``positive``: mask, dropout, label or none; the paper's values are the defaults
    where it gives them (lam, r, strategy), tau, batch and the rest are ours.

    ``parts`` tasks train apart; None takes one for every ``part_rows`` rows, which bounds what a task holds.
    ``frozen`` leaves the encoder's table as it was given and trains the heads alone.
    """

    encoder: HashedSubword | Precomputed = field(default_factory=HashedSubword)
    positive: str = "mask"
    strategy: str = "all"
    r: float = 0.3
    lam: float = 0.15
    tau: float = 0.05
    denominator: str = "anchors"
    cls_input: str = "projection"
    dropout: float = 0.1
    batch: int = 32
    epochs: int = 6
    rounds: int = 2
    rate: float = 0.05
    hidden: int = 32
    out: int = 32
    classes: int = 2
    parts: int | None = None
    part_rows: int = 50_000
    frozen: bool = False
    seed: int = 42
    lexicon: tuple[tuple[str, ...], tuple[str, ...]] = ((), ())

    def but(self, **kw) -> Spec:
        return replace(self, **kw)

    @property
    def run_id(self) -> str:
        return hashlib.md5(repr(self).encode()).hexdigest()[:12]


BASELINES = {"masked_contrastive": {}, "ce_only": {"positive": "none", "lam": 0.0}, "dropout_twin": {"positive": "dropout", "r": 0.0}, "label_contrastive": {"positive": "label"}}


@dataclass
class Model:
    spec: Spec
    table: np.ndarray
    head: dict[str, np.ndarray]

    @classmethod
    def start(cls, spec: Spec) -> Model:
        rng = np.random.default_rng(spec.seed)
        table = rng.normal(0, 0.3, (spec.encoder.buckets, spec.encoder.dim))
        return cls(spec, table, heads.start(spec.encoder.dim, spec.hidden, spec.out, spec.classes, spec.cls_input, rng))

    def logits(self, rows: list[np.ndarray]) -> np.ndarray:
        f = pooled(self.table, rows)
        return heads.classify(self.head, heads.project(self.head, f)[0] if self.spec.cls_input == "projection" else f)

    def save(self, spark: SparkSession, path: str) -> None:
        """As Parquet rows ``(name, at, values)``."""
        parts = [("table", i, self.table[i : i + BAND].ravel().tolist()) for i in range(0, len(self.table), BAND)]
        parts += [(k, 0, v.ravel().tolist()) for k, v in self.head.items()]
        spark.createDataFrame(parts, "name string, at long, values array<double>").write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str, spec: Spec) -> Model:
        m = cls.start(spec)
        for r in spark.read.parquet(path).collect():
            v = np.array(r["values"])
            if r["name"] == "table":
                m.table[r["at"] : r["at"] + len(v) // spec.encoder.dim] = v.reshape(-1, spec.encoder.dim)
            else:
                m.head[r["name"]] = v.reshape(m.head[r["name"]].shape)
        return m


def assign_batches(df: DataFrame, size: int, key: str = "doc_id", *, seed: int = 42, epoch: int = 0, parts: int = 1, drop_last: bool = False) -> DataFrame:
    """Adds ``part`` and ``batch``: rows in hash order, cut into batches within hash partitions.

    The window is by partition, so its tasks shrink as ``parts`` grows; one part is for small tables.
    """
    d = df.withColumn("part", (h32("part", key, seed=seed) % parts).cast("long"))
    w = Window.partitionBy("part").orderBy(h32("batch", F.lit(epoch), key, seed=seed), key)
    out = d.withColumn("batch", F.floor((F.row_number().over(w) - 1) / size).cast("long"))
    if drop_last:
        n = F.count("*").over(Window.partitionBy("part", "batch"))
        out = out.withColumn("__n", n).where(F.col("__n") == size).drop("__n")
    return out


def step(m: Model, rows, masked_rows, y, rng, spec: Spec, supervised: bool = True):
    """(loss, head gradients, gradient of f, gradient of the positive's f or None) of one batch."""
    f = pooled(m.table, rows)  # given vectors are their own
    keep = lambda: (rng.random(f.shape) >= spec.dropout) / (1 - spec.dropout) if spec.dropout else np.ones(f.shape)
    k1 = keep()
    fa = f * k1
    z, h = heads.project(m.head, fa)
    g = {k: np.zeros_like(v) for k, v in m.head.items()}
    dz, df = np.zeros_like(z), np.zeros_like(f)
    loss, dpos = 0.0, None
    if supervised:
        x = z if spec.cls_input == "projection" else fa
        loss, dl = losses.cross_entropy_np(heads.classify(m.head, x), y)
        dx = heads.classify_back(m.head, g, x, dl)
        if spec.cls_input == "projection":
            dz += dx
        else:
            df += dx
    lam = spec.lam if supervised else 1.0
    if lam and len(rows) > 1 and spec.positive != "none":
        if spec.positive == "label":
            extra, d = losses.label_contrastive_np(z, y, spec.tau)
            dz += lam * d
        else:
            k2 = keep()
            fb = pooled(m.table, masked_rows) * k2
            zp, hp = heads.project(m.head, fb)
            extra, d, dp = losses.contrastive_np(z, zp, spec.tau, spec.denominator)
            dz += lam * d
            dpos = heads.project_back(m.head, g, fb, hp, lam * dp) * k2
        loss += lam * extra
    df = (df + heads.project_back(m.head, g, fa, h, dz)) * k1
    return loss, g, df, dpos


class Local:
    """Adagrad over the batches of one partition."""

    def __init__(self, m: Model, supervised: bool = True):
        self.m, self.spec, self.supervised = Model(m.spec, m.table.copy(), {k: v.copy() for k, v in m.head.items()}), m.spec, supervised
        self.sq = np.full(len(m.table), 1e-8)
        self.hq = {k: np.full(v.shape, 1e-8) for k, v in m.head.items()}
        self.touched = np.zeros(len(m.table), bool)
        self.losses: list[float] = []

    def eligible(self, words: list[str]) -> np.ndarray:
        if self.spec.strategy == "all":
            return np.ones(len(words), bool)
        listed = set(self.spec.lexicon[0 if self.spec.strategy == "offensive" else 1])
        return np.array([w in listed for w in words], bool)

    def run(self, texts, round_: int) -> int:
        """``texts``: rows (key, text or vector, label), read once and not held; their number."""
        s = self.spec
        keys, y, vectors = [], [], []
        if given := isinstance(s.encoder, Precomputed):
            for k, v, label in texts:
                keys.append(k), vectors.append(v), y.append(int(label or 0))
        else:
            corpus = Corpus(s.encoder, self.eligible)
            for k, t, label in texts:
                keys.append(k), corpus.add(t), y.append(int(label or 0))
            corpus.ready()
            able = corpus.able
        if not keys:
            return 0
        by_key = np.array(sorted(range(len(keys)), key=lambda i: str(keys[i])))
        y = np.array(y)[by_key]
        if given:
            plain = s.encoder.matrix([vectors[i] for i in by_key])
        for epoch in range(s.epochs):
            # Batch order and dropout draw from one stream, masks from another: a switch of the positive
            # leaves the rest of a run as it was.
            rng = np.random.default_rng([s.seed, round_, epoch])
            masks = np.random.default_rng([s.seed + 1, round_, epoch])
            order = rng.permutation(len(keys))
            for a in range(0, len(order), s.batch):
                i = order[a : a + s.batch]
                drawn = s.positive == "mask" and s.r > 0
                if given:
                    rows = plain[i]
                    other = np.where(masks.random(rows.shape) < s.r, 0, rows) if drawn else rows
                else:
                    rows, other = corpus.batch(by_key[i], (lambda t: able[t] & (masks.random(len(t)) < s.r)) if drawn else None)
                loss, g, df, dp = step(self.m, rows, other, y[i], rng, s, self.supervised)
                self.losses.append(float(loss))
                if not (given or s.frozen):
                    self.table_step([(rows, df)] + ([(other, dp)] if dp is not None else []))
                for k, v in g.items():
                    self.hq[k] += v * v
                    self.m.head[k] -= s.rate * v / np.sqrt(self.hq[k])
        return len(keys)

    def table_step(self, parts: list[tuple[Counted, np.ndarray]]) -> None:
        ids = parts[0][0].at  # the parts have the same rows
        total = sum(rows.back(d) for rows, d in parts)
        if not any(rows.counts[:, 0].any() for rows, _ in parts):  # the mask's own row comes first, used or not
            ids, total = ids[1:], total[1:]
        self.sq[ids] += (total * total).mean(1)
        self.m.table[ids] -= self.spec.rate * total / np.sqrt(self.sq[ids])[:, None]
        self.touched[ids] = True


class _Train:
    def __init__(self, model: Model, round_: int, supervised: bool):
        self.model, self.round, self.supervised = model, round_, supervised

    def __call__(self, batches):
        slices = (b.slice(at, 256) for b in batches for at in range(0, b.num_rows, 256))
        local = Local(self.model, self.supervised)
        n = local.run((row for b in slices for row in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True)), self.round)
        if not n:
            return
        delta = local.m.table - self.model.table
        used = np.flatnonzero(local.touched)
        for band in np.unique(used // BAND):
            rows = used[used // BAND == band]
            yield self.row(int(band), rows, delta[rows], n)
        head = np.concatenate([(local.m.head[k] - self.model.head[k]).ravel() for k in sorted(local.m.head)])
        yield self.row(-1, np.arange(len(head)), head, n)
        tail = np.array([np.mean(local.losses[: max(1, len(local.losses) // 4)]), np.mean(local.losses[-max(1, len(local.losses) // 4) :])])
        yield self.row(-2, np.arange(2), tail, n)

    @staticmethod
    def row(band, rows, delta, n):
        return pa.RecordBatch.from_pydict({"band": pa.array([band], pa.int32()), "rows": [rows.astype(np.int32).tobytes()], "delta": [delta.astype(np.float64).tobytes()], "n": [n]})


def _mean(batches):
    """Weighted mean of changes by band: a row counts for the partitions that touched it."""
    total: dict = {}
    for b in batches:
        for band, rows, delta, n in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
            rows, delta = np.frombuffer(rows, np.int32), np.frombuffer(delta, np.float64)
            delta = delta.reshape(len(rows), -1)
            at = total.setdefault(band, {})
            for i, r in enumerate(rows.tolist()):
                s = at.get(r)
                at[r] = (delta[i] * n, n) if s is None else (s[0] + delta[i] * n, s[1] + n)
    for band, at in total.items():
        rows = np.array(sorted(at))
        yield _Train.row(band, rows, np.array([at[r][0] / at[r][1] for r in rows]), max(n for _, n in at.values()))


class _Parts:
    """The rows that training needs, written once by part: each round of each run reads them as they lie, without a shuffle."""

    #: More parts than this are dealt by a shuffle, so that the plan stays small.
    UNION = 64

    def __init__(self, rows: DataFrame):
        self.rows, self.n, self.made = rows, None, {}

    def count(self, spec: Spec) -> int:
        if spec.parts:
            return spec.parts
        if self.n is None:
            self.n = self.rows.count()
        return max(1, -(-self.n // spec.part_rows))

    def of(self, spec: Spec) -> DataFrame:
        parts = self.count(spec)
        key = parts, spec.seed if parts > 1 else None
        if key not in self.made:
            spark, path = self.rows.sparkSession, shared_dir(self.rows.sparkSession, "train")
            part = (h32("part", self.rows.columns[0], seed=spec.seed) % parts).cast("int")
            if parts > self.UNION:
                self.rows.write.parquet(path)
                self.made[key] = spark.read.schema(self.rows.schema).parquet(path).withColumn("part", part).repartition(parts, "part").drop("part")
            else:
                self.rows.withColumn("part", part).write.partitionBy("part").parquet(path)
                there = [r["part"] for r in spark.read.parquet(path).select("part").distinct().collect()] if self.rows.take(1) else []
                one = [spark.read.schema(self.rows.schema).parquet(f"{path}/part={p}").coalesce(1) for p in sorted(there)]
                self.made[key] = reduce(DataFrame.union, one) if one else self.rows.limit(0)
        return self.made[key]


def fit(df: DataFrame, spec: Spec, *, history: list | None = None, **how) -> Model:
    """Train on ``df``; ``history`` gets (first, last) mean losses of each round."""
    return fit_all(df, [spec], history=history, **how)[0]


def fit_all(df: DataFrame, specs: list[Spec], *, text: str = "text", label: str = "label", key: str = "doc_id", start: Model | None = None, supervised: bool = True, history: list | None = None) -> list[Model]:
    """A model for each of ``specs``, each as ``fit`` makes it, side by side in as many tasks as the session has cores.

    The rows that training needs are written once for all; a task holds the word numbers of its part's texts,
    ``spec.part_rows`` or so.
    """
    given = isinstance(specs[0].encoder, Precomputed)
    rows = df.select(F.col(key), F.col(text).cast("array<double>" if given else "string"), F.col(label).cast("int") if supervised else F.lit(0).alias("label"))
    parts = _Parts(rows)
    for spec in specs:
        parts.of(spec)
    if len(specs) == 1:
        return [_fit(parts, specs[0], start, supervised, history)]
    with ThreadPoolExecutor(min(len(specs), df.sparkSession.sparkContext.defaultParallelism)) as pool:
        return list(pool.map(lambda spec: _fit(parts, spec, start, supervised, history), specs))


def _fit(data: _Parts, spec: Spec, start: Model | None, supervised: bool, history: list | None) -> Model:
    m = start or Model.start(spec)
    m = Model(spec, m.table.copy(), {k: v.copy() for k, v in m.head.items()})
    rows, parts = data.of(spec), data.count(spec)
    for round_ in range(spec.rounds):
        got = rows.mapInArrow(_Train(m, round_, supervised), PART)
        if parts > 1:
            got = got.repartition("band").mapInArrow(_mean, PART)
        head = np.concatenate([m.head[k].ravel() for k in sorted(m.head)])
        for r in got.collect():  # at most the table, whose size the spec fixes
            at, delta = np.frombuffer(r["rows"], np.int32), np.frombuffer(r["delta"], np.float64)
            if r["band"] >= 0:
                m.table[at] += delta.reshape(len(at), -1)
            elif r["band"] == -1:
                head[at] += delta
            elif history is not None:
                history.append(tuple(delta))
        done = 0
        for k in sorted(m.head):
            n = m.head[k].size
            m.head[k] = head[done : done + n].reshape(m.head[k].shape)
            done += n
    return m


def pretrain(df: DataFrame, spec: Spec, **kw) -> Model:
    """A warm start on unlabelled text with the contrastive term alone."""
    return fit(df, spec, supervised=False, **kw)


def repeat_runs(df: DataFrame, spec: Spec, n_seeds: int, **kw) -> list[Model]:
    return fit_all(df, [spec.but(seed=spec.seed + i) for i in range(n_seeds)], **kw)
