"""The losses as relations over a table of vectors, and their numpy twins with gradients.

Negatives are the rows of the same batch, so the self-join is on the batch and costs batch size x rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offlang.functions import SPAN, bind, h32


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def unit_vector(z: Column) -> Column:
    """The vector over its length; the length is bound once, not once a coordinate."""
    return bind(norm(z), lambda n: F.transform(z, lambda x: x / F.greatest(n, F.lit(1e-12))))


def cosine(a: Column, b: Column) -> Column:
    """Cosine similarity; 0 where a vector is zero."""
    return F.coalesce(F.try_divide(dot(a, b), norm(a) * norm(b)), F.lit(0.0))


def dropped(z: Column, key: Column, p: float, seed: int) -> Column:
    """Deterministic dropout: each coordinate is zeroed with probability p, the rest scaled up."""
    return F.transform(z, lambda x, i: F.when(h32("drop", key, i, seed=seed) < int(p * SPAN), 0.0).otherwise(x / (1 - p)))


def contrastive(df: DataFrame, z: str = "z", z_pos: str = "zp", batch: str = "batch", key: str = "id", *, tau: float = 0.05, denominator: str = "anchors") -> DataFrame:
    """``(key, batch, loss)``: -s+/tau + log-sum-exp over the denominator's similarities.

    ``anchors``: all original views of the batch, the anchor itself among them; ``anchors_no_self`` without
    it; ``views``: the positive views; ``both``: anchors other than itself, and all positive views.
    """
    n = df.select(F.col(batch).alias("batch"), F.col(key).alias("i"), unit_vector(F.col(z)).alias("z"), unit_vector(F.col(z_pos)).alias("zp"))
    other = n.select("batch", F.col("i").alias("j"), F.col("z").alias("w"), F.col("zp").alias("wp"))
    same = F.col("i") == F.col("j")
    sims = {"anchors": [(None, "w")], "anchors_no_self": [(~same, "w")], "views": [(None, "wp")], "both": [(~same, "w"), (None, "wp")]}[denominator]
    s = F.filter(F.array(*[(dot(F.col("z"), F.col(c)) / tau if keep is None else F.when(keep, dot(F.col("z"), F.col(c)) / tau)) for keep, c in sims]), lambda x: x.isNotNull())
    pairs = n.join(other, "batch").select("batch", "i", s.alias("s"), F.when(same, dot(F.col("z"), F.col("zp")) / tau).alias("pos"))
    # A cosine is at most 1, so 1/tau bounds every exponent: no second pass for the largest.
    each = pairs.groupBy("batch", "i").agg(F.max("pos").alias("pos"), F.sum(F.aggregate("s", F.lit(0.0), lambda a, x: a + F.exp(x - 1 / tau))).alias("e"))
    return each.select(F.col("i").alias(key), "batch", (F.log("e") + 1 / tau - F.col("pos")).alias("loss"))


def label_contrastive(df: DataFrame, z: str = "z", label: str = "label", batch: str = "batch", key: str = "id", *, tau: float = 0.05) -> DataFrame:
    """``(key, batch, loss)``: positives are the batch's other rows of one label; without any the loss is 0."""
    n = df.select(F.col(batch).alias("batch"), F.col(key).alias("i"), unit_vector(F.col(z)).alias("z"), F.col(label).alias("y"))
    other = n.select("batch", F.col("i").alias("j"), F.col("z").alias("w"), F.col("y").alias("yj"))
    pairs = n.join(other, "batch").where("i <> j").select("batch", "i", (F.col("y") == F.col("yj")).alias("same"), (dot(F.col("z"), F.col("w")) / tau).alias("s"))
    each = pairs.groupBy("batch", "i").agg(F.sum(F.exp(F.col("s") - 1 / tau)).alias("e"), F.avg(F.when(F.col("same"), F.col("s"))).alias("p"))
    loss = F.coalesce(F.log("e") + 1 / tau - F.col("p"), F.lit(0.0))
    return n.select(F.col("i").alias("__i")).join(each, F.col("__i") == F.col("i"), "left").select(F.col("__i").alias(key), "batch", loss.alias("loss"))


def dropout_twin(df: DataFrame, z: str = "z", batch: str = "batch", key: str = "id", *, p: float = 0.1, seeds=(1, 2), tau: float = 0.05, denominator: str = "anchors") -> DataFrame:
    """The contrastive term where both views are one text under two dropout masks."""
    a, b = (dropped(F.col(z), F.col(key), p, s) for s in seeds)
    return contrastive(df.select(key, batch, a.alias("z"), b.alias("zp")), batch=batch, key=key, tau=tau, denominator=denominator)


def cross_entropy(logits: Column, label: Column, weights: list[float] | None = None) -> Column:
    """-ln softmax(logits)[label] as a column, shifted by the largest logit."""
    top = F.array_max(logits)
    total = F.aggregate(logits, F.lit(0.0), lambda s, x: s + F.exp(x - top))
    loss = F.log(total) + top - F.get(logits, label.cast("int"))
    return loss if weights is None else loss * F.get(F.array(*[F.lit(float(w)) for w in weights]), label.cast("int"))


def joint(ce: Column, cont: Column, lam: float = 0.15) -> Column:
    return ce + lam * cont


def alignment(df: DataFrame, z: str, z_pos: str) -> DataFrame:
    """Mean squared distance of a unit vector to its positive: 2 - 2 cos."""
    return df.agg(F.round(F.avg(2 - 2 * cosine(F.col(z), F.col(z_pos))), 6).alias("alignment"))


def uniformity(df: DataFrame, z: str, batch: str, key: str, t: float = 2.0) -> DataFrame:
    """Log of the mean Gaussian potential over pairs of a batch."""
    b = df.select(F.col(batch).alias("batch"), F.col(key).alias("j"), F.col(z).alias("w"))
    p = df.select(F.col(batch).alias("batch"), F.col(key).alias("i"), F.col(z).alias("v")).join(b, "batch").where("i < j")
    return p.agg(F.round(F.log(F.avg(F.exp(-t * (2 - 2 * cosine(F.col("v"), F.col("w")))))), 6).alias("uniformity"))


# numpy twins


def unit(z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    n = np.maximum(np.sqrt((z * z).sum(1, keepdims=True)), 1e-12)
    return z / n, n


def through_unit(g: np.ndarray, u: np.ndarray, n: np.ndarray) -> np.ndarray:
    return (g - u * (g * u).sum(1, keepdims=True)) / n


def contrastive_np(z: np.ndarray, zp: np.ndarray, tau: float = 0.05, denominator: str = "anchors"):
    """(mean loss, gradient of z, gradient of zp)."""
    (u, n), (v, m) = unit(z), unit(zp)
    size = len(u)
    parts = []
    if denominator != "views":
        s = u @ u.T / tau
        if denominator != "anchors":
            np.fill_diagonal(s, -np.inf)
        parts.append(s)
    if denominator in ("views", "both"):
        parts.append(u @ v.T / tau)
    s = np.concatenate(parts, axis=1)
    top = s.max(1, keepdims=True)
    e = np.exp(s - top)
    total = e.sum(1, keepdims=True)
    pos = (u * v).sum(1) / tau
    loss = (np.log(total[:, 0]) + top[:, 0] - pos).mean()
    a = e / total / tau / size
    gu, gv = -v / tau / size, -u / tau / size
    if denominator != "views":
        g, a = a[:, :size], a[:, size:]
        gu = gu + (g + g.T) @ u
    if denominator in ("views", "both"):
        gu = gu + a @ v
        gv = gv + a.T @ u
    return loss, through_unit(gu, u, n), through_unit(gv, v, m)


def label_contrastive_np(z: np.ndarray, y: np.ndarray, tau: float = 0.05):
    """(mean loss, gradient of z)."""
    u, n = unit(z)
    size = len(u)
    s = u @ u.T / tau
    np.fill_diagonal(s, -np.inf)
    top = s.max(1, keepdims=True)
    e = np.exp(s - top)
    a = e / e.sum(1, keepdims=True)
    same = (y[:, None] == y[None, :]) & ~np.eye(size, dtype=bool)
    k = same.sum(1)
    has = k > 0
    log = np.where(np.isfinite(s), s - top - np.log(e.sum(1, keepdims=True)), 0)
    loss = -np.where(has, (log * same).sum(1) / np.maximum(k, 1), 0).mean()
    g = (a - same / np.maximum(k, 1)[:, None]) * has[:, None] / tau / size
    return loss, through_unit((g + g.T) @ u, u, n)


def cross_entropy_np(logits: np.ndarray, y: np.ndarray):
    """(mean loss, gradient of the logits)."""
    top = logits.max(1, keepdims=True)
    e = np.exp(logits - top)
    p = e / e.sum(1, keepdims=True)
    at = np.arange(len(y))
    loss = -(np.log(np.maximum(p[at, y], 1e-300))).mean()
    g = p.copy()
    g[at, y] -= 1
    return loss, g / len(y)
