"""t-tests between models over runs."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.functions import r6


def moments(runs: DataFrame, value: str, key: str = "model") -> DataFrame:
    return runs.groupBy(key).agg(F.count("*").alias("n"), F.round(F.avg(value), 9).alias("mean"), F.round(F.var_samp(value), 12).alias("var"))


def _beta_cf(a: float, b: float, x: float) -> float:
    c, d = 1.0, 1 / max(1 - (a + b) * x / (a + 1), 1e-300)
    h = d
    for m in range(1, 300):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 / (1 + num * d or 1e-300)
            c = 1 + num / c or 1e-300
            h *= d * c
        if abs(d * c - 1) < 1e-14:
            break
    return h


def t_tail(t: float, df: float) -> float:
    """Two-sided p-value of Student's t, by the incomplete beta function."""
    x, a, b = df / (df + t * t), df / 2, 0.5
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(max(x, 1e-300)) + b * math.log(max(1 - x, 1e-300)))
    return front * _beta_cf(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * _beta_cf(b, a, 1 - x) / b


def welch(a: list[float], b: list[float]) -> tuple[float, float, float]:
    """(t, degrees of freedom, p) for unequal variances."""
    def stats(x):
        m = sum(x) / len(x)
        return m, sum((v - m) ** 2 for v in x) / (len(x) - 1) / len(x), len(x)

    (ma, va, na), (mb, vb, nb) = stats(a), stats(b)
    if va + vb == 0:
        return (0.0 if ma == mb else math.inf), na + nb - 2.0, (1.0 if ma == mb else 0.0)
    t = (ma - mb) / math.sqrt(va + vb)
    df = (va + vb) ** 2 / (va**2 / (na - 1) + vb**2 / (nb - 1))
    return t, df, t_tail(t, df)


def paired(a: list[float], b: list[float]) -> tuple[float, float, float]:
    d = [x - y for x, y in zip(a, b, strict=True)]
    m = sum(d) / len(d)
    v = sum((x - m) ** 2 for x in d) / (len(d) - 1) / len(d)
    if v == 0:
        return (0.0 if m == 0 else math.inf), len(d) - 1.0, (1.0 if m == 0 else 0.0)
    t = m / math.sqrt(v)
    return t, len(d) - 1.0, t_tail(t, len(d) - 1)


def t_test(runs: DataFrame, a: str, b: str, *, value: str = "f1", key: str = "model", pair: str | None = None) -> tuple[float, float, float]:
    """Welch's test of two models, or the paired test if ``pair`` names the run; a value a run reaches the driver."""
    rows = runs.where(F.col(key).isin(a, b)).select(key, value, *([pair] if pair else [])).collect()
    x, y = ({r[pair] if pair else i: r[value] for i, r in enumerate(rows) if r[key] == m} for m in (a, b))
    if pair:
        both = sorted(set(x) & set(y))
        return paired([x[i] for i in both], [y[i] for i in both])
    return welch(list(x.values()), list(y.values()))


def compare(runs: DataFrame, pairs: list[tuple[str, str]], *, value: str = "f1", key: str = "model", run: str = "run") -> DataFrame:
    """``(a, b, n_a, n_b, diff, t, df, n_pairs, t_paired)``: Welch's and the paired statistic of pairs of models over runs.

    A run of one model meets the other's run of the same number.  Statistics without variance are null.
    """
    spark = runs.sparkSession
    m = runs.groupBy(key).agg(F.count("*").alias("n"), F.avg(value).alias("mean"), F.var_samp(value).alias("var"))
    side = lambda x: m.select(F.col(key).alias(x), F.col("n").alias(f"n_{x}"), F.col("mean").alias(f"m_{x}"), (F.col("var") / F.col("n")).alias(f"v_{x}"))
    asked = spark.createDataFrame(pairs, "a string, b string")
    both = asked.join(side("a"), "a").join(side("b"), "b")
    diff, var = F.col("m_a") - F.col("m_b"), F.col("v_a") + F.col("v_b")
    df = var * var / (F.col("v_a") * F.col("v_a") / (F.col("n_a") - 1) + F.col("v_b") * F.col("v_b") / (F.col("n_b") - 1))
    welch_ = both.select("a", "b", "n_a", "n_b", r6(diff).alias("diff"), F.when(var > 0, r6(diff / F.sqrt(var))).alias("t"), F.when(var > 0, r6(df)).alias("df"))
    one = lambda x: runs.select(F.col(key).alias(x), F.col(run).alias("run"), F.col(value).alias(f"x_{x}"))
    gaps = asked.join(one("a"), "a").join(one("b"), ["b", "run"]).select("a", "b", (F.col("x_a") - F.col("x_b")).alias("d"))
    each = gaps.groupBy("a", "b").agg(F.count("*").alias("n_pairs"), F.avg("d").alias("m"), F.var_samp("d").alias("v"))
    t = F.when(F.col("v") > 0, r6(F.col("m") / F.sqrt(F.col("v") / F.col("n_pairs"))))
    return welch_.join(each.select("a", "b", "n_pairs", t.alias("t_paired")), ["a", "b"], "left")


def with_p(compared: DataFrame) -> DataFrame:
    """Adds ``p`` and ``p_paired``, two-sided; the table has a row for each pair of models."""
    tail = F.udf(lambda t, df: None if t is None or df is None else float(t_tail(t, df)), "double")
    return compared.withColumn("p", r6(tail("t", "df"))).withColumn("p_paired", r6(tail("t_paired", F.col("n_pairs").cast("double") - 1)))
