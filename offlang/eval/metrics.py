"""Confusion counts and what follows from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offlang.functions import r6


def confusion(df: DataFrame, label: str = "label", yhat: str = "yhat", by=()) -> DataFrame:
    """``(by, tp, fp, fn, tn)`` in one aggregation."""
    y, p = F.col(label) == 1, F.col(yhat) == 1
    return df.groupBy(*by).agg(F.count_if(y & p).alias("tp"), F.count_if(~y & p).alias("fp"), F.count_if(y & ~p).alias("fn"), F.count_if(~y & ~p).alias("tn"))


def _ratio(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))


def _one(tp: Column, fp: Column, fn: Column) -> tuple[Column, Column, Column]:
    p, r = _ratio(tp, tp + fp), _ratio(tp, tp + fn)
    return p, r, _ratio(2 * tp, 2 * tp + fp + fn)


def scores(counts: DataFrame, average: str = "macro") -> DataFrame:
    """Adds ``acc, f1, prec, rec``; macro is the mean over both classes, 0/0 counts as 0."""
    tp, fp, fn, tn = (F.col(c) for c in ("tp", "fp", "fn", "tn"))
    n = tp + fp + fn + tn
    pos, neg = _one(tp, fp, fn), _one(tn, fn, fp)
    acc = _ratio(tp + tn, n)
    if average == "binary":
        p, r, f = pos
    elif average == "macro":
        p, r, f = ((a + b) / 2 for a, b in zip(pos, neg, strict=True))
    elif average == "weighted":
        p, r, f = (_ratio(a * (tp + fn) + b * (tn + fp), n) for a, b in zip(pos, neg, strict=True))
    else:
        p = r = f = acc
    return counts.select("*", r6(acc).alias("acc"), r6(f).alias("f1"), r6(p).alias("prec"), r6(r).alias("rec"))


def constant_scores(p: float) -> dict[str, dict[str, float]]:
    """Macro scores of the two constant classifiers from the share of positives alone."""
    return {"always": {"acc": p, "f1": p / (1 + p), "prec": p / 2, "rec": 0.5}, "never": {"acc": 1 - p, "f1": (1 - p) / (2 - p), "prec": (1 - p) / 2, "rec": 0.5}}


def reconstruct_confusion(df: DataFrame, acc: str, rec: str, p: str) -> DataFrame:
    """From accuracy, macro recall and prevalence: the shares tp, fp, fn, tn, and macro precision and F1.

    acc = p*a + (1-p)*b and rec = (a+b)/2 fix the recalls a and b of the classes.
    """
    a = (F.col(acc) - (1 - F.col(p)) * 2 * F.col(rec)) / (2 * F.col(p) - 1)
    b = 2 * F.col(rec) - a
    d = df.withColumn("tp", F.col(p) * a).withColumn("fn", F.col(p) * (1 - a)).withColumn("tn", (1 - F.col(p)) * b).withColumn("fp", (1 - F.col(p)) * (1 - b))
    tp, fp, fn, tn = (F.col(c) for c in ("tp", "fp", "fn", "tn"))
    pos, neg = _one(tp, fp, fn), _one(tn, fn, fp)
    return d.withColumn("re_prec", r6((pos[0] + neg[0]) / 2)).withColumn("re_f1", r6((pos[2] + neg[2]) / 2)).withColumns({c: r6(F.col(c)) for c in ("tp", "fp", "fn", "tn")})
