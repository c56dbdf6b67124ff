"""Splits, samples and balance, all by hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import SPAN, h32


def fold(text: str = "text", parts: int = 5, seed: int = 42) -> Column:
    """0 is the test fold; keyed by the text, so that copies stay together."""
    return h32("split", text, seed=seed) % parts


def split(df: DataFrame, frac: float = 0.8, *, group: str = "text", seed: int = 42) -> tuple[DataFrame, DataFrame]:
    draw = h32("split", group, seed=seed)
    return df.where(draw >= int((1 - frac) * SPAN)), df.where(draw < int((1 - frac) * SPAN))


def binarize(df: DataFrame, col: str, out: str = "label") -> DataFrame:
    return df.withColumn(out, (F.col(col) > 0).cast("int"))


BUCKETS = 1 << 16


def undersample(df: DataFrame, label: str = "label", key: str = "doc_id", seed: int = 42, *, exact: bool = True) -> DataFrame:
    """All rows of the rarer class and as many of the other: the lowest draws, or a coin at the ratio.

    The exact cut is the last draw and key that stay: a histogram of draws by class names its bucket, and only
    that bucket's rows are put in order.  What comes back is a filter.  Rows of one key go together.
    """
    counts = {r[label]: r["count"] for r in df.groupBy(label).count().collect()}
    few = min(counts.values(), default=0)
    draw = h32("under", key, seed=seed)
    of = lambda v: F.col(label).eqNullSafe(F.lit(v))
    keep = F.lit(False)
    if not exact:
        for value, n in counts.items():
            keep = keep | (of(value) & (draw < int(few / n * SPAN)))
        return df.where(keep)
    many = [v for v, n in counts.items() if n > few]
    for value in counts:
        if value not in many:
            keep = keep | of(value)
    if many:
        drawn = df.select(F.col(label), draw.alias("__u"), F.col(key).alias("__k")).withColumn("__b", F.floor(F.col("__u") / (SPAN // BUCKETS)))
        upto = Window.partitionBy(label).orderBy("__b")
        table = drawn.groupBy(label, "__b").agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(upto) - F.col("n"))
        cuts = table.where((F.col("before") < few) & (F.col("before") + F.col("n") >= few)).collect()  # one row a class
        for r in cuts:
            if r[label] in many:
                edge = drawn.where(of(r[label]) & (F.col("__b") == r["__b"])).orderBy("__u", "__k").limit(few - r["before"])
                last = edge.agg(F.max(F.struct("__u", "__k")).alias("x")).first()["x"]
                keep = keep | (of(r[label]) & ((draw < last["__u"]) | ((draw == last["__u"]) & (F.col(key) <= F.lit(last["__k"])))))
    return df.where(keep)


def take_random(df: DataFrame, n: int, key: str = "doc_id", seed: int = 42) -> DataFrame:
    return df.orderBy(h32("sample", key, seed=seed), key).limit(n)


def exact_dedup(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``(digest, n, kept)``: distinct texts by MD5, with the smallest key; texts are not shuffled."""
    return df.groupBy(F.md5(text).alias("digest")).agg(F.count("*").alias("n"), F.min(key).alias("kept"))


def min_group(df: DataFrame, group: str, users: str, m: int) -> DataFrame:
    """Groups seen from at least ``m`` users; only their counts are released."""
    return df.groupBy(group).agg(F.count("*").alias("n"), F.count_distinct(F.col(users)).alias("n_users")).where(F.col("n_users") >= m)


def corpus_of(source: Column) -> Column:
    """W, A or T by the number of the source."""
    n = F.regexp_extract(source, r"(\d+)$", 1).cast("int")
    return F.when(n < 12, "W").when(n < 16, "A").otherwise("T")


def scope(df: DataFrame, *, lang: str | None = None, ts: str | None = None, start: str | None = None, end: str | None = None) -> DataFrame:
    """Rows of one language and of [start, end): both predicates reach the scan."""
    df = df if lang is None else df.where(F.col("lang") == lang)
    if ts and start:
        df = df.where(F.col(ts) >= F.lit(start).cast(df.schema[ts].dataType))
    return df.where(F.col(ts) < F.lit(end).cast(df.schema[ts].dataType)) if ts and end else df
