"""Column helpers that the operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPAN = 1 << 32


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """``df``, dealt anew where it has fewer splits than the session has cores: a small file of one row group
    would keep all work in one task.  A large input is left as it is and gets no shuffle."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def h32(tag: str, *keys: Column | str, seed: int = 42, fast: bool = False) -> Column:
    """A deterministic 32-bit draw, the same in any engine with MD5; ``fast`` hashes inside codegen instead."""
    cols = [F.lit(tag), F.lit(str(seed)), *[F.col(k) if isinstance(k, str) else k for k in keys]]
    if fast:
        return F.xxhash64(*cols).bitwiseAND(F.lit(SPAN - 1))
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[c.cast("string") for c in cols])), 1, 8), 16, 10).cast("long")


def draws(tag: str, *keys: Column | str, seed: int = 42) -> Column:
    """What the digests of ``digest`` start from; made once a row."""
    cols = [F.lit(tag), F.lit(str(seed)), *[F.col(k) if isinstance(k, str) else k for k in keys]]
    return F.concat(F.concat_ws("|", *[c.cast("string") for c in cols]), F.lit("|"))


def digest(start: Column, i: Column) -> Column:
    """32 hexadecimal digits, of which eight are one draw: the first eight are those of ``h32`` with ``i`` as last key."""
    return F.md5(F.concat(start, i.cast("string")))


def nth(u: Column, k: int) -> Column:
    """The k-th draw of a digest as a number."""
    return F.conv(F.substring(u, 1 + 8 * k, 8), 16, 10).cast("long")


def under(u: Column, limit: int | Column) -> Column:
    """Whether a digest's first draw is below ``limit`` (2**32 at most), told by its digits as they are."""
    if isinstance(limit, int):
        return F.lit(True) if limit >= SPAN else u < F.lit(f"{max(limit, 0):08x}")
    return (limit >= SPAN) | (u < F.lower(F.lpad(F.hex(limit.cast("long")), 8, "0")))


def chance(p: float, tag: str, *keys: Column | str, **how) -> Column:
    """True with probability ``p``: an integer comparison, so engines agree exactly."""
    return h32(tag, *keys, **how) < int(p * SPAN)


def r6(c: Column) -> Column:
    return F.round(c.cast("double"), 6)


def bind(value: Column, use) -> Column:
    """``use(value)`` with the value computed once: a column that a lambda refers to is computed at every step."""
    return F.get(F.transform(F.array(value), use), F.lit(0))
