"""Random masking of words, by strategy; a narrow expression, no shuffle and no explode."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offlang.functions import SPAN, bind, digest, draws, h32, r6, under

MASK = "[MASK]"


def eligible(word: Column, strategy: str, lexicon, complement: bool = False) -> Column:
    """Whether a strategy may mask a word: ``offensive`` listed words, ``non_offensive`` listed ones, or ``all``.

    ``lexicon`` is (offensive, non-offensive).  ``complement``: every word that is not listed as offensive.
    """
    if strategy == "all":
        return F.lit(True)
    # A list of over ten literals becomes a hash set, looked up once a word.
    listed = lambda ws: word.isin(*ws) if len(ws) else F.lit(False)
    if strategy == "offensive":
        return listed(lexicon[0])
    return ~listed(lexicon[0]) if complement else listed(lexicon[1])


def mask(tokens: Column, key: Column | str, *, strategy: str = "all", r: float | Column = 0.3, lexicon=((), ()), seed: int = 42, epoch: int = 0, complement: bool = False, fast: bool = False) -> Column:
    """The view: each eligible word replaced by the mask with probability r; length is kept, r = 0 is the identity.

    The draw hashes seed, epoch, row key and position, so a view can be made again and every epoch has its own.
    ``fast`` draws by a hash that only Spark has.
    """
    if isinstance(r, (int, float)) and r <= 0:
        return tokens
    limit = int(r * SPAN) if isinstance(r, (int, float)) else F.floor(r * SPAN)
    able = lambda w: eligible(w, strategy, lexicon, complement)
    if fast:
        key = F.col(key) if isinstance(key, str) else key
        return F.transform(tokens, lambda w, i: F.when(able(w) & (h32("mask", F.lit(epoch), key, i, seed=seed, fast=True) < limit), F.lit(MASK)).otherwise(w))
    start = draws("mask", F.lit(epoch), key, seed=seed)
    return bind(start, lambda s: F.transform(tokens, lambda w, i: F.when(able(w) & under(digest(s, i), limit), F.lit(MASK)).otherwise(w)))


def audit_strategies(df: DataFrame, tokens: str, key: str, rates: dict[str, float], lexicon, *by: str, seed: int = 42, epoch: int = 0) -> DataFrame:
    """``(strategy, by, n_docs, n_words, n_masked, share)`` of several strategies at once: a word is drawn for once."""
    start = draws("mask", F.lit(epoch), key, seed=seed)
    drawn = bind(start, lambda s: F.transform(F.col(tokens), lambda w, i: F.struct(w.alias("w"), digest(s, i).alias("u"))))
    rows = df.select(*by, F.size(tokens).alias("__n"), drawn.alias("__x"))
    hit = lambda k, r: F.size(F.filter("__x", lambda x: under(x["u"], int(r * SPAN)) & eligible(x["w"], k, lexicon)))
    sums = rows.groupBy(*by).agg(F.count("*").alias("n_docs"), F.sum("__n").alias("n_words"), *[F.sum(hit(k, r)).alias(f"__{k}") for k, r in rates.items()])
    each = F.array(*[F.struct(F.lit(k).alias("strategy"), F.col(f"__{k}").alias("n_masked")) for k in rates])
    out = sums.select(*by, "n_docs", "n_words", F.inline(each))
    return out.withColumn("share", r6(F.try_divide("n_masked", "n_words")))


def audit(df: DataFrame, tokens: str, masked: str, *by: str) -> DataFrame:
    """Words, masked words and masked share."""
    n, m = F.size(tokens), F.size(F.filter(F.col(masked), lambda w: w == MASK))
    return df.groupBy(*by).agg(F.count("*").alias("n_docs"), F.sum(n).alias("n_words"), F.sum(m).alias("n_masked"), r6(F.try_divide(F.sum(m), F.sum(n))).alias("share"))


def balance_r(df: DataFrame, tokens: str, lexicon, r_all: float = 0.3) -> DataFrame:
    """By strategy, the r that masks as many words in all as strategy ``all`` does at ``r_all`` (1 at most)."""
    count = lambda s: F.sum(F.size(F.filter(F.col(tokens), lambda w: eligible(w, s, lexicon))))
    one = df.agg(count("all").alias("a"), count("offensive").alias("o"), count("non_offensive").alias("n"))
    r = lambda c: r6(F.least(F.lit(1.0), F.coalesce(F.try_divide(F.col("a") * F.lit(r_all), F.col(c)), F.lit(1.0))))
    return one.select(F.inline(F.array(*[F.struct(F.lit(s).alias("strategy"), F.col(c).alias("n_eligible"), r(c).alias("r")) for s, c in (("all", "a"), ("offensive", "o"), ("non_offensive", "n"))])))
