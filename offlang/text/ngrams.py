"""Word and character n-grams, by position, without a shuffle."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from offlang.functions import bind


def word_ngrams(tokens: Column, n: int, sep: str = " ") -> Column:
    def grams(t: Column) -> Column:
        count = F.size(t) - (n - 1)
        at = F.when(count > 0, F.sequence(F.lit(1), count)).otherwise(F.array().cast("array<int>"))
        return F.transform(at, lambda i: F.array_join(F.slice(t, i, n), sep))

    return bind(tokens, grams)


def char_ngrams(c: Column, n: int) -> Column:
    def grams(t: Column) -> Column:
        count = F.length(t) - (n - 1)
        at = F.when(count > 0, F.sequence(F.lit(1), count)).otherwise(F.array().cast("array<int>"))
        return F.transform(at, lambda i: F.substring(t, i, F.lit(n)))

    return bind(c, grams)
