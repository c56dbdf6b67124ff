"""Types of offence by type lexicons."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.text.tokenize import words


def tag_types(df: DataFrame, text: str, type_words: dict[str, list[str]], key: str = "doc_id") -> DataFrame:
    """One flag column a type; a text may have several."""
    t = words(F.col(text))
    flags = [F.arrays_overlap(F.col("__t"), F.array(*[F.lit(w) for w in ws])).cast("int").alias(f"is_{name}") for name, ws in type_words.items()]
    return df.select(key, t.alias("__t")).select(key, *flags)
