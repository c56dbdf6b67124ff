"""How much of a score an attack takes away."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.functions import r6


def drop(clean: DataFrame, attacked: DataFrame, key: str = "model") -> DataFrame:
    """Long ``(model, metric, clean, attacked, drop_pts, drop_rel)``."""
    names = ("acc", "f1", "prec", "rec")
    a = attacked.select(F.col(key).alias("__k"), *[F.col(n).alias(f"a_{n}") for n in names])
    both = clean.join(a, clean[key] == F.col("__k"))
    rows = F.array(*[F.struct(F.lit(n).alias("metric"), F.col(n).alias("clean"), F.col(f"a_{n}").alias("attacked")) for n in names])
    x = both.select(key, F.inline(rows))
    return x.select(key, "metric", "clean", "attacked", r6(F.col("clean") - F.col("attacked")).alias("drop_pts"), r6(F.try_divide(F.col("clean") - F.col("attacked"), F.col("clean"))).alias("drop_rel"))
