"""Offence by speaker group."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import r6


def by_group(df: DataFrame, flag: str, group: str) -> DataFrame:
    """``(group, n, rate, fold)``: the rate of a flag, and how many times the lowest rate above 0 it is."""
    each = df.groupBy(group).agg(F.count("*").alias("n"), F.avg(F.col(flag).cast("double")).alias("rate"))
    least = F.min(F.when(F.col("rate") > 0, F.col("rate"))).over(Window.partitionBy())
    return each.select(group, "n", r6(F.col("rate")).alias("rate"), r6(F.try_divide(F.col("rate"), least)).alias("fold"))
