"""The naive floors."""

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def always(df: DataFrame) -> DataFrame:
    return df.withColumn("yhat", F.lit(1))


def never(df: DataFrame) -> DataFrame:
    return df.withColumn("yhat", F.lit(0))
