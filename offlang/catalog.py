"""All queries of the library and their SQL twins, gathered from its parts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from offlang.queries import models, paper, relational, streaming


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {**paper.Q, **relational.Q, **streaming.Q, **models.Q}


def oracle_sql() -> dict[str, str]:
    return {**paper.SQL, **relational.SQL, **streaming.SQL}
