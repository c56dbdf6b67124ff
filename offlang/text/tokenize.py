"""Words of a text."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

ALNUM = r"[\p{L}\p{N}]+"
SPACE = r"\S+"


def words(c: Column, mode: str = "alnum", *, lower: bool = True) -> Column:
    """``alnum``: runs of letters and digits; ``space``: runs of anything but white space.  Null gives null."""
    return F.regexp_extract_all(F.lower(c) if lower else c, F.lit({"alnum": ALNUM, "space": SPACE}[mode]), F.lit(0))
