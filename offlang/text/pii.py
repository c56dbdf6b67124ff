"""Personal data: finding and blanking it before analysis."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "url": r"https?://[^\s]+",
    "phone": r"\+[0-9]{1,3} ?\([0-9]{2,4}\) ?[0-9]{3}[- ][0-9]{3,4}",
    "ip": r"\b[0-9]{1,3}(\.[0-9]{1,3}){3}\b",
    "id": r"\b[0-9]{13,19}\b",
}


def redact(c: Column, kinds=("email", "url", "phone", "ip", "id")) -> Column:
    for k in kinds:
        c = F.regexp_replace(c, PATTERNS[k], f"[{k}]")
    return c


def pii_counts(c: Column) -> list[Column]:
    return [F.regexp_count(c, F.lit(p)).cast("long").alias(f"n_{k}") for k, p in PATTERNS.items()]
