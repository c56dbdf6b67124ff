"""Sessions: runs of a user's utterances with gaps of at most ``gap`` seconds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import r6


def utc(df: DataFrame, ts: str) -> DataFrame:
    """Time-zone-free times as UTC timestamps, which watermarks and epoch seconds need."""
    return df.withColumn(ts, F.to_utc_timestamp(F.col(ts).cast("timestamp"), "UTC"))


def sessionize(df: DataFrame, user: str, ts: str, *, gap: int = 1800, tie: str | None = None) -> DataFrame:
    """Adds ``session`` (from 1, by user), ``session_id`` and ``pos`` (from 1, within the session).

    All windows nest on the user, so they share one exchange.  A gap of exactly ``gap`` stays inside.
    """
    order = [F.col(ts)] + ([F.col(tie)] if tie else [])
    by_user = Window.partitionBy(user).orderBy(*order)
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    fresh = (micros - F.lag(micros).over(by_user) > gap * 1_000_000).cast("int")
    running = by_user.rowsBetween(Window.unboundedPreceding, 0)
    out = df.withColumn("__new", F.coalesce(fresh, F.lit(1))).withColumn("session", F.sum("__new").over(running)).drop("__new")
    inside = Window.partitionBy(user, "session").orderBy(*order)
    return out.withColumn("session_id", F.concat_ws("-", user, "session")).withColumn("pos", F.row_number().over(inside).cast("long"))


def sessionize_by_day(df: DataFrame, user: str, ts: str, *, gap: int = 1800, tie: str | None = None) -> DataFrame:
    """As ``sessionize``, for users of any number of rows: sorted by (user, day), stitched over day borders.

    Only one row a user and day - its first and last time and number of new sessions - meets by user.
    """
    order = [F.col(ts)] + ([F.col(tie)] if tie else [])
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    day = df.withColumn("__day", F.to_date(ts))
    w = Window.partitionBy(user, "__day").orderBy(*order)
    cut = day.withColumn("__new", (micros - F.lag(micros).over(w) > gap * 1_000_000).cast("int"))
    days = cut.groupBy(user, "__day").agg(F.min(micros).alias("__first"), F.max(micros).alias("__last"), F.coalesce(F.sum("__new"), F.lit(0)).alias("__inner"))
    by_user = Window.partitionBy(user).orderBy("__day")
    opens = F.coalesce((F.col("__first") - F.lag("__last").over(by_user) > gap * 1_000_000).cast("int"), F.lit(1))
    days = days.withColumn("__opens", opens).withColumn("__base", F.sum(F.col("__opens") + F.col("__inner")).over(by_user.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__inner"))
    joined = cut.join(days.select(user, "__day", "__base"), [user, "__day"])
    inner = F.sum(F.coalesce("__new", F.lit(0))).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return joined.withColumn("session", F.col("__base") + inner).drop("__day", "__new", "__base")


def session_windows(df: DataFrame, user: str, ts: str, gap: str = "30 minutes") -> DataFrame:
    """Sessions by the engine's session windows: ``user, start, end, n``; merges partially before the shuffle."""
    timed = utc(df, ts)
    return timed.groupBy(user, F.session_window(ts, gap).alias("w")).agg(F.count("*").alias("n")).select(user, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def session_stats(sessions: DataFrame, ts: str) -> DataFrame:
    """One row: sessions, users, mean, median and largest number of rows, mean duration in seconds."""
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    each = sessions.groupBy("session_id", "user_id").agg(F.count("*").alias("n"), ((F.max(micros) - F.min(micros)) / 1e6).alias("seconds"))
    return each.agg(F.count("*").alias("n_sessions"), F.count_distinct("user_id").alias("n_users"), r6(F.avg("n")).alias("mean_rows"), F.percentile("n", F.lit(0.5)).cast("double").alias("median_rows"), F.max("n").alias("most_rows"), F.round(F.avg("seconds"), 3).alias("mean_seconds"))
