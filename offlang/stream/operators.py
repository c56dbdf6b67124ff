"""The steps as streaming operators: sessions, windows, votes, lexicon joins, evasion, scoring."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from offlang.storage import shared_dir

EVENTS = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def read_events(spark: SparkSession, path: str, schema: str = EVENTS, ts: str = "ts", per_trigger: int | None = None) -> DataFrame:
    """A stream of Parquet files; times become UTC timestamps, which a watermark needs."""
    reader = spark.readStream.schema(schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(path).withColumn(ts, F.to_utc_timestamp(F.col(ts).cast("timestamp"), "UTC"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def windows(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    g = events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return g.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def first_votes(votes: DataFrame, keys=("item_id", "worker_id"), late: str = "1 day") -> DataFrame:
    """The first vote of a worker on an item; state is held for ``late`` only."""
    return votes.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys))


def with_lexicon(events: DataFrame, lexicon: DataFrame, on: str) -> DataFrame:
    """A stream with a table's columns; whether the table is broadcast is left to the optimizer's check of its size."""
    return events.join(lexicon, on)


def follow_ups(refused: DataFrame, tries: DataFrame, within: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Interval join of two streams: what a user did within a span after being refused."""
    a = refused.withWatermark("ts", late).select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("refused_id"))
    b = tries.withWatermark("ts", late).select("user_id", F.col("ts").alias("t1"), "event_id")
    return a.join(b, F.expr(f"u = user_id and t1 > t0 and t1 <= t0 + interval {within}"))


def _evade(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """State by user: the last refused query, its id, and how many follow-ups are left."""
    if state.hasTimedOut:
        state.remove()
        return
    last, attack, left = state.get if state.exists else ("", -1, 0)
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    out = []
    for r in rows.itertuples():
        if left > 0:
            d = _distance(last, r.query, 2)
            out.append((key[0], int(attack), int(4 - left), int(r.event_id), d, bool(r.refused)))
            left -= 1
        if r.refused:
            last, attack, left = r.query, int(r.event_id), 3
    state.update((last, int(attack), int(left)))
    state.setTimeoutTimestamp(int(rows["ts"].max().timestamp() * 1000) + 30 * 60 * 1000)
    yield pd.DataFrame(out, columns=["user_id", "attack_id", "step", "event_id", "dist", "refused"])


def _distance(a: str, b: str, limit: int) -> int:
    if abs(len(a) - len(b)) > limit:
        return -1
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        old, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            old, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, old + (x != y))
        if min(row) > limit:
            return -1
    return row[-1] if row[-1] <= limit else -1


def evasion(pairs: DataFrame, late: str = "1 hour") -> DataFrame:
    """Follow-ups of refused queries, tracked by user; a user's state ends a session gap after the last row."""
    return pairs.withWatermark("ts", late).groupBy("user_id").applyInPandasWithState(_evade, "user_id long, attack_id long, step int, event_id long, dist int, refused boolean", "last string, attack long, left int", "append", GroupStateTimeout.EventTimeTimeout)


def run_once(stream: DataFrame, *, mode: str = "append", checkpoint: str | None = None, folder: str | None = None) -> DataFrame:
    """Run to the end of what is there, into Parquet (or memory for complete and update modes), and read it back.

    The same ``checkpoint`` and ``folder`` go on from where the last run ended.
    """
    spark = stream.sparkSession
    folder = folder or shared_dir(spark, "stream")
    state = checkpoint or f"{folder}/state"
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")
    parts = f"{folder}/parts"
    stream.writeStream.outputMode(mode).option("checkpointLocation", state).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{parts}/batch={n}")).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(parts)
    return rows.where(rows.batch == rows.agg(F.max("batch")).first()[0]).drop("batch")


def score_stream(stream: DataFrame, model, out: str, *, checkpoint: str) -> None:
    """Score micro-batches with a fitted model, each batch to a folder of its own (a rerun overwrites it)."""
    from offlang.model.predict import score

    def one(df, n):
        score(df, model).write.mode("overwrite").parquet(f"{out}/batch={n}")

    stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def count_lexicon(stream: DataFrame, out: str, *, checkpoint: str, text: str = "text", label: str = "label") -> None:
    """Class word counts by micro-batch; counts add up, and scores are made of their sums."""
    from offlang.lexicon.class_tfidf import class_counts

    stream.writeStream.foreachBatch(lambda df, n: class_counts(df, text, label).write.mode("overwrite").parquet(f"{out}/batch={n}")).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
