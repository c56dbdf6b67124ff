"""Streaming operators run to the end of the given events and held against their batch results."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from offlang.functions import table
from offlang.queries import fixtures as fx
from offlang.storage import shared_dir
from offlang.stream import operators as st

Q: dict = {}
SQL: dict[str, str] = {}
FLUSH = "2030-01-01 00:00:00"


def replay(s, d, files: int = 10):
    """The events as time-ordered files, and a far later row that closes every window; it is dropped from results."""
    path = shared_dir(s, "events")
    e = table(s, d, "events")
    cut = e.withColumn("part", F.ntile(files).over(Window.orderBy("ts", "event_id")))
    for i in range(1, files + 1):
        cut.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(path)
    last = e.limit(1).select(F.lit(-1).cast("long").alias("event_id"), F.lit(FLUSH).cast("timestamp_ntz").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("flush").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    last.coalesce(1).write.mode("append").parquet(path)
    return st.read_events(s, path, per_trigger=1)


def query(name, sql=None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


@query("stream_session", "with c as (select *, coalesce((epoch_us(ts) - lag(epoch_us(ts)) over w > 86400000000)::int, 1) as f from events window w as (partition by user_id order by ts)), s as (select *, sum(f) over (partition by user_id order by ts rows unbounded preceding) as k from c) select user_id, min(ts)::timestamp as start, count(*) as n from s group by user_id, k")
def _session(s, d):
    return st.run_once(st.sessions(replay(s, d), "1 day")).where("user_id >= 0").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_tumbling", "select time_bucket(interval 1 hour, ts)::timestamp as start, event_type, count(*) as n from events group by 1, 2")
def _tumbling(s, d):
    return st.run_once(st.windows(replay(s, d))).where("event_type <> 'flush'").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("stream_sliding", "select (time_bucket(interval 6 hour, ts) - k * interval 6 hour)::timestamp as start, event_type, count(*) as n from events, range(2) t(k) group by 1, 2")
def _sliding(s, d):
    return st.run_once(st.windows(replay(s, d), "12 hours", "6 hours")).where("event_type <> 'flush'").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("stream_dedup", "select user_id, event_type, count(*) as n from events group by 1, 2")
def _dedup(s, d):
    e = replay(s, d)
    again = e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    return st.run_once(st.first_votes(again, ("event_id",), "2 days")).where("user_id >= 0").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))


@query("stream_static_join", "select event_id, upper(event_type) as topic from events")
def _static(s, d):
    names = table(s, d, "events").select("event_type").distinct().withColumn("topic", F.upper("event_type"))
    return st.run_once(st.with_lexicon(replay(s, d), names, "event_type")).select("event_id", "topic")


@query("stream_stream_join", "select a.event_id as refused_id, b.event_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 12 hour where a.event_type = 'error' and b.event_type <> 'error'")
def _join(s, d):
    e = replay(s, d)
    return st.run_once(st.follow_ups(e.where("event_type = 'error'"), e.where("event_type not in ('error', 'flush')"), "12 hours")).select("refused_id", "event_id")


@query("stream_late_rows", "select count(*) as n from events")
def _late(s, d):
    """Rows older than the watermark are dropped: only those in time are counted."""
    path = shared_dir(s, "late")
    e = table(s, d, "events")
    e.coalesce(1).write.parquet(path)
    stream = st.read_events(s, path, per_trigger=1)
    again = {"checkpoint": shared_dir(s, "late-state"), "folder": shared_dir(s, "late-out")}
    st.run_once(st.windows(stream), **again)
    last = e.limit(1).withColumns({"event_id": F.lit(-1).cast("long"), "ts": F.lit(FLUSH).cast("timestamp_ntz"), "event_type": F.lit("flush")})
    last.coalesce(1).write.mode("append").parquet(path)
    st.run_once(st.windows(stream), **again)
    e.withColumn("event_type", F.lit("late")).coalesce(1).write.mode("append").parquet(path)
    rows = st.run_once(st.windows(stream), **again)
    return rows.where("event_type <> 'flush'").agg(F.sum("n").alias("n"))


@query("stream_evasion")
def _evasion(s, d):
    """Every error is a refused query, whose text is the event's type and value."""
    e = replay(s, d).where("user_id >= 0").select("user_id", "ts", "event_id", F.concat_ws(" ", "event_type", F.col("value").cast("int").cast("string")).alias("query"), (F.col("event_type") == "error").alias("refused"))
    return st.run_once(st.evasion(e))


@query("stream_lexicon", f"with {fx.LABELLED} select label as class, w, count(*) as tf from (select label, unnest({fx.sql_words('text')}) as w from labelled) group by 1, 2")
def _lexicon(s, d):
    """Class word counts by micro-batch, added up."""
    base = shared_dir(s, "stream-lexicon")
    fx.labelled(s, d).select("doc_id", "text", "label").repartition(3).write.parquet(f"{base}/in")
    stream = s.readStream.schema("doc_id long, text string, label int").option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    st.count_lexicon(stream, f"{base}/out", checkpoint=f"{base}/state")
    return s.read.parquet(f"{base}/out").groupBy("class", "w").agg(F.sum("tf").alias("tf"))
