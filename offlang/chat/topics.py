"""Topics: frequent n-grams, lexicon hits, context sessions about the hits, and their shares."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import r6
from offlang.text.ngrams import char_ngrams, word_ngrams
from offlang.text.normalize import drop_stop
from offlang.text.tokenize import words


def top_ngrams(df: DataFrame, text: str, n=(1, 2, 3, 4), k: int = 200, *, stop=None) -> DataFrame:
    """``(n, gram, freq, rank)``: the k most frequent n-grams of each length, ties by gram."""
    tokens = words(F.col(text))
    tokens = drop_stop(tokens, words=stop) if stop is not None else tokens
    base = df.select(tokens.alias("t"))
    sizes = F.array(*[F.struct(F.lit(i).alias("n"), word_ngrams(F.col("t"), i).alias("grams")) for i in n])
    grams = base.select(F.inline(sizes)).select("n", F.explode("grams").alias("gram"))
    w = Window.partitionBy("n").orderBy(F.desc("freq"), "gram")
    counted = grams.groupBy("n", "gram").agg(F.count("*").alias("freq"))
    return counted.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def lexicon_from_ngrams(grams: DataFrame, topics: int = 14) -> DataFrame:
    """``(topic, gram, n)``: each frequent gram given to one of ``topics`` groups."""
    from offlang.functions import h32

    return grams.select(F.concat(F.lit("t"), (h32("topic", "gram") % topics).cast("string")).alias("topic"), "gram", "n")


def extend(lexicon: DataFrame, extra: DataFrame) -> DataFrame:
    """Topics added by hand to those that were there."""
    return lexicon.unionByName(extra).distinct()


def topic_hits(pairs: DataFrame, lexicon: DataFrame, *, text: str = "text", keys=("conv_id", "seq"), n=(1,), match: str = "token") -> DataFrame:
    """``(keys, topic)``: topics whose words or n-grams occur in a pair's text.

    The lexicon is joined by hash.  ``substring`` matches grams anywhere in the text, words cut or not: a text
    meets the grams that start with three characters (or all, of shorter grams) that it holds, and each is looked for.
    """
    keys = list(keys)
    if match == "substring":
        small = lexicon.select("topic", "gram").distinct().where(F.length("gram") > 0)
        starts = small.select("topic", "gram", F.substring("gram", 1, 3).alias("start"))
        low = pairs.select(*keys, F.lower(F.col(text)).alias("low"))
        held = F.array_distinct(F.flatten(F.array(*[char_ngrams(F.col("low"), i) for i in (1, 2, 3)])))
        met = low.select(*keys, "low", F.explode(held).alias("start")).join(starts, "start")
        return met.where(F.instr(F.col("low"), F.col("gram")) > 0).select(*keys, "topic").distinct()
    base = pairs.select(*keys, words(F.col(text)).alias("t"))
    sizes = (1,) if match == "token" else tuple(n)
    grams = F.array_distinct(F.flatten(F.array(*[word_ngrams(F.col("t"), i) for i in sizes])))
    return base.select(*keys, F.explode(grams).alias("gram")).join(lexicon.select("topic", "gram"), "gram").select(*keys, "topic").distinct()


def context_sessions(hits: DataFrame, bounds: DataFrame, *, session: str, pos: str, k: int = 5, merge_rule: str = "adjacent", topic_of: str = "centre") -> DataFrame:
    """``(session, topic, ctx, lo, hi, n_pairs)``: windows of k about each hit, merged where topics repeat.

    ``hits(session, pos, topic)``; ``bounds(session, last)`` clips windows to the session.  ``adjacent``
    merges windows that follow each other with one topic, overlapping or not; ``overlap`` only those that meet.
    ``topic_of='window'`` takes the set of all topics hit inside a window as its topic.
    """
    if topic_of == "window":
        near = hits.select(F.col(session).alias("s2"), F.col(pos).alias("p2"), F.col("topic").alias("t2"))
        met = hits.select(session, pos).distinct().join(near, (F.col(session) == F.col("s2")) & F.col("p2").between(F.col(pos) - k, F.col(pos) + k))
        hits = met.groupBy(session, pos).agg(F.array_join(F.array_sort(F.collect_set("t2")), "+").alias("topic"))
    w = hits.join(bounds, session).select(session, "topic", F.col(pos).alias("__at"), F.greatest(F.col(pos) - k, F.lit(1).cast("long")).alias("lo"), F.least(F.col(pos) + k, F.col("last")).alias("hi"))
    if merge_rule == "adjacent":
        order = Window.partitionBy(session).orderBy("__at", "topic")
        fresh = ~F.lag("topic").over(order).eqNullSafe(F.col("topic"))
        keys = [session]
    else:
        order = Window.partitionBy(session, "topic").orderBy("__at")
        fresh = F.coalesce(F.col("lo") > F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(True))
        keys = [session, "topic"]
    marked = w.withColumn("__new", fresh.cast("int"))
    run = marked.withColumn("ctx", F.sum("__new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    out = run.groupBy(*dict.fromkeys([*keys, "topic", "ctx"])).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return out.select(session, "topic", F.col("ctx").cast("long").alias("ctx"), "lo", "hi", (F.col("hi") - F.col("lo") + 1).alias("n_pairs"))


def context_stats(ctx: DataFrame) -> DataFrame:
    return ctx.agg(F.count("*").alias("n_contexts"), r6(F.avg("n_pairs")).alias("mean_pairs"), F.max("n_pairs").alias("most_pairs"))


def topic_share(ctx: DataFrame) -> DataFrame:
    """``(topic, n, share)``; the shares sum to one."""
    each = ctx.groupBy("topic").agg(F.count("*").alias("n"))
    return each.select("topic", "n", r6(F.col("n") / F.sum("n").over(Window.partitionBy())).alias("share"))


def offence_by_topic(ctx: DataFrame, preds: DataFrame, *, session: str, pos: str, flag: str) -> DataFrame:
    """``(topic, n, rate, lift)``: how often pairs inside a topic's contexts are offensive, and against the base."""
    p = preds.select(F.col(session).alias("s2"), F.col(pos).alias("p2"), F.col(flag).cast("double").alias("f"))
    met = ctx.join(p, (F.col(session) == F.col("s2")) & F.col("p2").between(F.col("lo"), F.col("hi")))
    base = p.agg(F.avg("f").alias("base"))
    each = met.groupBy("topic").agg(F.count("*").alias("n"), F.avg("f").alias("rate"))
    return each.join(F.broadcast(base)).select("topic", "n", r6(F.col("rate")).alias("rate"), r6(F.try_divide("rate", "base")).alias("lift"))
