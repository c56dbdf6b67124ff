"""Mixing sources to target weights, by Pareto order sampling of the last copy.

Each source gets a word target; a target of r times its size gives every document floor(r) whole copies
for certain.  One more copy goes to a fixed-size sample of unequal inclusion probabilities: documents are
ranked by random odds over inclusion odds and taken from the top until their words come nearest to what
is left.  Only DataFrame functions; nothing is ranked globally.  A histogram of the ranking variable finds
the one narrow band in which a source's sample ends, and only that band is sorted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.storage import shared_dir, spill

WORD = r"[^\x20\x09-\x0D]+"
SCALE = 1 << 20
BANDS = 40


def source_targets(sources: DataFrame, *, weights=(1, 2, 3), most: int = 3) -> DataFrame:
    """``(source, source_size, ...)`` -> adds ``target``: shares by weight, none above ``most`` times its size.

    Sources by code point, null last, take the weights in turn.  What a full source can't use goes to the
    others by weight until none is above its limit, which is where min(limit, level x weight) sums to all.
    """
    order = Window.orderBy(F.col("source").isNull(), F.col("source"))
    cycle = F.array(*[F.lit(w) for w in weights])
    w = sources.withColumn("weight", F.get(cycle, (F.row_number().over(order) - 1) % len(weights)))
    fill = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").isNull(), F.col("source"))
    upto = fill.rowsBetween(Window.unboundedPreceding, -1)
    after = fill.rowsBetween(0, Window.unboundedFollowing)
    whole = Window.partitionBy()
    w = w.withColumn("level", (F.sum("source_size").over(whole) - F.coalesce(F.sum(F.col("source_size") * most).over(upto), F.lit(0))) / F.sum("weight").over(after))
    # The level is that of the first source, in order of filling, which stays below its limit.
    w = w.withColumn("level", F.first(F.when(F.col("level") * F.col("weight") <= F.col("source_size") * most, F.col("level")), True).over(fill.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    target = F.least(F.col("source_size") * F.lit(float(most)), F.col("level") * F.col("weight"))
    return w.withColumn("target", F.coalesce(target, F.lit(0.0))).drop("level", "weight")


def mix(docs: DataFrame, *, weights=(1, 2, 3), most: int = 3, tilt: float = 0.5, seed: int = 42, key: str = "doc_id", carry=None) -> DataFrame:
    """One row for each row of ``docs``: key, source, size, source_size, target, copies, taken (and ``carry``).

    Size is the number of words (null text: 0).  ``tilt`` in (-1, 1) makes long documents likelier to get
    the last copy (above 0) or less likely (below); a source's expected words don't depend on it.  The
    random numbers hash seed, key and text, so reruns agree, and repeated rows tie: which of them is taken
    shows in no value.  An empty table or one without words gives targets of 0 and takes nothing.
    """
    spark = docs.sparkSession
    folder = shared_dir(spark, "mix")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    digest = F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(F.col(key).cast("string"), F.lit("")), F.md5(text)))
    size = F.regexp_count(text, F.lit(WORD)).cast("long")
    rows = docs.select(F.col(key), F.col("source").cast("string").alias("source"), size.alias("size"), F.conv(F.substring(digest, 1, 13), 16, 10).cast("long").alias("draw"), *([] if carry is None else [carry.alias("carry")]))
    rows = spill(rows.withColumn("length", F.floor(F.log(1.0 + F.col("size")) * SCALE).cast("long")), folder)
    some = F.when(F.col("size") > 0, F.col("length"))
    sums = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum((F.col("size") * F.col("length")).cast("decimal(38,0)")).alias("moment"), F.min(some).alias("short"), F.max(some).alias("long"))
    each = source_targets(sums, weights=weights, most=most)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    each = each.withColumn("whole", F.floor(ratio).cast("long"))
    each = each.withColumn("rest", F.greatest(F.col("target") - F.col("whole") * F.col("source_size"), F.lit(0.0)))
    each = each.withColumn("part", F.when(F.col("source_size") > 0, F.col("rest") / F.col("source_size")).otherwise(0.0))
    middle = F.when(F.col("source_size") > 0, F.col("moment").cast("double") / F.col("source_size")).otherwise(0.0)
    each = each.withColumn("middle", middle).withColumn("reach", F.greatest(F.col("long") - F.col("middle"), F.col("middle") - F.col("short")))
    each = spill(each.drop("moment", "short", "long").withColumnRenamed("source", "of"), folder)

    # Inclusion probabilities lie in (0, 1) and, weighed by size, sum to the words that are left.
    lean = F.when(F.col("reach") > 0, F.greatest(F.lit(-1.0), F.least(F.lit(1.0), (F.col("length") - F.col("middle")) / F.col("reach")))).otherwise(0.0)
    chance = F.col("part") + F.col("part") * (1 - F.col("part")) * tilt * lean
    u = (F.col("draw") + 0.5) / float(1 << 52)
    rank = F.log(u) - F.log(1 - u) - F.log(chance) + F.log(1 - chance)
    open_ = (F.col("size") > 0) & (F.col("part") > 0) & (F.col("part") < 1)
    ranked = rows.join(each, rows["source"].eqNullSafe(each["of"])).withColumn("rank", F.when(open_, rank))
    also = [] if carry is None else ["carry"]
    ranked = spill(ranked.select(key, *also, "source", "size", "draw", "source_size", "target", "whole", "rest", "rank", F.floor(F.greatest(F.lit(-60.0), F.least(F.lit(60.0), F.col("rank"))) * BANDS).cast("int").alias("band")), folder)
    bands = ranked.where("band is not null").groupBy("source", "band").agg(F.sum("size").alias("words"), F.first("rest").alias("rest"))
    running = Window.partitionBy("source").orderBy("band").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = bands.withColumn("upto", F.sum("words").over(running)).where("upto - words <= rest and rest < upto")
    ends = spill(ends.select(F.col("source").alias("of"), F.col("band").alias("last"), (F.col("upto") - F.col("words")).alias("before")), folder)

    placed = ranked.join(ends, ranked["source"].eqNullSafe(ends["of"]), "left")
    inside = F.col("band").isNotNull() & F.col("last").isNotNull() & (F.col("band") == F.col("last"))
    plain = placed.where(~inside).withColumn("more", F.when(F.col("band").isNull(), 0).when(F.col("last").isNull() | (F.col("band") < F.col("last")), 1).otherwise(0))
    cut = Window.partitionBy("source").orderBy("rank", "draw", key, "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    edge = placed.where(inside).withColumn("upto", F.col("before") + F.sum("size").over(cut))
    edge = edge.withColumn("more", F.when(2 * F.col("upto") - F.col("size") <= 2 * F.col("rest"), 1).otherwise(0)).drop("upto")
    both = plain.unionByName(edge).withColumn("copies", F.col("whole") + F.col("more"))
    return both.select(key, *also, "source", "size", "source_size", "target", F.col("copies").cast("long").alias("copies"), (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, *, key: str = "doc_id", **how) -> DataFrame:
    """``docs`` with each row as often as the mix takes it (see ``mix``); rows it doesn't take are gone.

    Copies are looked up by key, source and text hash; of repeated rows each gets the mean of their copies,
    rounded so that the sum is kept.
    """
    folder = shared_dir(docs.sparkSession, "mixed")
    names = docs.columns
    wide = docs.withColumn("__hash", F.xxhash64("text", "source"))
    taken = mix(docs.select(key, "source", "text"), key=key, carry=F.xxhash64("text", "source"), **how)
    lists = taken.groupBy(F.col(key).alias("__id"), F.col("carry").alias("__of")).agg(F.sum("copies").alias("__sum"), F.count("*").alias("__n"))
    lists = spill(lists, folder)
    met = wide.join(lists, wide[key].eqNullSafe(lists["__id"]) & (F.col("__hash") == F.col("__of")))
    same = Window.partitionBy(key, "__hash").orderBy(F.lit(1))
    once = met.where("__n = 1").withColumn("__copies", F.col("__sum"))
    if lists.where("__n > 1").limit(1).count():
        turn = F.row_number().over(same)
        more = met.where("__n > 1").withColumn("__copies", F.floor(F.col("__sum") * turn / F.col("__n")) - F.floor(F.col("__sum") * (turn - 1) / F.col("__n")))
        once = once.unionByName(more)
    return once.where("__copies > 0").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies").cast("int")))).select(*names)
