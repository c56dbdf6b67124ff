"""Crowd labels: gated votes, normal scores, labels by threshold, agreement."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import chance, r6


def derive_votes(labels: DataFrame, *, noise: float = 0.15, careless: float = 0.05) -> DataFrame:
    """Votes made from a labelled table: ``item_id, worker_id, set_id, slot, is_check, gold, vote``.

    Ten slots an item; rows of a slot, by item, fill sets of three, each with two check rows (gold 0 and 1).
    ``vote`` 1 is "not offensive".
    """
    slots = labels.select(F.col("doc_id").alias("item_id"), F.col("toxic"), F.explode(F.sequence(F.lit(0), F.lit(9))).alias("slot"))
    w = Window.partitionBy("slot").orderBy("item_id")
    wrong = chance(noise, "vote", "item_id", "slot")
    rows = slots.select("item_id", "slot", F.floor((F.row_number().over(w) - 1) / 3).cast("long").alias("set_id"), ((F.col("toxic") == 0) != wrong).cast("int").alias("vote"))
    rows = rows.withColumn("worker_id", F.concat_ws("-", "slot", "set_id"))
    sets = rows.select("slot", "set_id", "worker_id").distinct().withColumn("gold", F.explode(F.array(F.lit(0), F.lit(1))))
    miss = chance(careless, "check", "slot", "set_id", "gold")
    checks = sets.select(F.lit(None).cast("long").alias("item_id"), "worker_id", "set_id", "slot", F.lit(True).alias("is_check"), "gold", F.when(miss, 1 - F.col("gold")).otherwise(F.col("gold")).alias("vote"))
    items = rows.select("item_id", "worker_id", "set_id", "slot", F.lit(False).alias("is_check"), F.lit(None).cast("int").alias("gold"), "vote")
    return items.unionByName(checks)


def gate_votes(votes: DataFrame, *, scope: str = "set") -> DataFrame:
    """Item votes of sets - or workers - whose checks are all right."""
    keys = ["worker_id", "set_id"] if scope == "set" else ["worker_id"]
    failed = votes.where("is_check and vote <> gold").select(*keys).distinct()
    return votes.where("not is_check").join(failed, keys, "left_anti")


def normal_score(votes: DataFrame, *by: str, n_votes: int = 10, short: str = "keep") -> DataFrame:
    """``(item_id, n_votes, score)``: how many of the first ``n_votes`` votes say "not offensive"."""
    w = Window.partitionBy("item_id", *by).orderBy("slot", "worker_id")
    first = votes.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= n_votes)
    out = first.groupBy("item_id", *by).agg(F.count("*").alias("n_votes"), F.sum("vote").alias("score"))
    return out.where(F.col("n_votes") == n_votes) if short == "drop" else out


def score_histogram(scores: DataFrame, n_votes: int = 10) -> DataFrame:
    """Items by score from 0 to ``n_votes``; empty scores have a row of 0."""
    bins = scores.sparkSession.range(n_votes + 1).withColumnRenamed("id", "score")
    return bins.join(scores.groupBy(F.col("score").cast("long").alias("score")).agg(F.count("*").alias("n")), "score", "left").select("score", F.coalesce("n", F.lit(0)).alias("n"))


def label_by_threshold(scores: DataFrame, *, cut: int = 5, offensive_if: str = "lt") -> DataFrame:
    test = F.col("score") < cut if offensive_if == "lt" else F.col("score") <= cut
    return scores.withColumn("label", test.cast("int"))


def class_share(labelled: DataFrame) -> DataFrame:
    return labelled.agg(F.count("*").alias("n"), r6(F.avg(1 - F.col("label"))).alias("normal"), r6(F.avg("label")).alias("offensive"))


def threshold_curve(scores: DataFrame, n_votes: int = 10) -> DataFrame:
    """The offensive share at every cut, from the histogram alone."""
    h = score_histogram(scores, n_votes)
    cuts = scores.sparkSession.range(n_votes + 1).withColumnRenamed("id", "cut")
    return cuts.join(F.broadcast(h)).groupBy("cut").agg(r6(F.try_divide(F.sum(F.when(F.col("score") < F.col("cut"), F.col("n")).otherwise(0)), F.sum("n"))).alias("offensive"))


def agreement(votes: DataFrame) -> DataFrame:
    """One row: observed agreement, chance agreement and the chance-corrected (multi-rater) agreement."""
    each = votes.groupBy("item_id").agg(F.count("*").alias("n"), F.sum("vote").alias("a")).where("n > 1")
    pair = (F.col("a") * (F.col("a") - 1) + (F.col("n") - F.col("a")) * (F.col("n") - F.col("a") - 1)) / (F.col("n") * (F.col("n") - 1))
    s = each.agg(F.count("*").alias("n_items"), F.avg(pair).alias("o"), (F.sum("a") / F.sum("n")).alias("p"))
    chance_ = F.col("p") * F.col("p") + (1 - F.col("p")) * (1 - F.col("p"))
    return s.select("n_items", r6(F.col("o")).alias("observed"), r6(chance_).alias("by_chance"), r6(F.try_divide(F.col("o") - chance_, 1 - chance_)).alias("corrected"))


def worker_accuracy(votes: DataFrame, *by: str) -> DataFrame:
    """``(worker_id, by, n_checks, n_right, accuracy)``: how often a worker's check votes agree with the gold ones."""
    right = F.count_if(F.col("vote") == F.col("gold"))
    each = votes.where("is_check").groupBy("worker_id", *by).agg(F.count("*").alias("n_checks"), right.alias("n_right"))
    return each.withColumn("accuracy", r6(F.col("n_right") / F.col("n_checks")))
