"""Utterance pairs from role-tagged turns, and the statistics of a corpus of pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import r6


def build_pairs(turns: DataFrame, *, keep_orphans: bool = False) -> DataFrame:
    """``(conv_id, seq, query, answer)``: a user turn and the assistant turn right after it.

    ``keep_orphans`` keeps unanswered user turns with a null answer.  One shuffle, on conv_id.
    """
    w = Window.partitionBy("conv_id").orderBy("turn")
    spoken = turns.where(F.col("role").isin("user", "assistant"))
    wide = spoken.select("conv_id", "turn", "role", F.col("text").alias("query"), F.lead("role").over(w).alias("__next"), F.lead("text").over(w).alias("answer"))
    asked = wide.where("role = 'user'").withColumn("answer", F.when(F.col("__next") == "assistant", F.col("answer")))
    kept = asked if keep_orphans else asked.where("__next = 'assistant'")
    return kept.select("conv_id", F.row_number().over(w).cast("long").alias("seq"), "query", "answer")


def taught_pairs(docs: DataFrame) -> DataFrame:
    """A document's first line as the question, the rest (null if there is none) as the answer."""
    at = F.instr("text", "\n")
    return docs.select("doc_id", "lang", F.when(at > 0, F.substring(F.col("text"), F.lit(1), at - 1)).otherwise(F.col("text")).alias("query"), F.when(at > 0, F.substring(F.col("text"), at + 1, F.length("text"))).alias("answer"))


def corpus_stats(pairs: DataFrame, user_col: str, *by: str, approx: bool = False) -> DataFrame:
    """Pairs, mean lengths in characters, distinct users; distinct by a sketch if ``approx``."""
    users = F.approx_count_distinct(user_col) if approx else F.count_distinct(F.col(user_col))
    return pairs.groupBy(*by).agg(F.count("*").alias("n_pairs"), r6(F.avg(F.length("query"))).alias("mean_query"), r6(F.avg(F.length("answer"))).alias("mean_answer"), users.cast("long").alias("n_users"))
