"""Rows that only one model gets right, and words that flip a decision."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def only_correct(preds: DataFrame, model: str, key: str = "doc_id") -> DataFrame:
    """Rows of long ``preds(key, label, model, yhat)`` that ``model`` alone gets right."""
    ok = (F.col("yhat") == F.col("label")).cast("int")
    each = preds.groupBy(key, "label").agg(F.max(F.when(F.col("model") == model, ok)).alias("own"), F.max(F.when(F.col("model") != model, ok)).alias("others"))
    return each.where("own = 1 and others = 0").select(key, "label")


def word_flip(df: DataFrame, text: str, ws: list[str], score, key: str = "doc_id") -> DataFrame:
    """``(word, n_with, n_flipped)``: texts with a word, and those whose decision changes once it is taken out.

    ``score`` maps a frame with ``text`` to one with ``yhat``; both versions of a text are scored in one pass.
    """
    long_ = df.select(key, F.col(text).alias("t"), F.explode(F.array(*[F.lit(w) for w in ws])).alias("word")).where(F.col("t").isNotNull())
    hit = F.concat(F.lit(r"(?i)(?<![\p{L}\p{N}])"), F.col("word"), F.lit(r"(?![\p{L}\p{N}])"))
    hits = long_.where(F.regexp_like(F.col("t"), hit))
    both = hits.select(key, "word", F.explode(F.array(F.struct(F.lit(0).alias("v"), F.col("t").alias("text")), F.struct(F.lit(1).alias("v"), F.regexp_replace("t", hit, F.lit("")).alias("text")))).alias("x")).select(key, "word", "x.v", "x.text")
    each = score(both).groupBy(key, "word").agg(F.max(F.when(F.col("v") == 0, F.col("yhat"))).alias("a"), F.max(F.when(F.col("v") == 1, F.col("yhat"))).alias("b"))
    return each.groupBy("word").agg(F.count("*").alias("n_with"), F.count_if(F.col("a") != F.col("b")).alias("n_flipped"))
