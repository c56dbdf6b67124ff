"""Class-level TF-IDF: the words that stand for a class, and lexicons made of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.text.normalize import drop_stop
from offlang.text.tokenize import words


def class_counts(df: DataFrame, text: str, label: str, *by: str, tf: str = "tokens", stop=None) -> DataFrame:
    """``(by, class, w, tf)``; ``doc_presence`` counts a word once a text, so repeated lines don't matter."""
    t = words(F.col(text))
    t = drop_stop(t, words=stop) if stop is not None else t
    t = F.array_distinct(t) if tf == "doc_presence" else t
    return df.select(*by, F.col(label).cast("int").alias("class"), F.explode(t).alias("w")).groupBy(*by, "class", "w").agg(F.count("*").alias("tf"))


def score_counts(counts: DataFrame, *by: str, min_count: int = 1) -> DataFrame:
    """Scores from counts, which may be sums of counts of parts: tf over the class's length x ln(1 + A/f).

    A is the mean length of a class, f a word's total over classes.  The text is not read again, and class
    lengths (a row a class) are all that is broadcast.
    """
    by = list(by)
    length = counts.groupBy(*by, "class").agg(F.sum("tf").alias("length"))
    mean = length.groupBy(*by).agg(F.avg("length").alias("mean"))
    total = counts.groupBy(*by, "w").agg(F.sum("tf").alias("f")).where(F.col("f") >= min_count)
    out = counts.join(total, [*by, "w"]).join(F.broadcast(length), [*by, "class"])
    out = out.join(F.broadcast(mean), by) if by else out.join(F.broadcast(mean))
    return out.select(*by, "class", "w", "tf", (F.col("tf") / F.col("length") * F.log(1 + F.col("mean") / F.col("f"))).alias("score"))


def class_tfidf(df: DataFrame, text: str, label: str, *by: str, tf: str = "tokens", stop=None, min_count: int = 1) -> DataFrame:
    return score_counts(class_counts(df, text, label, *by, tf=tf, stop=stop), *by, min_count=min_count)


def class_lexicon(scores: DataFrame, k: int = 500, *by: str, overlap: str = "higher_class") -> DataFrame:
    """``(class, w, tf, score, rank)``: the k best words of each class, ties by word.

    ``higher_class`` gives a word to the class where it scores higher (ties: class 1) before ranking,
    ``drop`` leaves out words that are in both lists, ``keep`` leaves both.
    """
    s = scores.withColumn("score", F.round("score", 9))
    if overlap == "higher_class":
        w = Window.partitionBy(*by, "w").orderBy(F.desc("score"), F.desc("class"))
        s = s.withColumn("__best", F.row_number().over(w)).where("__best = 1").drop("__best")
    rank = Window.partitionBy(*by, "class").orderBy(F.desc("score"), "w")
    top = s.withColumn("rank", F.row_number().over(rank)).where(F.col("rank") <= k)
    if overlap == "drop":
        once = top.groupBy(*by, "w").agg(F.count("*").alias("__n")).where("__n = 1").drop("__n")
        top = top.join(once, [*by, "w"])
    return top.select(*by, "class", "w", "tf", "score", "rank")


def from_words(ws: list[str]):
    """A given list in the place of a fitted lexicon."""
    return sorted(set(ws))


def word_lists(lexicon: DataFrame) -> tuple[list[str], list[str]]:
    """(offensive, non-offensive) words; at most two times k of them reach the driver."""
    rows = lexicon.select("class", "w").collect()
    return sorted(r["w"] for r in rows if r["class"] == 1), sorted(r["w"] for r in rows if r["class"] == 0)


def detect(df: DataFrame, text: str, ws: list[str], *, fold: bool = False):
    """Adds ``yhat``: 1 if any word of the list occurs - the dictionary filter that evasion defeats."""
    from offlang.text.normalize import fold_confusables

    c = fold_confusables(F.col(text)) if fold else F.col(text)
    return df.withColumn("yhat", F.coalesce(F.arrays_overlap(words(c), F.array(*[F.lit(w) for w in ws])), F.lit(False)).cast("int"))


def rising(scores_old: DataFrame, scores_new: DataFrame, k: int = 50) -> DataFrame:
    """Words of class 1 whose score rose most from one part of the data to another."""
    a = scores_old.where("class = 1").select("w", F.col("score").alias("old"))
    b = scores_new.where("class = 1").select("w", F.col("score").alias("new"))
    d = b.join(a, "w", "left").select("w", F.round(F.col("new") - F.coalesce("old", F.lit(0.0)), 9).alias("rise"))
    return d.orderBy(F.desc("rise"), "w").limit(k)


def expand(seed: list[str], vectors: DataFrame, k: int = 10) -> DataFrame:
    """``(w, like, cos)``: the k words nearest to each seed word in ``vectors(w, z)``; the seeds are few and broadcast."""
    from offlang.model.losses import cosine

    s = vectors.where(F.col("w").isin(*seed)).select(F.col("w").alias("like"), F.col("z").alias("zs"))
    near = vectors.where(~F.col("w").isin(*seed)).join(F.broadcast(s)).withColumn("cos", F.round(cosine(F.col("z"), F.col("zs")), 6))
    w = Window.partitionBy("like").orderBy(F.desc("cos"), "w")
    return near.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("like", "w", "cos", "rank")
