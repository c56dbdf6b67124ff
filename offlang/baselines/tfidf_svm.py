"""TF-IDF over the most frequent unigrams and a hinge-loss classifier."""

from __future__ import annotations

import math

from pyspark.ml.classification import LinearSVC
from pyspark.ml.feature import CountVectorizerModel, ElementwiseProduct, Normalizer
from pyspark.ml.linalg import Vectors
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.text.normalize import EVERY_STOP_WORD, drop_stop
from offlang.text.tokenize import words


def tokens(text: str):
    return drop_stop(words(F.col(text)), words=EVERY_STOP_WORD)


def vocabulary(df: DataFrame, text: str = "text", size: int = 2000) -> DataFrame:
    """``(w, freq, df)`` of the most frequent unigrams, ties by word."""
    t = df.select(F.explode(tokens(text)).alias("w"), F.monotonically_increasing_id().alias("d"))
    rows = df.select(F.explode(F.array_distinct(tokens(text))).alias("w")).groupBy("w").agg(F.count("*").alias("df"))
    freq = t.groupBy("w").agg(F.count("*").alias("freq")).orderBy(F.desc("freq"), "w").limit(size)
    return freq.join(rows, "w").select("w", "freq", "df")


def features(df: DataFrame, vocab: DataFrame, key: str = "doc_id", text: str = "text", idf: str = "smooth") -> DataFrame:
    """``(key, w, x)``: tf-idf, rows of unit length under ``smooth``, as they are under ``mllib``."""
    n = df.count()
    shift = 1.0 if idf == "smooth" else 0.0
    tf = df.select(key, F.explode(tokens(text)).alias("w")).groupBy(key, "w").agg(F.count("*").alias("tf"))
    x = tf.join(F.broadcast(vocab), "w").select(key, "w", (F.col("tf") * (F.log((F.lit(n) + 1) / (F.col("df") + 1)) + shift)).alias("x"))
    if idf != "smooth":
        return x.select(key, "w", F.round("x", 6).alias("x"))
    length = x.groupBy(key).agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("n"))
    return x.join(length, key).select(key, "w", F.round(F.col("x") / F.col("n"), 6).alias("x"))


class TfidfSvm:
    def __init__(self, counter, weights, svm):
        self.counter, self.weights, self.svm = counter, weights, svm

    @classmethod
    def fit(cls, df: DataFrame, *, text: str = "text", label: str = "label", vocab: int = 2000, C: float = 1.0, idf: str = "smooth", iterations: int = 50) -> TfidfSvm:
        """A linear hinge classifier on rows (label 0/1); the vocabulary (``vocab`` words) is all the driver holds."""
        n = df.count()
        rows = vocabulary(df, text, vocab).orderBy(F.desc("freq"), "w").collect()
        counter = CountVectorizerModel.from_vocabulary([r["w"] for r in rows] or ["-"], inputCol="__t", outputCol="__tf")
        shift = 1.0 if idf == "smooth" else 0.0
        weights = [math.log((n + 1) / (r["df"] + 1)) + shift for r in rows] or [1.0]
        self = cls(counter, ElementwiseProduct(scalingVec=Vectors.dense(weights), inputCol="__tf", outputCol="__w"), None)
        ready = self.prepare(df, text).select("__x", F.col(label).cast("double").alias("__y")).persist()
        try:
            self.svm = LinearSVC(featuresCol="__x", labelCol="__y", regParam=1 / (C * max(n, 1)), maxIter=iterations, standardization=False, predictionCol="__p", rawPredictionCol="__raw").fit(ready)
        finally:
            ready.unpersist()
        return self

    def prepare(self, df: DataFrame, text: str) -> DataFrame:
        out = self.weights.transform(self.counter.transform(df.withColumn("__t", F.coalesce(tokens(text), F.array().cast("array<string>")))))
        return Normalizer(inputCol="__w", outputCol="__x").transform(out)

    def score(self, df: DataFrame, *, text: str = "text") -> DataFrame:
        out = self.svm.transform(self.prepare(df, text))
        return out.withColumn("yhat", F.col("__p").cast("int")).drop("__t", "__tf", "__w", "__x", "__raw", "__p")
