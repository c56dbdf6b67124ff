"""A corpus pipeline: quality, near-duplicates, secrets, mixing, token ids.

Every stage works on all rows that its predecessor kept, and its decisions take effect.  All but the
last return the columns of ``documents``.  Stages are written as Parquet in the folder that all executors
share, and read again, so a lost executor costs one stage's tasks at most.
"""

from __future__ import annotations

from offlang import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offlang.llm import mixing, pieces, quality, secrets, simhash
from offlang.storage import shared_dir


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that the quality classifier rejects (score below 0.5)."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality.Classifier.fit(docs, labels).score_whole(docs).where("__score >= 0.5").drop("__score")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each near-duplicate group."""
    return simhash.keep_one(docs, near=True)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace secrets in the texts; no document is dropped."""
    return secrets.redact_documents(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeat or leave out documents so that sources meet their word targets: a row for each copy."""
    return mixing.mixed_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each copy, with an end id: ``doc_id, n_tokens, ids, decoded_sha256``."""
    model = pieces.load_model(spark, _tokenizer_assets.path("piece_bpe_32k.model"))
    done = pieces.encode_documents(docs, model, decode=True)
    return done.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.sha2(F.col("decoded"), 256).alias("decoded_sha256"))


STAGES = [("quality", keep_good), ("near_copies", drop_near_copies), ("secrets", redact_secrets), ("mixing", mix_sources), ("pieces", encode)]

#: A trained classifier, token merges and randomness tests have no SQL; tests hold every stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``, each written and read again."""
    folder = shared_dir(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{number}-{name}"
        made = stage(spark, docs, sf_dir)
        made.write.parquet(path)
        docs = spark.read.schema(made.schema).parquet(path)
    return docs
