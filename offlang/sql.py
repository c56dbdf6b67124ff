"""The SQL surface: tables and operators as temporary views, column helpers as SQL functions.

``register(spark, sf_dir)`` names everything ``offlang_...``; nothing runs until a statement reads it.
"""

from __future__ import annotations

from pyspark.sql import SparkSession

from offlang.functions import table

TABLES = "documents labels conversations events embeddings pages benchmark".split()

#: (name, arguments, type, body); each is a macro that the optimizer sees through.
FUNCTIONS = (
    ("words", "t string", "array<string>", r"regexp_extract_all(lower(t), '[\\p{L}\\p{N}]+', 0)"),
    ("clean", "t string", "string", r"trim(regexp_replace(regexp_replace(lower(t), '[^\\p{L}\\p{N}\\s]+', ' '), '\\s+', ' '))"),
    ("ngrams", "t array<string>, n int", "array<string>", "transform(if(size(t) >= n, sequence(1, size(t) - n + 1), array()), i -> array_join(slice(t, i, n), ' '))"),
    ("draw", "tag string, k string", "bigint", "cast(conv(substring(md5(concat_ws('|', tag, '42', k)), 1, 8), 16, 10) as bigint)"),
    ("mask", "t array<string>, k string, r double", "array<string>", "transform(t, (w, i) -> if(cast(conv(substring(md5(concat_ws('|', 'mask', '42', '0', k, cast(i as string))), 1, 8), 16, 10) as bigint) < cast(r * 4294967296 as bigint), '[MASK]', w))"),
    ("dot", "a array<double>, b array<double>", "double", "aggregate(zip_with(a, b, (x, y) -> x * y), cast(0 as double), (s, x) -> s + x)"),
    ("cosine", "a array<double>, b array<double>", "double", "coalesce(try_divide(aggregate(zip_with(a, b, (x, y) -> x * y), cast(0 as double), (s, x) -> s + x), sqrt(aggregate(a, cast(0 as double), (s, x) -> s + x * x)) * sqrt(aggregate(b, cast(0 as double), (s, x) -> s + x * x))), 0)"),
    ("near", "a string, b string", "boolean", "levenshtein(a, b, 2) between 1 and 2"),
)

#: Queries that are lazy from end to end, by what they are in SQL.
VIEWS = (
    "chat_pairs", "sessions_30m", "sessions_6h", "sessions_1d", "sessions_2d", "session_stats", "topic_hits", "context_sessions_k5", "context_sessions_k2", "context_sessions_overlap", "topic_share", "offence_by_topic", "offence_types",
    "crowd_gated_votes", "crowd_worker_accuracy", "normal_score", "score_histogram", "crowd_labels", "crowd_agreement", "threshold_curve", "attack_follow_ups", "attack_distances", "evasion_attempts", "evasion_report", "altered_words",
    "class_tfidf_scores", "lexicon_top500_offensive", "lexicon_top500_nonoffensive", "dictionary_hits", "mask_all", "corrupt_mixed", "pii_redacted", "token_counts",
)


def register(spark: SparkSession, sf_dir: str, views=VIEWS) -> list[str]:
    """Make the views and functions in this session; returns their names."""
    from offlang.queries import paper

    names = []
    for t in TABLES:
        table(spark, sf_dir, t).createOrReplaceTempView(f"offlang_{t}")
        names.append(f"offlang_{t}")
    for v in views:
        paper.Q[v](spark, sf_dir).createOrReplaceTempView(f"offlang_{v}")
        names.append(f"offlang_{v}")
    for name, args, kind, body in FUNCTIONS:
        spark.sql(f"create or replace temporary function offlang_{name}({args}) returns {kind} return {body}")
        names.append(f"offlang_{name}")
    return names
