"""Character corruption of a share of a text's words: a space, a deletion, a swap, a look-alike."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offlang.functions import SPAN, bind, digest, draws, nth, r6

OPS = ("space", "delete", "swap", "lookalike")
# Letters and the signs drawn like them, by position.
LETTERS, SIGNS = "oleastbiz", "0134$7812"


def edited(w: Column, op: Column, at: Column) -> Column:
    """One edit of a word at character ``at`` (1 to length - 1)."""
    head, tail = F.substring(w, F.lit(1), at), F.substring(w, at + 1, F.length(w))
    one = F.substring(w, at, F.lit(1))
    before = F.substring(w, F.lit(1), at - 1)
    return (
        F.when(op == "space", F.concat(head, F.lit(" "), tail))
        .when(op == "delete", F.concat(before, tail))
        .when(op == "swap", F.concat(before, F.substring(w, at + 1, F.lit(1)), one, F.substring(w, at + 2, F.length(w))))
        .otherwise(F.concat(before, F.translate(one, LETTERS, SIGNS), tail))
    )


def corrupt_tokens(tokens: Column, key: Column | str, *, ops=OPS, share: float = 0.3, select: str = "exact", seed: int = 42, min_len: int = 3) -> Column:
    """Array of ``(w, c, op)``: each word, what became of it, and the edit (null: left alone).

    ``exact`` picks round(share x words) of the words of ``min_len`` letters or more with the lowest draws;
    ``bernoulli`` tosses a coin a word.  A word is hashed once: its digest holds the draw, the edit and the place.
    """
    kinds = F.array(*[F.lit(o) for o in ops])

    def plan(start):
        def word(w, i):
            u = digest(start, i)
            return F.when(F.length(w) >= min_len, bind(u, lambda u: F.struct(w.alias("w"), u.alias("u"), rank(u, i).alias("k")))).otherwise(F.struct(w.alias("w"), F.lit(None).cast("string").alias("u"), F.lit(None).cast("string").alias("k")))

        return F.transform(tokens, word)

    def rank(u, i):  # the first draw's digits, then the position: strings in the order of the numbers
        return F.concat(F.substring(u, 1, 8), F.lpad(i.cast("string"), 7, "0"))

    quota = F.round(F.lit(share) * F.size(tokens)).cast("int")

    def pick(p):
        ranked = F.sort_array(F.filter(F.transform(p, lambda x: x["k"]), lambda k: k.isNotNull()))
        exact = F.when(quota > 0, F.get(ranked, F.least(quota, F.size(ranked)) - 1))
        return F.struct(p.alias("p"), (exact if select == "exact" else F.lit(f"{int(share * SPAN):08x}" + "0" * 7)).alias("limit"))

    def one(limit):
        def edit(x):
            w, u = x["w"], x["u"]
            at = (1 + nth(u, 2) % F.greatest(F.length(w) - 1, F.lit(1))).cast("int")
            how = F.struct(F.get(kinds, (nth(u, 1) % len(ops)).cast("int")).alias("op"), at.alias("at"))
            done = bind(how, lambda h: F.struct(w.alias("w"), edited(w, h["op"], h["at"]).alias("c"), h["op"].alias("op")))
            return F.when(x["k"] <= limit, done).otherwise(F.struct(w.alias("w"), w.alias("c"), F.lit(None).cast("string").alias("op")))

        return edit

    # Digests, then the limit they give, then the edits: each is bound once and referred to.
    planned = F.transform(F.array(bind(draws("corrupt", key, seed=seed), plan)), pick)
    return F.get(F.transform(planned, lambda s: F.transform(s["p"], one(s["limit"]))), F.lit(0))


def corrupt(df: DataFrame, text: str = "text", key: str = "doc_id", **how) -> DataFrame:
    """``df`` with ``text`` replaced by its corrupted version, words by single spaces."""
    from offlang.text.tokenize import words

    t = corrupt_tokens(words(F.col(text), "space", lower=False), key, **how)
    return df.withColumn(text, F.array_join(F.transform(t, lambda x: x["c"]), " "))


def audit(df: DataFrame, text: str = "text", key: str = "doc_id", **how) -> DataFrame:
    """``(op, n, mean_distance, most_distance)`` over the words that were edited, in bytes-safe ASCII words."""
    from offlang.text.tokenize import words

    t = df.select(F.explode(corrupt_tokens(words(F.col(text), "space", lower=False), key, **how)).alias("x")).select("x.*")
    t = t.where(F.col("op").isNotNull() & F.col("w").rlike(r"^[\x00-\x7F]+$")).withColumn("d", F.levenshtein("w", "c"))
    return t.groupBy("op").agg(F.count("*").alias("n"), r6(F.avg("d")).alias("mean_distance"), F.max("d").cast("long").alias("most_distance"))
