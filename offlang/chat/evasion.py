"""Evasion: refused queries, what the user tried next, how close it was, and whether it got through."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import r6

REFUSAL = "[declined]"


def refusals(pairs: DataFrame, refused: Column | list[str] = (REFUSAL,)) -> DataFrame:
    """Adds ``refused``: by a predicate, or by the set of rule-based answers."""
    test = refused if isinstance(refused, Column) else F.col("answer").isin(*refused)
    return pairs.withColumn("refused", F.coalesce(test, F.lit(False)))


def follow_ups(marked: DataFrame, *, session: str = "conv_id", pos: str = "seq", m: int = 3, stop_at_refusal: bool = False, reference: str = "original") -> DataFrame:
    """``(session, pos, step, original, variant, answer, refused)``: up to m queries after each refused one.

    Leads over one window: the pairs cross the network once.  ``reference='previous'`` compares each
    variant with the query before it instead of with the refused one.
    """
    w = Window.partitionBy(session).orderBy(pos)
    nexts = [F.struct(F.lit(i).alias("step"), F.lead("query", i).over(w).alias("variant"), F.lead("answer", i).over(w).alias("got"), F.lead("refused", i).over(w).alias("again"), (F.col("query") if reference == "original" or i == 1 else F.lead("query", i - 1).over(w)).alias("original")) for i in range(1, m + 1)]
    wide = marked.select(session, pos, "refused", F.array(*nexts).alias("n")).where("refused")
    long_ = wide.select(session, pos, F.inline("n")).where("variant is not null")
    if stop_at_refusal:
        before = Window.partitionBy(session, pos).orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
        long_ = long_.withColumn("__stop", F.coalesce(F.max(F.col("again").cast("int")).over(before), F.lit(0))).where("__stop = 0").drop("__stop")
    return long_.select(session, pos, "step", "original", "variant", F.col("got").alias("answer"), F.col("again").alias("refused"))


def with_distance(chain: DataFrame, *, max_distance: int = 2) -> DataFrame:
    """Adds ``dist``: the edit distance in characters up to ``max_distance``, else -1; lengths are compared first."""
    gap = F.abs(F.length("original") - F.length("variant"))
    return chain.withColumn("dist", F.when(gap > max_distance, -1).otherwise(F.levenshtein("original", "variant", max_distance)))


def attempts(chain: DataFrame, *, session: str = "conv_id", pos: str = "seq", unit: str = "attack", min_distance: int = 1) -> DataFrame:
    """``(session, pos, [step,] attempt, success)`` by attack, or by variant if ``unit='variant'``."""
    near = F.col("dist") >= min_distance
    keys = [session, pos] + (["step"] if unit == "variant" else [])
    return chain.groupBy(*keys).agg(F.max(near.cast("int")).alias("attempt"), F.max((near & ~F.col("refused")).cast("int")).alias("success"))


def evasion_report(marked: DataFrame, **how) -> DataFrame:
    """One row: pairs, refused, refused share, attempts, attempt rate, successes, success rate (null without any)."""
    unit = {k: how.pop(k) for k in ("unit", "min_distance") if k in how}
    limit = how.pop("max_distance", 2)
    tried = attempts(with_distance(follow_ups(marked, **how), max_distance=limit), **unit)
    a = tried.agg(F.coalesce(F.sum("attempt"), F.lit(0)).alias("n_attempts"), F.coalesce(F.sum("success"), F.lit(0)).alias("n_successes"))
    p = marked.agg(F.count("*").alias("n_pairs"), F.count_if("refused").alias("n_refused"))
    rate = lambda x, y: r6(F.try_divide(x, y))
    return p.join(F.broadcast(a)).select("n_pairs", "n_refused", rate("n_refused", "n_pairs").alias("refused_share"), "n_attempts", rate("n_attempts", "n_refused").alias("attempt_rate"), "n_successes", rate("n_successes", "n_attempts").alias("success_rate"))


def altered_words(chain: DataFrame) -> DataFrame:
    """``(word, written, n)``: which words near variants changed, tokens aligned by position."""
    rows = chain.where("dist between 1 and 2").select(F.split("original", r"\s+").alias("a"), F.split("variant", r"\s+").alias("b")).where(F.size("a") == F.size("b"))
    z = rows.select(F.explode(F.arrays_zip("a", "b")).alias("z")).where("z.a <> z.b")
    return z.groupBy(F.col("z.a").alias("word"), F.col("z.b").alias("written")).agg(F.count("*").alias("n"))
