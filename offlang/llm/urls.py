"""URL filters: given host/path rules first, mined association rules for every other url.

Labelled urls become baskets of tokens; Spark's FP-growth mines the token combinations that go with a
label.  Tokens that always come together are mined as one.  FP-growth gets the tokens that are among the few most
tied to the label in each of their baskets, so that a template of many tokens has a bounded number of combinations
there; combinations with any other token are counted level by level, all of them.  Rules below the wanted support, confidence or lift
are pruned, and so are those that add tokens to a rule of the same verdict and no less confidence.  The rest
become an inverted index from token to rules: a url looks up its tokens, counts hits by rule, and a rule
fires where all its tokens were hit.  Few rules are matched row by row, without a shuffle; many by a join.
"""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offlang.functions import bind
from offlang.storage import shared_dir, spill

HOST_CASE = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: Column) -> Column:
    """What lies between the first ``://`` and ``/``, ``?``, ``#`` or the end, A-Z lower-cased; else empty."""
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^(?:(?!://).)*://([^/?#]*)", 1), F.lit("")), *HOST_CASE)


def path_of(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end; empty without ``://``."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^(?:(?!://).)*://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: dict[str, str]) -> Column:
    """The longest of ``rules`` (``host/path`` -> verdict) that fits: its host or a subdomain, its path a prefix."""
    found = F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r), r)):
        domain, slash, start = rule.partition("/")
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith(slash + start)
        found = F.when(fits, F.lit(rule)).otherwise(found)
    return found


def url_tokens(host: Column, path: Column, url: Column) -> Column:
    """The distinct tokens of a url: its domain labels, path words and query keys; digit runs become ``0``."""

    def words(kind: str, text: Column) -> Column:
        flat = F.regexp_replace(F.lower(text), r"[0-9]+", "0")
        return F.transform(F.regexp_extract_all(flat, F.lit(r"[\p{L}\p{N}_-]+"), 0), lambda x: F.concat(F.lit(kind + ":"), x))

    query = F.coalesce(F.regexp_extract(url, r"\?([^#]*)", 1), F.lit(""))
    keys = F.regexp_replace(query, r"=[^&]*", " ")
    return F.array_distinct(F.concat(words("h", host), words("p", path), words("q", keys)))


#: A mined rule.
RULE = "tokens array<string>, verdict string, confidence double, support double, lift double"


def mined_rules(baskets: DataFrame, *, labels=("allow", "block"), min_support: float = 0.002, min_count: int = 20, min_confidence: float = 0.6, min_lift: float = 1.2, max_tokens: int = 4, widest: int = 16) -> DataFrame:
    """``(tokens, verdict, confidence, support, lift)`` from ``baskets(tokens, label)``.

    Null labels and empty baskets teach nothing; no baskets give no rules.  Rules have ``max_tokens`` tokens at
    most.  Of tokens that occur in the same baskets the first by name stands for all.  Of a basket of more than
    ``widest`` frequent tokens FP-growth gets at most that many, those whose label shares differ most from the
    share of all, so it has at most two to that power of combinations.  A token left out of one basket is left out of all
    there, and ``_rules_with`` counts what it is part of, so no rule is lost and all counts are those of whole baskets.
    """
    spark = baskets.sparkSession
    folder = shared_dir(spark, "urls")
    rows = baskets.where(F.col("label").isin(*labels) & (F.size("tokens") > 0)).select(F.array_distinct("tokens").alias("tokens"), "label")
    rows = spill(rows.withColumn("id", F.monotonically_increasing_id()), folder)
    n = rows.count()
    if not n:
        return spark.createDataFrame([], RULE)
    least = max(min_count, math.ceil(min_support * n))
    shares = rows.groupBy("label").agg((F.count("*") / n).alias("all"))
    each = rows.select("id", "label", F.explode("tokens").alias("token"))
    # Two sums of hashes tell which tokens lie in the same baskets.
    marks = [F.sum(F.xxhash64(F.lit(k), "id").cast("decimal(38,0)")).alias(f"m{k}") for k in (1, 2)]
    kinds = each.groupBy("token").agg(F.count("*").alias("n"), *marks).where(F.col("n") >= least)
    stands = kinds.groupBy("n", "m1", "m2").agg(F.min("token").alias("token")).select("token", "n")
    by_label = each.join(stands, "token").groupBy("token", "n", "label").agg(F.count("*").alias("k"))
    tied = by_label.join(shares, "label").groupBy("token").agg(F.max(F.abs(F.col("k") / F.col("n") - F.col("all"))).alias("tie"))
    tied = spill(tied, folder)
    kept = each.join(tied, "token").groupBy("id", "label").agg(F.sort_array(F.collect_list(F.struct((-F.col("tie")).alias("t"), "token"))).alias("x"))
    kept = spill(kept.select("id", "label", F.transform("x", lambda y: y["token"]).alias("tokens")), folder)
    over = F.slice("tokens", F.lit(widest + 1), F.greatest(F.size("tokens") - widest, F.lit(0)))
    late = spill(kept.where(F.size("tokens") > widest).select(F.explode(over).alias("token")).distinct(), folder)
    wide = not late.isEmpty()
    mined = kept
    if wide:
        marked = kept.select("id", "label", F.explode("tokens").alias("token")).join(late.withColumn("late", F.lit(True)), "token", "left")
        marked = spill(marked.withColumn("late", F.coalesce("late", F.lit(False))), folder)
        mined = marked.where("not late").groupBy("id", "label").agg(F.collect_list("token").alias("tokens"))
    items = mined.select(F.concat("tokens", F.array(F.concat(F.lit("="), F.col("label")))).alias("items"))
    # Baskets without such a token still count in the shares that a lift is held against.
    bare = rows.join(mined.select("id"), "id", "left_anti").select(F.array(F.concat(F.lit("="), F.col("label"))).alias("items"))
    items = spill(items.union(bare), folder)
    # Half a basket less, so that rounding does not ask for one more than ``least``.
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, (least - 0.5) / n), minConfidence=min_confidence).fit(items)
    found = model.associationRules.where(F.col("consequent")[0].isin(*["=" + x for x in labels]) & (F.col("lift") >= min_lift) & (F.size("antecedent") <= max_tokens))
    found = found.where(~F.exists("antecedent", lambda x: x.startswith("=")))
    found = found.select(F.sort_array("antecedent").alias("tokens"), F.substring(F.col("consequent")[0], 2, 99).alias("verdict"), "confidence", "support", "lift")
    if wide:
        share = {r["label"]: r["all"] for r in shares.collect()}
        for more in _rules_with(marked, share, n, least, min_confidence, min_lift, max_tokens, folder):
            found = found.union(more)
    found = spill(found, folder)
    parts = "filter(transform(sequence(1, cast(pow(2, size(tokens)) as int) - 2), m -> filter(tokens, (x, i) -> (shiftright(m, i) & 1) = 1)), y -> size(y) > 0)"
    wider = found.where("size(tokens) > 1").select("tokens", "verdict", "confidence", F.explode(F.expr(parts)).alias("part"))
    basis = found.select(F.col("tokens").alias("part"), "verdict", F.col("confidence").alias("sure"))
    spare = wider.join(basis, ["part", "verdict"]).where("sure >= confidence").select("tokens", "verdict").distinct()
    return spill(found.join(spare, ["tokens", "verdict"], "left_anti"), folder)


def _rules_with(marked: DataFrame, share: dict[str, float], n: int, least: int, min_confidence: float, min_lift: float, max_tokens: int, folder: str) -> list[DataFrame]:
    """The rules that hold a ``late`` token, of ``marked(id, label, token, late)``; those of one number of tokens a table.

    A combination grows from its smaller ones, its first token a late one.  It grows no further where too few of its
    baskets have a label that can have rules, where all have it, or where its last token is in all baskets of the rest:
    what it would grow to is a wider rule of no more confidence than one that is kept.
    """
    least_sure = {v: max(min_confidence, min_lift * s) for v, s in share.items()}
    verdicts = [v for v, sure in least_sure.items() if sure <= 1 + 1e-9]
    if not verdicts:
        return []
    counts = [F.count("*").alias("n"), *[F.count_if(F.col("label") == v).alias(f"k{i}") for i, v in enumerate(verdicts)]]
    ks = [F.col(f"k{i}") for i in range(len(verdicts))]
    often, grows = F.greatest(F.lit(0), *ks) >= least, F.greatest(F.lit(0), *[F.when(k < F.col("n"), k).otherwise(0) for k in ks]) >= least

    def rules(sets):
        each = F.array(*[F.struct(F.lit(v).alias("verdict"), k.alias("k"), F.lit(share[v]).alias("all")) for v, k in zip(verdicts, ks, strict=True)])
        flat = sets.select("tokens", "n", F.explode(each).alias("r")).select("tokens", "r.verdict", "r.k", (F.col("r.k") / F.col("n")).alias("confidence"), (F.col("r.k") / n).alias("support"), (F.col("r.k") / F.col("n") / F.col("r.all")).alias("lift"))
        good = flat.where((F.col("k") >= least) & (F.col("confidence") >= min_confidence) & (F.col("lift") >= min_lift))
        return good.select(F.sort_array(F.transform("tokens", lambda x: F.substr(x, F.lit(2)))).alias("tokens"), "verdict", "confidence", "support", "lift")

    # Late tokens come first: 0 or 1 is put before a token's name.
    named = marked.select("id", "label", F.concat(F.when(F.col("late"), "0").otherwise("1"), "token").alias("last"))
    ones = spill(named.groupBy("last").agg(*counts).where(often).withColumn("tokens", F.array("last")), folder)
    out = [rules(ones.where(F.col("last").startswith("0")))]
    alive = ones.where(grows & (F.col("n") < n))
    state = named.join(alive.select("last"), "last").groupBy("id", "label").agg(F.sort_array(F.collect_list("last")).alias("x"))
    state = spill(state.withColumn("prefix", F.array().cast("array<string>")), folder)
    for size in range(2, max_tokens + 1):
        starts = F.filter("x", lambda y: y.startswith("0")) if size == 2 else F.col("x")
        sets = state.select("id", "label", "x", "prefix", F.explode(starts).alias("a"))
        sets = sets.select("id", "label", F.concat("prefix", F.array("a")).alias("prefix"), F.explode(F.filter("x", lambda y: y > F.col("a"))).alias("last"))
        counted = spill(sets.groupBy("prefix", "last").agg(*counts).where(often).withColumn("tokens", F.concat("prefix", F.array("last"))), folder)
        out.append(rules(counted))
        rest = alive.select(F.col("tokens").alias("prefix"), F.col("n").alias("of"))
        alive = spill(counted.where(grows).join(rest, "prefix").where("n < of").drop("of"), folder)
        if size == max_tokens or alive.isEmpty():
            break
        grown = sets.join(alive.select("prefix", "last"), ["prefix", "last"])
        state = spill(grown.groupBy("id", "label", "prefix").agg(F.sort_array(F.collect_list("last")).alias("x")).where(F.size("x") > 1), folder)
    return out


def mine_rules(baskets: DataFrame, **how) -> list[tuple[list[str], str, float, float]]:
    """The mined rules as (tokens, verdict, confidence, support), best first.

    All of them: their number follows the relative support and not the input, for a token of every rule is in
    ``min_support`` of the baskets at least.
    """
    rules = mined_rules(baskets, **how)
    best = rules.orderBy(F.desc("confidence"), F.desc("support"), F.size("tokens"), F.concat_ws(" ", "tokens"), "verdict").collect()
    return [(r["tokens"], r["verdict"], r["confidence"], r["support"]) for r in best]


def match_rules(tokens: Column, rules) -> Column:
    """Number of the first (best) of ``rules`` whose tokens all occur, by the inverted index; else null."""
    if not rules:
        return F.lit(None).cast("int")
    index: dict[str, list[int]] = {}
    for number, (words, *_rest) in enumerate(rules):
        for word in words:
            index.setdefault(word, []).append(number)
    postings = F.create_map(*[x for word, numbers in index.items() for x in (F.lit(word), F.array(*[F.lit(n) for n in numbers]))])
    sizes = F.array(*[F.lit(len(words)) for words, *_rest in rules])
    hits = F.flatten(F.transform(F.filter(F.array_distinct(tokens), lambda t: t.isin(*index)), lambda t: F.element_at(postings, t)))
    # Sorted hits hold each rule as one run; a run as long as the rule's tokens is a full match.
    return bind(F.sort_array(hits), lambda ordered: F.array_min(F.filter(F.array_distinct(ordered), lambda r: F.size(F.filter(ordered, lambda h: h == r)) == F.get(sizes, r))))


def match_table(rows: DataFrame, rules) -> DataFrame:
    """``(tokens, hit)`` of the distinct ``rows(tokens)`` that some rule fits: the same by a join on tokens, for any number of rules."""
    spark = rows.sparkSession
    index = spark.createDataFrame([(w, n, len(ws)) for n, (ws, *_rest) in enumerate(rules) for w in ws], "token string, rule int, size int")
    kinds = rows.select("tokens").distinct()
    met = kinds.select("tokens", F.explode(F.array_distinct("tokens")).alias("token")).join(index, "token")
    full = met.groupBy("tokens", "rule", "size").agg(F.count("*").alias("n")).where("n = size")
    return full.groupBy("tokens").agg(F.min("rule").alias("hit"))


def judge(pages: DataFrame, rules: dict[str, str], mined, *, default: str = "allow", inline: int = 300) -> DataFrame:
    """``page_id, host, path, rule, verdict, mined_rule, confidence`` for each row of ``pages(page_id, url)``.

    A given rule decides where one fits; else the best mined rule that fires; else ``default``.  A null url
    or one without ``://`` has an empty host and path, no tokens and the default.  Other columns are ignored.
    Up to ``inline`` mined rules are matched within the row, more of them by a join; the result is the same.
    """
    url = F.col("url").cast("string")
    rows = pages.select("page_id", host_of(url).alias("host"), path_of(url).alias("path"), url.alias("__url"))
    rows = rows.select("page_id", "host", "path", rule_of(F.col("host"), F.col("path"), rules).alias("rule"), url_tokens(F.col("host"), F.col("path"), F.col("__url")).alias("tokens"))
    by_rule = F.lit(None).cast("string")
    for rule, verdict in rules.items():
        by_rule = F.when(F.col("rule") == rule, F.lit(verdict)).otherwise(by_rule)
    free = F.col("rule").isNull()
    if len(mined) <= inline:
        rows = rows.withColumn("hit", match_rules(F.col("tokens"), mined))
    else:
        hits = match_table(rows.where(free), mined).withColumnRenamed("tokens", "of")
        rows = rows.join(hits, F.col("tokens") == F.col("of"), "left")
    table = rows.sparkSession.createDataFrame([(n, " + ".join(r[0]), r[1], float(r[2])) for n, r in enumerate(mined)], "number int, mined_rule string, mined_verdict string, sure double")
    rows = rows.join(table, (F.col("hit") == F.col("number")) & free, "left")
    return rows.select("page_id", "host", "path", "rule", F.coalesce(by_rule, "mined_verdict", F.lit(default)).alias("verdict"), "mined_rule", F.col("sure").alias("confidence"))


def label_baskets(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """``(tokens, label)`` of pages whose id is labelled; quality 0 is block, 1 is allow, null is left out."""
    url = F.col("url").cast("string")
    marks = labels.select(F.col("doc_id").alias("page_id"), F.when(F.col("quality") == 0, "block").when(F.col("quality") == 1, "allow").alias("label")).where("label is not null")
    rows = pages.select("page_id", url_tokens(host_of(url), path_of(url), url).alias("tokens"))
    return rows.join(marks, "page_id").select("tokens", "label")
