"""Secret scans: fixed patterns, and a battery of randomness tests for what no pattern names.

Long tokens of an encoded look get an inferred alphabet (hexadecimal, base32 and base36 in either case,
base62, base64) and three tests of the hypothesis "drawn uniformly from that alphabet": chi-squared on letter counts, Wald-Wolfowitz runs
about the alphabet's middle, and lag-one serial correlation.  Fisher's method combines them.  A token is
reported where its p-value passes the cut-off of its length band.  The cut-off bounds the share of false
discoveries among the *reported* tokens: random tokens have uniform p-values, so those above one half tell
how many random tokens a band holds, and what is reported beyond their number is false.  No cut-off is below
the p-value that loses a stated share of random tokens.  Every step is a DataFrame expression, and lists
of spans are built in chunks, so that a text with very many hits costs little more than its length.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offlang.functions import bind
from offlang.storage import shared_dir, spill

# Fixed patterns and least lengths of the three base kinds: (kind, pattern, group whose length counts, length).
# Where the kind's length concerns a whole run of one class, the pattern itself asks for it.
KINDS = (
    ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
)
#: Stands for the characters of an assignment while candidates are looked for; runs that hold it are no candidates.
FILL = "\uffff"
CANDIDATE = rf"[A-Za-z0-9+/_{FILL}-]{{20,}}={{0,2}}"
# Alphabets in the order of their codes; base62 is base64 without its signs.
HEX, BASE32, BASE36, BASE64 = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "0123456789abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
#: (least length, false discoveries allowed among what the band reports): long tokens say more, so fewer of theirs may be false.
LENGTH_BANDS = ((20, 0.30), (32, 0.20), (48, 0.10), (96, 0.05))
#: By band, the share of truly random tokens that the lowest cut-off loses, and that cut-off: runs and
#: serial correlation go together, so small p-values are more frequent than their size says (20,000 draws a size).
MISSED, FLOOR = (0.05, 0.03, 0.02, 0.01), (0.028, 0.0135, 0.0078, 0.0027)
#: Histogram steps a factor of ten in p, their number, and the first step below one half.
STEPS, LAST, HALF = 20, 240, 6
SPAN = "array<struct<kind:string,start:bigint,end:bigint,value:string>>"


def scanned(rows: Column, state: Column, step, kind: str) -> Column:
    """A fold that gives an element each step: ``step(state, row)`` -> ``(state, out)``; ``rows`` hold one at least.

    The rows go in chunks of the square root of their number, so lists are copied n**1.5 times and not n**2.
    """

    def run(z):
        size = F.greatest(F.ceil(F.sqrt(F.size(z))).cast("int"), F.lit(1))
        return bind(size, lambda s: fold(F.transform(F.sequence(F.lit(0), ((F.greatest(F.size(z), F.lit(1)) - 1) / s).cast("int")), lambda i: F.slice(z, i * s + 1, s))))

    def fold(chunks):
        def one(acc, x):
            return bind(step(acc["state"], x), lambda r: F.struct(r["state"].alias("state"), F.concat(acc["out"], F.array(r["out"])).alias("out")))

        def chunk(acc, c):
            begun = F.struct(acc["state"].alias("state"), F.array().cast(f"array<{kind}>").alias("out"))
            return bind(F.aggregate(c, begun, one), lambda r: F.struct(r["state"].alias("state"), F.concat(acc["out"], F.array(r["out"])).alias("out")))

        return F.flatten(F.aggregate(chunks, F.struct(state.alias("state"), F.array().cast(f"array<array<{kind}>>").alias("out")), chunk)["out"])

    return bind(rows, run)


def spans(text: Column, kind: str, pattern: str, group: int = 0, least: int = 0) -> Column:
    """All leftmost, non-overlapping matches as ``(kind, start, end, value)``, in code points, end exclusive."""
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x).cast("long"))
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else hits

    def step(at, x):
        start = at + x["gap"]
        end = start + F.length(x["hit"])
        row = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), x["value"].alias("value"))
        return F.struct(end.alias("state"), row.alias("out"))

    zipped = F.arrays_zip(hits.alias("hit"), F.slice(gaps, 1, F.size(hits)).alias("gap"), values.alias("value"))
    rows = scanned(zipped, F.lit(0).cast("long"), step, SPAN[6:-1])
    rows = F.filter(rows, lambda x: F.length(x["value"]) >= least) if least else rows
    return F.when(text.rlike(pattern), rows).otherwise(F.array().cast(SPAN))


def _filled(text: Column, kind: str, pattern: str, group: int, least: int) -> Column:
    """The text with every span of one kind filled up, character by character."""
    hits, values = (F.regexp_extract_all(text, F.lit(pattern), F.lit(g)) for g in (0, group))
    filled = F.zip_with(hits, values, lambda h, v: F.when(F.length(v) >= least, F.repeat(F.lit(FILL), F.length(h))).otherwise(h))
    pieces = F.zip_with(F.split(text, pattern, -1), filled, lambda gap, hit: F.array(gap, hit))
    return F.when(text.rlike(pattern), F.array_join(F.flatten(pieces), "")).otherwise(text)


def _normal_tail(z: Column) -> Column:
    """P(Z > z) for z >= 0, by a rational approximation with an error below 1e-7."""
    # Fixed constants of the approximation.
    p, b = 0.2316419, (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)
    t = 1 / (1 + p * z)
    poly = F.lit(0.0)
    for c in reversed(b):
        poly = (poly + c) * t
    return F.exp(-z * z / 2) / math.sqrt(2 * math.pi) * poly


def _two_sided(z: Column) -> Column:
    return F.least(F.lit(1.0), 2 * _normal_tail(F.least(F.abs(z), F.lit(35.0))))


def encoding_of(value: Column) -> Column:
    """The alphabet's size - 16, 32, 36, 62 or 64 - of a token that looks encoded, else null.

    It must hold a digit and a letter, and base64 both cases and few signs: what letters alone spell is a
    word, not a code; what signs cut up is a path or a list.  Draws from a larger alphabet that happen to lie
    in a smaller one are uniform in that one, so the smallest that fits is tested.
    """
    body = F.regexp_replace(value, "=+$", "")
    digit, small, large = body.rlike("[0-9]"), body.rlike("[a-z]"), body.rlike("[A-Z]")
    return (
        F.when(~digit | ~(small | large), None)
        .when(body.rlike("^[0-9a-fA-F]+$"), 16)
        .when(body.rlike("^([A-Z2-7]+|[a-z2-7]+)$"), 32)
        .when(body.rlike("^([A-Z0-9]+|[a-z0-9]+)$"), 36)
        .when(small & large & body.rlike("^[A-Za-z0-9]+$"), 62)
        .when(small & large & (F.length(F.regexp_replace(body, "[A-Za-z0-9]", "")) <= F.length(body) / 10), 64)
    )


def _letters(x: Column) -> Column:
    """(start, end, k, c): a token with the size of its inferred alphabet and its letters' codes."""
    value = F.regexp_replace(x["value"], "=+$", "")
    base = encoding_of(x["value"])
    body = F.when(base.isin(16, 36), F.lower(value)).when(base == 32, F.upper(value)).when(base == 64, F.translate(value, "-_", "+/")).otherwise(value)
    alphabet = F.when(base == 16, F.lit(HEX)).when(base == 32, F.lit(BASE32)).when(base == 36, F.lit(BASE36)).otherwise(F.lit(BASE64))
    codes = F.transform(F.split(body, ""), lambda c: F.instr(alphabet, c) - 1)
    return F.struct(x["start"].alias("start"), x["end"].alias("end"), base.cast("double").alias("k"), F.filter(codes, lambda c: c >= 0).alias("c"))


def _counts(x: Column) -> Column:
    """Adds n, the squared letter counts, letters above the middle, turns across it, and the lag-one product."""
    k, c = x["k"], x["c"]
    pairs = F.arrays_zip(F.slice(c, 1, F.greatest(F.size(c) - 1, F.lit(0))).alias("a"), F.slice(c, 2, F.greatest(F.size(c) - 1, F.lit(0))).alias("b"))
    squares = F.aggregate(F.transform(F.array_distinct(c), lambda d: F.size(F.filter(c, lambda y: y == d)).cast("double")), F.lit(0.0), lambda a, y: a + y * y)
    middle = (k - 1) / 2
    return F.struct(
        x["start"].alias("start"),
        x["end"].alias("end"),
        k.alias("k"),
        F.size(c).cast("double").alias("n"),
        squares.alias("squares"),
        F.size(F.filter(c, lambda y: y >= k / 2)).cast("double").alias("high"),
        (F.size(F.filter(pairs, lambda p: (p["a"] >= k / 2) != (p["b"] >= k / 2))) + 1.0).alias("turns"),
        F.aggregate(pairs, F.lit(0.0), lambda a, p: a + (p["a"] - middle) * (p["b"] - middle)).alias("product"),
    )


def _deviates(x: Column) -> Column:
    """The three statistics as standard normal deviates, and n (runs null: all letters lie on one side of the middle)."""
    k, n, high = x["k"], x["n"], x["high"]
    spread = 2 / (9 * (k - 1))
    chi = x["squares"] * k / n - n
    mean = 2 * high * (n - high) / n + 1
    variance = (mean - 1) * (mean - 2) / (n - 1)
    power = (k * k - 1) / 12
    return F.struct(
        x["start"].alias("start"),
        x["end"].alias("end"),
        ((F.cbrt(F.greatest(chi, F.lit(0.0)) / (k - 1)) - (1 - spread)) / F.sqrt(spread)).alias("uniform"),
        F.when(variance > 0, (x["turns"] - mean) / F.sqrt(variance)).alias("runs"),
        (x["product"] / power / F.sqrt(n - 1)).alias("serial"),
        n.alias("n"),
    )


def _combined(x: Column) -> Column:
    """Fisher's combination of the three p-values; its chi-squared tail for six degrees has a closed form."""
    z = x["uniform"]
    p1 = F.when(z >= 0, _normal_tail(F.least(z, F.lit(35.0)))).otherwise(1 - _normal_tail(F.least(-z, F.lit(35.0))))
    p2 = F.coalesce(_two_sided(x["runs"]), F.pow(F.lit(2.0), 1 - x["n"]))
    total = -sum(F.log(F.greatest(p, F.lit(1e-12))) for p in (p1, p2, _two_sided(x["serial"])))
    return F.struct(x["start"].alias("start"), x["end"].alias("end"), total.alias("half"))


def battery(tokens: Column) -> Column:
    """``(start, end, p)`` of each token: how well uniform draws from its inferred alphabet explain it.

    Each step is an array pass of its own, so that a value is computed once and then referred to.
    """
    rows = F.transform(tokens, _letters)
    rows = F.filter(rows, lambda x: x["k"].isNotNull() & (F.size(x["c"]) >= LENGTH_BANDS[0][0]))
    for step in (_counts, _deviates, _combined):
        rows = F.transform(rows, step)
    tail = lambda h: F.exp(-h) * (1 + h + h * h / 2)
    return F.transform(rows, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), tail(x["half"]).alias("p")))


def scan(text: Column) -> tuple[Column, Column]:
    """(base spans, candidate spans) of a whole text; null text has none.

    No base span touches a candidate.  Base spans but assignments lie within one run of a candidate's letters,
    so the run itself tells; assignments are filled up first.
    """
    text = F.coalesce(text.cast("string"), F.lit(""))
    base = F.concat(*[spans(text, *kind) for kind in KINDS])
    own = [pattern for kind, pattern, *_ in KINDS if kind != "assign"]
    free = lambda v: ~v.contains(FILL) & ~v.rlike("|".join(own)) & encoding_of(v).isNotNull()
    return base, F.filter(spans(_filled(text, *KINDS[0]), "random", CANDIDATE), lambda x: free(x["value"]))


def band_of(length: Column) -> Column:
    band = F.lit(None).cast("int")
    for i, (least, _) in enumerate(LENGTH_BANDS):
        band = F.when(length >= least, i).otherwise(band)
    return band


def cutoffs(found: DataFrame) -> list[float]:
    """By band, the p-value that a token must pass: the lowest at which false discoveries keep to the band's rate.

    ``found`` has an array column ``tests``.  Of a band with N random tokens, (1 - t) N lie above t; N is
    taken from the tokens above one half (and one more, for bands of few).  Where no cut-off keeps the rate,
    nothing of the band is reported.  The histograms have 240 steps a band whatever the input, and only one
    number a band reaches the driver.
    """
    x = found.select(F.explode("tests").alias("x")).select(band_of(F.col("x.end") - F.col("x.start")).alias("band"), F.least(F.lit(LAST), F.floor(-F.log10(F.greatest(F.col("x.p"), F.lit(1e-12))) * STEPS)).cast("int").alias("step"))
    table = x.groupBy("band", "step").agg(F.count("*").alias("n"))
    most = Window.partitionBy("band")
    upto = most.orderBy("step")
    half = 10 ** (-HALF / STEPS)
    random = (F.coalesce(F.sum(F.when(F.col("step") < HALF, F.col("n"))).over(most), F.lit(0)) + 1) / (1 - half)
    rate = F.element_at(F.array(*[F.lit(q) for _, q in LENGTH_BANDS]), F.col("band") + 1)
    edge = F.pow(F.lit(10.0), -F.lead("step", 1, LAST).over(upto) / float(STEPS))
    table = table.select("band", edge.alias("edge"), random.alias("random"), F.sum("n").over(upto).alias("reported"), rate.alias("rate"))
    fit = F.col("reported") - F.col("random") * (1 - F.col("edge")) <= F.col("rate") * F.col("reported")
    best = {r["band"]: r["t"] for r in table.groupBy("band").agg(F.min(F.when(fit, F.col("edge"))).alias("t")).collect()}
    return [max(floor, 1.0 if i in best and best[i] is None else best.get(i, 0.0)) for i, floor in enumerate(FLOOR)]


def accepted(tests: Column, cuts: list[float]) -> Column:
    """The tests' spans that stay random: kind ``random``."""
    limit = F.array(*[F.lit(float(c)) for c in cuts])
    stay = F.filter(tests, lambda x: x["p"] > F.get(limit, band_of(x["end"] - x["start"])))
    return F.transform(stay, lambda x: F.struct(F.lit("random").alias("kind"), x["start"].alias("start"), x["end"].alias("end")))


def _order(rows: Column) -> Column:
    rank = F.array(*[F.lit(k) for k, *_ in KINDS], F.lit("random"))
    keyed = F.transform(rows, lambda x: F.struct(x["start"].alias("start"), F.array_position(rank, x["kind"]).alias("rank"), x["end"].alias("end"), x["kind"].alias("kind")))
    return F.sort_array(keyed)


def joined(rows: Column) -> Column:
    """``kind:start:end`` by start, then kind as listed, comma-joined."""
    return F.array_join(F.transform(_order(rows), lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def _plain(rows: Column) -> Column:
    return F.transform(rows, lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end")))


def find_secrets(docs: DataFrame, *, key: str = "doc_id") -> DataFrame:
    """``(key, base, random)`` for each row of ``docs``: arrays of ``(kind, start, end)``.

    Null and empty texts hold none.  Repeated rows are scanned each; other columns are left out.
    """
    folder = shared_dir(docs.sparkSession, "secrets")
    base, tests = scan(F.col("text"))
    rows = docs.select(F.col(key), base.alias("__base"), tests.alias("__seen"))
    found = spill(rows.select(key, _plain(F.col("__base")).alias("base"), battery(F.col("__seen")).alias("tests")), folder)
    return found.select(key, "base", accepted(F.col("tests"), cutoffs(found)).alias("random"))


def redact(text: Column, rows: Column, mark: str = "[secret]") -> Column:
    """The text with every span of ``rows`` replaced; spans that overlap are replaced as one."""

    def step(at, x):
        fresh = x["start"] >= at
        return F.struct(F.greatest(at, x["end"]).alias("state"), F.when(fresh, F.struct(at.alias("from"), x["start"].alias("to"))).alias("out"))

    def piece(whole, first, x):
        return F.substring(whole, (x["from"] - first + 1).cast("int"), (x["to"] - x["from"]).cast("int"))

    def pieces(kept):  # a chunk's stretch of the text is cut out once, then its pieces from it
        size = F.ceil(F.sqrt(F.size(kept))).cast("int")
        chunks = F.transform(F.sequence(F.lit(0), ((F.size(kept) - 1) / size).cast("int")), lambda i: F.slice(kept, i * size + 1, size))
        stretch = lambda c: F.struct(F.get(c, F.lit(0))["from"].alias("from"), F.element_at(c, -1)["to"].alias("to"))
        cut = lambda c: bind(F.struct(c.alias("rows"), stretch(c)["from"].alias("first"), piece(text, F.lit(0), stretch(c)).alias("whole")), lambda z: F.transform(z["rows"], lambda x: piece(z["whole"], z["first"], x)))
        return F.flatten(F.transform(chunks, cut))

    ordered = _order(rows)
    cuts = F.filter(scanned(ordered, F.lit(0).cast("long"), step, "struct<from:bigint,to:bigint>"), lambda x: x.isNotNull())
    tail = F.substring(text, (F.array_max(F.transform(rows, lambda x: x["end"])) + 1).cast("int"), F.length(text))
    return F.when(F.size(rows) > 0, F.concat(F.array_join(bind(cuts, pieces), mark), F.lit(mark), tail)).otherwise(text)


def redact_documents(docs: DataFrame, *, key: str = "doc_id") -> DataFrame:
    """``docs`` with secrets replaced in ``text`` and ``n_chars`` (where present) counted anew.

    The cut-offs of the battery come from all rows first; then each row is scanned and rewritten in place.
    """
    folder = shared_dir(docs.sparkSession, "secrets")
    base, tests = scan(F.col("text"))
    seen = docs.select("text", base.alias("__base"), tests.alias("__seen"))
    probe = spill(seen.select(_plain(F.col("__base")).alias("base"), battery(F.col("__seen")).alias("tests")), folder)
    cuts = cutoffs(probe)
    names = docs.columns
    wide = docs.withColumns({"__base": base, "__seen": tests})
    # Each helper column is used twice, which keeps the optimizer from copying a scan into a lambda.
    wide = wide.withColumn("__rows", F.when(F.size("__base") + F.size("__seen") > 0, F.concat(_plain(F.col("__base")), accepted(battery(F.col("__seen")), cuts))))
    done = wide.withColumn("text", F.when(F.size("__rows") > 0, redact(F.col("text").cast("string"), F.col("__rows"))).otherwise(F.col("text")))
    if "n_chars" in names:
        done = done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return done.select(*names)
