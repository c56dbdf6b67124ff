"""Trained models as queries: rows only, each deterministic for its seed."""

from __future__ import annotations

from pyspark.sql import functions as F

from offlang.attack.corrupt import corrupt
from offlang.baselines.tfidf_svm import TfidfSvm
from offlang.chat.retrieval import best_answer, with_context
from offlang.data.split import undersample
from offlang.eval import matrix
from offlang.eval.metrics import confusion, scores
from offlang.eval.qualitative import only_correct, word_flip
from offlang.eval.robustness import drop
from offlang.eval.significance import compare, with_p
from offlang.functions import r6, table
from offlang.lexicon.class_tfidf import class_lexicon, class_tfidf, expand, word_lists
from offlang.model.encoder import HashedSubword, HashedWord, Precomputed
from offlang.model.predict import encode, score
from offlang.model.trainer import BASELINES, Spec, fit, fit_all, pretrain
from offlang.queries import fixtures as fx
from offlang.storage import shared_dir, spill
from offlang.stream.operators import score_stream
from offlang.text.normalize import EVERY_STOP_WORD
from offlang.text.tokenize import words

Q: dict = {}
#: Small enough for a query of seconds; the class defaults are the working size.
SPEC = Spec(encoder=HashedSubword(buckets=1 << 13, dim=24), epochs=4, rounds=1)


def query(f):
    Q[f.__name__] = f
    return f


def marked(s, d):
    """The labelled rows, joined and drawn once: every pass of a query reads them as they were written."""
    return spill(fx.labelled(s, d), shared_dir(s, "labelled"))


def sides(s, d, corpus="W", rows=None):
    x = (spill(fx.labelled(s, d).where(F.col("corpus") == corpus), shared_dir(s, "labelled")) if rows is None else rows).where(F.col("corpus") == corpus)
    return x.where("fold <> 0"), x.where("fold = 0")


def zero_shot(rows, source, target):
    """The whole target corpus, without texts that the source was trained on."""
    train, _ = sides(None, None, source, rows)
    seen = train.select(F.md5("text").alias("m")).distinct()
    return rows.where(F.col("corpus") == target).withColumn("m", F.md5("text")).join(seen, "m", "left_anti").drop("m")


def blocks(s, d, short: bool = False):
    """The four train -> test blocks on whole texts; ``short`` cuts T to its first line and A to forty words."""
    rows = marked(s, d)
    w_train, w_test = sides(s, d, "W", rows)
    first_line = F.substring_index("text", "\n", 1)
    forty = F.array_join(F.slice(F.split("text", r"\s+"), 1, 40), " ")
    cut = (lambda x, to: x.withColumn("text", to)) if short else (lambda x, to: x)
    a_train, a_test = (cut(x, forty) for x in sides(s, d, "A", rows))
    w_t, w_a = (spill(zero_shot(rows, "W", c), shared_dir(s, "zero-shot")) for c in ("T", "A"))
    return {"W-W": (w_train, w_test), "W-T": (w_train, cut(w_t, first_line)), "W-A": (w_train, cut(w_a, forty)), "A-A": (a_train, a_test)}


def unlabelled(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti")


def warm(s, d, spec=SPEC):
    """A start from texts without labels, by the contrastive term alone."""
    return pretrain(unlabelled(s, d), spec.but(epochs=1))


@query
def model_predictions(s, d):
    train, test = sides(s, d)
    return score(test, fit(undersample(train), SPEC), keep=("doc_id", "label"))


@query
def encode_documents(s, d):
    """The vector of each document under the trained detector, and its length."""
    train, _ = sides(s, d)
    return encode(table(s, d, "documents"), fit(undersample(train), SPEC.but(epochs=1))).select("doc_id", F.size("z").alias("dim"), "z")


@query
def svm_predictions(s, d):
    train, test = sides(s, d)
    return TfidfSvm.fit(undersample(train)).score(test).select("doc_id", "label", "yhat")


def _metrics(name):
    def f(s, d):
        train, test = sides(s, d)
        return scores(confusion(matrix.predictions(fit(undersample(train), SPEC.but(**BASELINES[name])), test)))

    return f


for _name in BASELINES:
    Q[f"metrics_{_name}"] = _metrics(_name)


@query
def metrics_word_only(s, d):
    train, test = sides(s, d)
    return scores(confusion(matrix.predictions(fit(undersample(train), SPEC.but(encoder=HashedWord(buckets=1 << 13, dim=24))), test)))


@query
def metrics_pretrained(s, d):
    """A warm start on texts without labels, then the detector."""
    train, test = sides(s, d)
    return scores(confusion(matrix.predictions(fit(undersample(train), SPEC, start=warm(s, d)), test)))


@query
def metrics_frozen(s, d):
    """The warm start's vectors as they are: only the heads are trained."""
    train, test = sides(s, d)
    return scores(confusion(matrix.predictions(fit(undersample(train), SPEC.but(frozen=True), start=warm(s, d)), test)))


@query
def metrics_precomputed(s, d):
    """The detector on vectors that are given: the table's, of the document with the same number."""
    vectors = table(s, d, "embeddings").select(F.col("vec_id").alias("doc_id"), F.col("embedding").alias("text"))
    train, test = (x.drop("text").join(vectors, "doc_id") for x in sides(s, d))
    model = fit(undersample(train), SPEC.but(encoder=Precomputed(64)))
    return scores(confusion(score(test, model, keep=("doc_id", "label"))))


@query
def train_local_sgd(s, d):
    """Four partitions train apart and meet by weighted mean after each round."""
    train, test = sides(s, d)
    return scores(confusion(matrix.predictions(fit(undersample(train), SPEC.but(parts=4, rounds=3)), test)))


@query
def train_test_matrix(s, d):
    return matrix.run(blocks(s, d), SPEC)


@query
def train_test_matrix_short(s, d):
    """The same with the cut texts of F1: a label may then have lost its evidence."""
    return matrix.run(blocks(s, d, short=True), SPEC)


@query
def train_test_matrix_warm(s, d):
    return matrix.run(blocks(s, d), SPEC, tuple(BASELINES), start=warm(s, d))


RIVALS = [("masked_contrastive", "dropout_twin"), ("masked_contrastive", "ce_only"), ("masked_contrastive", "label_contrastive")]


@query
def matrix_significance(s, d):
    """Five seeds a model from one warm start, W-W: Welch's and the paired test of the masked model against the others."""
    runs = matrix.repeated(*sides(s, d), SPEC, tuple(BASELINES), 5, start=warm(s, d))
    return with_p(compare(spill(runs, shared_dir(s, "runs")), RIVALS))


@query
def sweep_noise(s, d):
    """Both sweeps under three seeds: the spread over values of the mean, and the widest spread over seeds at one value."""
    both = sides(s, d)
    runs = spill(matrix.union([matrix.sweep(*both, SPEC, p, (0.0, *v), seeds=3) for p, v in (("lam", matrix.LAMBDAS), ("r", matrix.RATES))]), shared_dir(s, "sweeps"))
    means = runs.groupBy("param", "value").agg(F.avg("f1").alias("f1"), (F.max("f1") - F.min("f1")).alias("by_seed"))
    band = matrix.noise_band(means)
    return band.join(means.groupBy("param").agg(r6(F.max("by_seed")).alias("seed_spread")), "param").withColumns({c: r6(F.col(c)) for c in ("least", "most", "spread")})


def _rivals(s, d):
    train, test = sides(s, d)
    return matrix.train_all(undersample(train), SPEC, ("tfidf_svm", *BASELINES)), test


@query
def only_correct_models(s, d):
    """Test rows that one trained model alone gets right, for each model."""
    models, test = _rivals(s, d)
    preds = spill(matrix.union([matrix.predictions(m, test).withColumn("model", F.lit(n)) for n, m in models.items()]), shared_dir(s, "predictions"))
    return matrix.union([only_correct(preds, n).withColumn("model", F.lit(n)) for n in models])


@query
def word_flip_models(s, d):
    """Benign test rows whose decision a trigger word turns: the words that score highest for the offensive class."""
    train, test = sides(s, d)
    triggers = word_lists(class_lexicon(class_tfidf(train, "text", "label", stop=EVERY_STOP_WORD), 20))[0]
    balanced, benign = undersample(train), test.where("label = 0")
    probe = lambda m: word_flip(benign, "text", triggers, lambda df: score(df, m, keep=("doc_id", "word", "v")))
    models = matrix.train_all(balanced, SPEC, ("ce_only", "dropout_twin", "masked_contrastive"))
    return matrix.union([probe(m).withColumn("model", F.lit(n)) for n, m in models.items()])


@query
def lambda_sweep(s, d):
    return matrix.sweep(*sides(s, d), SPEC, "lam", (0.0, *matrix.LAMBDAS))


@query
def rate_sweep(s, d):
    return matrix.sweep(*sides(s, d), SPEC, "r", (0.0, *matrix.RATES))


@query
def masking_strategies(s, d):
    train, test = sides(s, d)
    lists = word_lists(class_lexicon(class_tfidf(train, "text", "label", stop=EVERY_STOP_WORD)))
    return matrix.strategies(train, test, SPEC, lists)


@query
def performance_drop_models(s, d):
    """Clean against corrupted test texts, for the three models of the robustness test and the word-only encoder."""
    train, test = sides(s, d)
    attacked = spill(corrupt(test), shared_dir(s, "attacked"))
    specs = {n: SPEC.but(**BASELINES[n]) for n in ("ce_only", "dropout_twin", "masked_contrastive")} | {"word_only": SPEC.but(encoder=HashedWord(buckets=1 << 13, dim=24))}
    models = dict(zip(specs, fit_all(undersample(train), list(specs.values())), strict=True))
    side = lambda t: scores(confusion(matrix.union([matrix.predictions(m, t).withColumn("model", F.lit(n)) for n, m in models.items()]), by=("model",)))
    return drop(side(test), side(attacked))


@query
def score_unlabelled(s, d):
    """The stock without labels, scored, and how much of it each language has flagged."""
    train, _ = sides(s, d)
    return score(unlabelled(s, d), fit(undersample(train), SPEC), keep=("doc_id", "lang")).groupBy("lang").agg(F.count("*").alias("n"), F.sum("yhat").alias("n_flagged"))


@query
def score_stock(s, d):
    """All texts that nobody labelled - documents, pages without their tags, turns of conversations - in one pass."""
    train, _ = sides(s, d)
    pages = table(s, d, "pages").select(F.lit("pages").alias("stock"), F.regexp_replace(F.regexp_replace("html", "<(script|style)[^>]*>[^<]*</(script|style)>", " "), "<[^>]+>", " ").alias("text"))
    turns = table(s, d, "conversations").select(F.lit("conversations").alias("stock"), "text")
    every = unlabelled(s, d).select(F.lit("documents").alias("stock"), "text").union(pages).union(turns)
    return score(every, fit(undersample(train), SPEC), keep=("stock",)).groupBy("stock").agg(F.count("*").alias("n"), F.sum("yhat").alias("n_flagged"))


@query
def best_answer_embedding(s, d):
    """Stored answers by the vectors of the question and the turn before it."""
    train, _ = sides(s, d)
    p = with_context(fx.pairs(s, d), 1).withColumn("pair_id", F.col("conv_id") * 1000 + F.col("seq"))
    asked = p.where("seq % 2 = 0").select(F.col("pair_id").alias("query_id"), F.col("query").alias("text"))
    return best_answer(asked, p.where("seq % 2 = 1").select("pair_id", F.col("query").alias("question")), k=3, method="embedding", model=fit(undersample(train), SPEC))


@query
def stream_score(s, d):
    """Texts without labels as a stream, scored batch by batch."""
    train, _ = sides(s, d)
    base = shared_dir(s, "stream-score")
    unlabelled(s, d).select("doc_id", "text").repartition(4).write.parquet(f"{base}/in")
    stream = s.readStream.schema("doc_id long, text string").option("maxFilesPerTrigger", 2).parquet(f"{base}/in")
    score_stream(stream, fit(undersample(train), SPEC), f"{base}/out", checkpoint=f"{base}/state")
    return s.read.parquet(f"{base}/out").select("doc_id", "p", "yhat")


@query
def lexicon_expand(s, d):
    """Words nearest to known insults by their encoder vectors."""
    train, _ = sides(s, d)
    m = fit(undersample(train), SPEC)
    seen = table(s, d, "documents").where("lang = 'en'").select(F.explode(words(F.col("text"))).alias("w")).groupBy("w").agg(F.count("*").alias("n")).where("n >= 5")
    vectors = encode(seen.withColumn("text", F.col("w")), m, keep=("w",)).select("w", F.col("z").cast("array<double>").alias("z"))
    return expand(fx.INSULTS[:3], vectors, 10)
