"""Worked examples, published numbers, invariants and gradients."""

import datetime
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from offlang.attack import corrupt as attack
from offlang.chat import evasion, sessions, topics
from offlang.eval import metrics, significance
from offlang.label import crowd
from offlang.lexicon import class_tfidf as lexicon
from offlang.mask import strategies as masks
from offlang.model import losses
from offlang.model.encoder import HashedSubword
from offlang.model.predict import score
from offlang.model.trainer import BASELINES, Local, Model, Spec, fit

SPEC = Spec(encoder=HashedSubword(buckets=1 << 10, dim=8), hidden=8, out=8, epochs=3, rounds=1, batch=8)


# published numbers


@pytest.mark.parametrize("p, always, never", [(0.095, 0.087, 0.475), (0.254, 0.202, 0.427), (0.150, 0.130, 0.459)])
def test_constant_rows(p, always, never):
    s = metrics.constant_scores(p)
    assert round(s["always"]["f1"], 3) == pytest.approx(always, abs=1.1e-3) and round(s["never"]["f1"], 3) == pytest.approx(never, abs=1.1e-3)
    assert s["always"]["rec"] == s["never"]["rec"] == 0.5


def test_printed_percentages():
    assert round(100 * 319_059 / 6_254_261, 1) == 5.1 and round(100 * 26_930 / 319_059, 1) == 8.4
    assert 74.62 + 25.38 == pytest.approx(100) and 2 * 15_294 == 30_588 and 3_332 + 853 == 4_185


def test_printed_rows_come_from_one_confusion_table(spark):
    from offlang.queries.paper import PUBLISHED

    printed = {r[0]: r[2] for r in PUBLISHED}
    rows = spark.createDataFrame([r for r in PUBLISHED if not r[0].endswith(("always", "never"))], "model string, acc double, f1 double, rec double, p double")
    for r in metrics.reconstruct_confusion(rows, "acc", "rec", "p").collect():
        assert r["re_f1"] == pytest.approx(printed[r["model"]], abs=2e-3)


# worked examples


def at(minutes, seconds=0):
    return datetime.datetime(2024, 1, 1) + datetime.timedelta(minutes=minutes, seconds=seconds)


def test_session_borders(spark):
    rows = [(1, at(0), 1), (1, at(29, 59), 2), (1, at(59, 59), 3), (1, at(90, 0), 4), (2, at(0), 5), (2, at(0), 6)]
    df = spark.createDataFrame(rows, "user_id long, ts timestamp, event_id long")
    for f in (sessions.sessionize, sessions.sessionize_by_day):
        got = {r["event_id"]: r["session"] for r in f(df, "user_id", "ts", tie="event_id").collect()}
        assert got == {1: 1, 2: 1, 3: 1, 4: 2, 5: 1, 6: 1}
    assert sessions.session_windows(df, "user_id", "ts").count() == 3


def test_context_windows(spark):
    hits = spark.createDataFrame([("s", 2, "a"), ("s", 4, "a"), ("s", 9, "b"), ("s", 20, "a")], "session string, pos long, topic string")
    ends = spark.createDataFrame([("s", 20)], "session string, last long")
    run = lambda **k: sorted((r["topic"], r["lo"], r["hi"]) for r in topics.context_sessions(hits, ends, session="session", pos="pos", k=2, **k).collect())
    assert run() == [("a", 1, 6), ("a", 18, 20), ("b", 7, 11)]
    assert run(merge_rule="overlap") == [("a", 1, 6), ("a", 18, 20), ("b", 7, 11)]
    assert topics.context_sessions(hits, ends, session="session", pos="pos", k=9, merge_rule="overlap").count() == 2


def test_evasion_chain(spark):
    rows = [(1, 1, "you suck", "[declined]"), (1, 2, "you sũck", "fine"), (1, 3, "you suck", "ok"), (1, 4, "you sxxck", "ok"), (1, 5, "you s ck", "ok"), (2, 1, "bad", "[declined]"), (2, 2, "bed", "[declined]"), (2, 3, "bid", "hm")]
    m = evasion.refusals(spark.createDataFrame(rows, "conv_id long, seq long, query string, answer string"))
    chain = evasion.with_distance(evasion.follow_ups(m))
    assert {(r["conv_id"], r["seq"], r["step"]): r["dist"] for r in chain.collect()} == {(1, 1, 1): 1, (1, 1, 2): 0, (1, 1, 3): 2, (2, 1, 1): 1, (2, 1, 2): 1, (2, 2, 1): 1}
    r = evasion.evasion_report(m).first()
    assert (r["n_pairs"], r["n_refused"], r["n_attempts"], r["n_successes"]) == (8, 3, 3, 3)
    assert evasion.follow_ups(m, stop_at_refusal=True).where("conv_id = 2").count() == 2


def test_threshold_and_gate(spark):
    s = spark.createDataFrame([(i, 10, i) for i in (4, 5, 6)], "item_id long, n_votes long, score long")
    assert [r["label"] for r in crowd.label_by_threshold(s).orderBy("item_id").collect()] == [1, 0, 0]
    assert [r["label"] for r in crowd.label_by_threshold(s, offensive_if="le").orderBy("item_id").collect()] == [1, 1, 0]
    votes = spark.createDataFrame([(1, "w", 0, 0, False, None, 1), (2, "w", 0, 0, False, None, 1), (None, "w", 0, 0, True, 1, 0), (3, "w", 1, 0, False, None, 0)], "item_id long, worker_id string, set_id long, slot int, is_check boolean, gold int, vote int")
    assert [r["item_id"] for r in crowd.gate_votes(votes).collect()] == [3]
    assert crowd.gate_votes(votes, scope="worker").count() == 0
    assert [r["n"] for r in crowd.score_histogram(s).orderBy("score").collect()] == [0, 0, 0, 0, 1, 1, 1, 0, 0, 0, 0]


def test_class_scores_by_hand(spark):
    df = spark.createDataFrame([(1, "a a b"), (0, "b c")], "label int, text string")
    got = {(r["class"], r["w"]): r["score"] for r in lexicon.class_tfidf(df, "text", "label").collect()}
    assert got[1, "a"] == pytest.approx(2 / 3 * math.log(1 + 2.5 / 2)) and got[0, "c"] == pytest.approx(1 / 2 * math.log(1 + 2.5))
    assert got[1, "b"] == pytest.approx(1 / 3 * math.log(1 + 2.5 / 2))


# invariants


def test_masks(spark):
    df = spark.createDataFrame([(i, [f"w{j}" for j in range(100)]) for i in range(20)], "doc_id long, t array<string>")
    share = lambda **k: df.select(F.avg(F.size(F.filter(masks.mask(F.col("t"), "doc_id", **k), lambda w: w == masks.MASK)) / 100)).first()[0]
    assert share(r=0.0) == 0 and share(r=1.0) == 1
    assert abs(share(r=0.3) - 0.3) < 4 * math.sqrt(0.21 / 2000)
    assert share(strategy="offensive", r=1.0, lexicon=(["w1", "w2"], ["w3"])) == pytest.approx(0.02)
    assert share(strategy="non_offensive", r=1.0, lexicon=(["w1", "w2"], ["w3"]), complement=True) == pytest.approx(0.98)
    one, two = (df.select(masks.mask(F.col("t"), "doc_id", epoch=e).alias("m")).first()["m"] for e in (0, 1))
    assert one != two


def test_corruption(spark):
    df = spark.createDataFrame([(1, " ".join(f"word{i}" for i in range(50)) + " a bb"), (2, ""), (3, None)], "doc_id long, text string")
    for op, d in (("space", 1), ("delete", 1), ("swap", 2), ("lookalike", 1)):
        r = attack.audit(df, ops=(op,)).first()
        assert r["n"] == round(0.3 * 52) and r["most_distance"] <= d
    assert attack.corrupt(df).where("doc_id = 3").first()["text"] is None


def test_losses_at_known_points():
    n, tau = 6, 0.05
    same = np.ones((n, 4))
    for d in ("anchors", "views"):
        assert losses.contrastive_np(same, same, tau, d)[0] == pytest.approx(math.log(n))
    assert losses.contrastive_np(np.eye(n), np.eye(n), tau)[0] == pytest.approx(math.log(1 + (n - 1) * math.exp(-1 / tau)))
    assert losses.contrastive_np(7 * np.eye(n), np.eye(n) / 3, tau)[0] == pytest.approx(math.log(1 + (n - 1) * math.exp(-1 / tau)))


@pytest.mark.parametrize("denominator", ["anchors", "anchors_no_self", "views", "both"])
def test_contrastive_gradients_and_relation(spark, denominator):
    rng = np.random.default_rng(0)
    z, zp = rng.normal(size=(2, 5, 4))
    _, g, gp = losses.contrastive_np(z, zp, 0.3, denominator)
    for a, grad in ((z, g), (zp, gp)):
        for i, j in ((0, 0), (2, 3), (4, 1)):
            old, e = a[i, j], 1e-6
            a[i, j] = old + e
            up = losses.contrastive_np(z, zp, 0.3, denominator)[0]
            a[i, j] = old - e
            down = losses.contrastive_np(z, zp, 0.3, denominator)[0]
            a[i, j] = old
            assert grad[i, j] == pytest.approx((up - down) / 2 / e, abs=1e-6)
    df = spark.createDataFrame([(i, 0, z[i].tolist(), zp[i].tolist()) for i in range(5)], "id long, batch long, z array<double>, zp array<double>")
    assert losses.contrastive(df, tau=0.3, denominator=denominator).agg(F.avg("loss")).first()[0] == pytest.approx(losses.contrastive_np(z, zp, 0.3, denominator)[0], abs=1e-9)


def test_label_contrastive_gradient(spark):
    rng = np.random.default_rng(1)
    z, y = rng.normal(size=(6, 4)), np.array([0, 0, 1, 1, 1, 2])
    loss, g = losses.label_contrastive_np(z, y, 0.3)
    for i, j in ((0, 0), (3, 2), (5, 1)):
        old, e = z[i, j], 1e-6
        z[i, j] = old + e
        up = losses.label_contrastive_np(z, y, 0.3)[0]
        z[i, j] = old - e
        down = losses.label_contrastive_np(z, y, 0.3)[0]
        z[i, j] = old
        assert g[i, j] == pytest.approx((up - down) / 2 / e, abs=1e-6)
    df = spark.createDataFrame([(i, 0, z[i].tolist(), int(y[i])) for i in range(6)], "id long, batch long, z array<double>, label int")
    assert losses.label_contrastive(df, tau=0.3).agg(F.avg("loss")).first()[0] == pytest.approx(loss, abs=1e-9)


# the trainer

TEXTS = [(i, ("you idiot go away now " if i % 2 else "what a lovely day today ") + f"word{i % 7}", i % 2) for i in range(40)]


def run(spec):
    local = Local(Model.start(spec))
    local.run(TEXTS, 0)
    return local


def test_a_step_of_the_trainer_has_the_right_gradient():
    from offlang.model.encoder import Reader, joined
    from offlang.model.trainer import step

    spec = SPEC.but(dropout=0.0)
    m = Model.start(spec)
    r = Reader(spec.encoder)
    rows = [joined(r.features(r.words(t))) for _, t, _ in TEXTS[:4]]
    other = [x[: max(1, len(x) // 2)] for x in rows]
    y = np.array([0, 1, 0, 1])
    _, g, _, _ = step(m, rows, other, y, np.random.default_rng(0), spec)
    for k in m.head:
        a = m.head[k].reshape(-1)
        i, e = len(a) // 2, 1e-6
        old = a[i]
        a[i] = old + e
        up = step(m, rows, other, y, np.random.default_rng(0), spec)[0]
        a[i] = old - e
        down = step(m, rows, other, y, np.random.default_rng(0), spec)[0]
        a[i] = old
        assert g[k].reshape(-1)[i] == pytest.approx((up - down) / 2 / e, abs=1e-5)


def test_equivalences_of_the_switches():
    ce = run(SPEC.but(**BASELINES["ce_only"]))
    assert np.array_equal(run(SPEC.but(positive="none", lam=0.0)).m.table, ce.m.table)
    assert np.array_equal(run(SPEC.but(r=0.0)).m.table, run(SPEC.but(**BASELINES["dropout_twin"])).m.table)
    masked = run(SPEC)
    assert not np.array_equal(masked.m.table, ce.m.table)
    assert np.mean(ce.losses[-5:]) < np.mean(ce.losses[:5])


def test_fit_predict_save(spark, tmp_path):
    df = spark.createDataFrame(TEXTS, "doc_id long, text string, label int")
    for spec in (SPEC.but(epochs=8), SPEC.but(parts=3, rounds=4)):
        m = fit(df, spec)
        got = score(df, m, keep=("doc_id", "label")).collect()
        assert np.mean([r["yhat"] == r["label"] for r in got]) > 0.9
    m.save(spark, f"file://{tmp_path}/m")
    back = Model.load(spark, f"file://{tmp_path}/m", spec)
    assert np.allclose(back.table, m.table) and all(np.allclose(back.head[k], m.head[k]) for k in m.head)
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "😀 é")], "doc_id long, text string")
    assert score(odd, m).count() == 3


def test_significance():
    t, df, p = significance.welch([0.71, 0.72, 0.73, 0.74], [0.70, 0.71, 0.715, 0.70])
    assert t == pytest.approx(2.5117, abs=1e-3) and 0.03 < p < 0.06 and 4 < df < 6
    assert significance.t_tail(2.0, 10) == pytest.approx(0.07339, abs=1e-5)
    assert significance.paired([1, 2, 3], [1, 2, 3])[2] == 1.0


def test_compare_equals_the_plain_tests(spark):
    rng = np.random.default_rng(3)
    x = {"a": rng.normal(0.7, 0.02, 5).tolist(), "b": rng.normal(0.68, 0.03, 5).tolist(), "c": [0.5] * 5}
    rows = [(m, i, v) for m, vs in x.items() for i, v in enumerate(vs)]
    got = {(r["a"], r["b"]): r for r in significance.with_p(significance.compare(spark.createDataFrame(rows, "model string, run int, f1 double"), [("a", "b"), ("a", "c"), ("c", "c")])).collect()}
    for a, b in (("a", "b"), ("a", "c")):
        t, df, p = significance.welch(x[a], x[b])
        tp, _, pp = significance.paired(x[a], x[b])
        r = got[a, b]
        assert (r["t"], r["df"], r["p"]) == pytest.approx((t, df, p), abs=2e-5) and (r["t_paired"], r["p_paired"]) == pytest.approx((tp, pp), abs=2e-5)
    assert got["c", "c"]["t"] is None and got["c", "c"]["p"] is None and got["c", "c"]["diff"] == 0


# answer selection


QUESTIONS = ["how are you today my friend", "what is the weather like in town", "do you like cheese and bread", "tell me the time please", "who wrote this nice book", "the the the", ""]


def test_best_answer_keeps_every_word(spark):
    from collections import Counter

    from offlang.chat.retrieval import best_answer

    asked = ["the weather today", "the", "please tell me who wrote the book", "zebra"]
    stored = spark.createDataFrame(list(enumerate(QUESTIONS)), "pair_id long, question string")
    queries = spark.createDataFrame(list(enumerate(asked)), "query_id long, text string")
    n, bags = len(QUESTIONS), [Counter(q.split()) for q in QUESTIONS]
    df = Counter(w for b in bags for w in b)
    vec = lambda bag: {w: c * math.log(n / df[w]) for w, c in bag.items() if w in df}
    length = lambda v: math.sqrt(sum(x * x for x in v.values()))
    want = {}
    for i, q in enumerate(asked):
        v = vec(Counter(q.split()))
        scored = [(-round(sum(x * u.get(w, 0) for w, x in v.items()) / (length(v) * length(u)), 6), j) for j, u in enumerate(map(vec, bags)) if length(v) * length(u) > 0 and set(u) & set(v)]
        want[i] = [(j, -s) for s, j in sorted(scored)[:2]]
    got = {i: [] for i in range(len(asked))}
    for r in best_answer(queries, stored, k=2).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["pair_id"], r["score"]))
    assert got == want and got[1][0][0] == 5  # a query of one common word is answered too
    with pytest.raises(ValueError, match="unknown"):
        best_answer(queries, stored, method="nonsense")


def test_signatures_find_what_the_exact_search_finds(spark):
    from offlang.chat.retrieval import best_answer

    rng = np.random.default_rng(4)
    vocab = [f"w{i}" for i in range(400)]
    texts = [" ".join(rng.choice(vocab, 12)) for _ in range(300)]
    asked = [" ".join([*t.split()[: int(rng.integers(2, 12))], *rng.choice(vocab, 6)]) for t in texts[:80]]
    stored = spark.createDataFrame(list(enumerate(texts)), "pair_id long, question string")
    got = {r["query_id"]: r["score"] for r in best_answer(spark.createDataFrame(list(enumerate(asked)), "query_id long, text string"), stored, method="lsh").collect()}
    jaccard = lambda a, b: round(len(a & b) / len(a | b), 6)
    best = [max(jaccard(set(q.split()), set(t.split())) for t in texts) for q in asked]
    assert np.mean([got.get(i) == b for i, b in enumerate(best)]) >= 0.9


def test_embedding_answers_equal_brute_force(spark):
    from offlang.chat.retrieval import best_answer, with_context
    from offlang.model.predict import encode

    m = Model.start(SPEC)
    stored = spark.createDataFrame(list(enumerate(QUESTIONS)), "pair_id long, question string")
    queries = spark.createDataFrame([(0, "the weather"), (1, "my friend"), (2, None)], "query_id long, text string")
    z = lambda df, key, text: {r[key]: np.array(r["z"], float) for r in encode(df, m, text=text, keep=(key,)).collect()}
    q, s = z(queries, "query_id", "text"), z(stored, "pair_id", "question")
    unit = lambda v: v / max(np.sqrt(v @ v), 1e-12)
    want = [(i, j, c, k + 1) for i in q for k, (c, j) in enumerate(sorted(((round(float(unit(q[i]) @ unit(s[j])), 6), j) for j in s), key=lambda x: (-x[0], x[1]))[:3])]
    got = sorted((r["query_id"], r["pair_id"], r["score"], r["rank"]) for r in best_answer(queries, stored, k=3, method="embedding", model=m).collect())
    assert sorted((i, j, r) for i, j, _, r in got) == sorted((i, j, r) for i, j, _, r in want)
    assert [c for *_, c, _ in got] == pytest.approx([c for *_, c, _ in sorted(want)], abs=2e-6)
    pairs = spark.createDataFrame([(1, 1, "a", "b"), (1, 2, "c", "d"), (2, 1, "e", "f")], "conv_id long, seq long, query string, answer string")
    assert [r["query"] for r in with_context(pairs, 1).orderBy("conv_id", "seq").collect()] == ["a", "a\nb\nc", "e"]


# given vectors, frozen tables, the stock


def test_given_vectors_and_frozen_tables(spark):
    from offlang.model.encoder import Precomputed

    rng = np.random.default_rng(5)
    rows = [(i, (rng.normal(size=6) + (3 if i % 2 else -3)).tolist(), i % 2) for i in range(60)] + [(100, None, 0), (101, [1.0], 1)]
    df = spark.createDataFrame(rows, "doc_id long, text array<double>, label int")
    m = fit(df, SPEC.but(encoder=Precomputed(6), epochs=12))
    assert np.mean([r["yhat"] == r["label"] for r in score(df, m, keep=("doc_id", "label")).collect()]) > 0.9
    texts = spark.createDataFrame(TEXTS, "doc_id long, text string, label int")
    start = Model.start(SPEC)
    frozen = fit(texts, SPEC.but(frozen=True), start=start)
    assert np.array_equal(frozen.table, start.table) and any(not np.array_equal(frozen.head[k], start.head[k]) for k in start.head)


def test_parts_follow_the_rows(spark):
    df = spark.createDataFrame(TEXTS, "doc_id long, text string, label int")
    one, four, given = (fit(df, SPEC.but(**kw)).table for kw in ({}, {"part_rows": 10}, {"parts": 4}))
    assert np.array_equal(four, given) and not np.array_equal(one, four)


def test_models_are_compared_row_by_row(spark):
    from offlang.eval.qualitative import only_correct, word_flip

    rows = [(i, i % 2, m, int(y)) for i in range(6) for m, y in (("a", i % 2), ("b", i in (1, 2)), ("c", 0))]
    preds = spark.createDataFrame(rows, "doc_id long, label int, model string, yhat int")
    right = {m: {i for i, label, k, y in rows if k == m and y == label} for m in "abc"}
    for m in "abc":
        others = set().union(*(right[k] for k in "abc" if k != m))
        assert {r["doc_id"] for r in only_correct(preds, m).collect()} == right[m] - others
    m = fit(spark.createDataFrame(TEXTS, "doc_id long, text string, label int"), SPEC.but(epochs=8))
    benign = [(i, t, 0) for i, t in enumerate(["a lovely idiot day", "idiot", "what a day", "IDIOT idiot today"])]
    df = spark.createDataFrame(benign, "doc_id long, text string, label int")
    got = word_flip(df, "text", ["idiot", "day"], lambda x: score(x, m, keep=("doc_id", "word", "v"))).collect()
    yhat = lambda ts: [r["yhat"] for r in score(spark.createDataFrame(list(enumerate(ts)), "doc_id long, text string"), m).orderBy("doc_id").collect()]
    import re

    for r in got:
        held = [t for _, t, _ in benign if re.search(rf"(?i)\b{r['word']}\b", t)]
        flips = sum(a != b for a, b in zip(yhat(held), yhat([re.sub(rf"(?i)\b{r['word']}\b", "", t) for t in held]), strict=True))
        assert (r["n_with"], r["n_flipped"]) == (len(held), flips)


def test_streams_equal_batches(spark):
    from offlang.data.split import undersample
    from offlang.queries import models as mq

    sf = "/root/testdata/sf0.001"
    train, _ = mq.sides(spark, sf)
    want = {r["doc_id"]: r["yhat"] for r in score(mq.unlabelled(spark, sf), fit(undersample(train), mq.SPEC)).collect()}
    assert {r["doc_id"]: r["yhat"] for r in mq.Q["stream_score"](spark, sf).collect()} == want
    stock = {r["stock"]: r["n"] for r in mq.Q["score_stock"](spark, sf).collect()}
    assert stock["documents"] == len(want) and stock["pages"] == 50 and stock["conversations"] == 87


def test_sketches_are_near_the_exact_counts(spark):
    from offlang.queries.relational import Q

    for r in Q["rel_topk_sketch"](spark, "/root/testdata/sf0.01").collect():
        assert abs(r["sketch"] - r["exact"]) <= 0.02 * r["exact"] + 5
    r = Q["rel_hll_distinct"](spark, "/root/testdata/sf0.01").first()
    assert abs(r["sketch"] - r["exact"]) <= 0.03 * r["exact"]


def test_sql_functions(spark):
    from offlang import sql

    sql.register(spark, "/root/testdata/sf0.001", views=("chat_pairs",))
    r = spark.sql("select offlang_words('Hi, you!') as w, offlang_clean(' A-b  c. ') as c, offlang_ngrams(array('a', 'b', 'c'), 2) as g, offlang_mask(array('a', 'b'), '7', 1.0D) as m, offlang_cosine(array(1D, 0D), array(1D, 1D)) as x, offlang_near('abc', 'abd') as n").first()
    assert (r["w"], r["c"], r["g"], r["m"], round(r["x"], 6), r["n"]) == (["hi", "you"], "a b c", ["a b", "b c"], ["[MASK]"] * 2, 0.707107, True)
    t = spark.createDataFrame([(7, [f"w{i}" for i in range(40)])], "doc_id long, t array<string>")
    assert t.select(F.expr("offlang_mask(t, '7', 0.3D)")).first()[0] == t.select(masks.mask(F.col("t"), "doc_id")).first()[0]


# plans


def test_plans(spark):
    from offlang.functions import spread, table
    from offlang.queries.paper import Q

    sf = "/root/testdata/sf0.001"
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert plan(sessions.sessionize(table(spark, sf, "events"), "user_id", "ts", tie="event_id")).count("Exchange hashpartitioning") == 1
    assert "CartesianProduct" not in plan(Q["contrastive_loss_anchors"](spark, sf))
    documents = table(spark, sf, "documents")
    assert "Exchange" not in plan(documents.select(masks.mask(F.split("text", " "), "doc_id"))) and "Exchange" not in plan(attack.corrupt(documents))
    many = spark.range(100, numPartitions=64)
    assert spread(many) is many and "Exchange RoundRobin" in plan(spread(documents))
    pruned = plan(Q["scope_english"](spark, sf))
    assert "EqualTo(lang,en)" in pruned and "text" not in pruned.split("ReadSchema")[1]
