"""What a reviewer's findings showed, held on small tables."""

import numpy as np
import pytest

from tests.oracle import compare, connect

SF, SF01 = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


@pytest.fixture
def tables(tmp_path):
    """A folder of Parquet tables from DuckDB queries."""
    import duckdb

    def made(**sql):
        con = duckdb.connect()
        for name, q in sql.items():
            con.execute(f"copy ({q}) to '{tmp_path}/{name}.parquet' (row_group_size 2048)")
        return str(tmp_path)

    return made


def sql_twin(spark, tables, name, **made):
    from offlang import catalog
    from tests import oracle

    sf = tables(**made)
    con = oracle.duckdb.connect()
    for t in made:
        con.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return compare(spark, con, catalog.queries()[name], catalog.oracle_sql()[name], sf)


def test_lateral_top_orders_keep_their_order(spark, tables):
    """Orders in no order of price, over many splits and with a customer given twice."""
    orders = "select i as o_orderkey, i * 7919 % 50 as o_custkey, (i * 104729 % 10007)::double as o_totalprice from range(20000) t(i)"
    spark.conf.set("spark.sql.files.maxPartitionBytes", "32k")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        assert sql_twin(spark, tables, "rel_join_lateral_topk", customer="select i % 45 as c_custkey from range(46) t(i)", orders=orders) == 45 * 3
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


def test_salted_join_does_not_broadcast_the_copies(spark):
    from offlang.queries.relational import Q

    plan = Q["rel_join_salted"](spark, SF01)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


# the trainer

ODD = ["you idiot go away", "", None, "word word word other", "a b c " * 40, "x"]


def test_counted_batches_equal_rows_by_word():
    """Means, gradients and masks of a batch of counts are those of the plain lists of rows."""
    from offlang.model.encoder import Corpus, HashedSubword, Pool, Reader, joined, pooled

    e = HashedSubword(buckets=257, dim=5)
    rng = np.random.default_rng(1)
    table = rng.normal(size=(257, 5))
    corpus, reader = Corpus(e, limit=2), Reader(e)
    for t in ODD:
        corpus.add(t)
    corpus.ready()
    which = np.array([3, 1, 0, 4, 2, 5])
    feats = [reader.features(reader.words(ODD[i])) for i in which]
    draws = rng.random(sum(map(len, feats)))
    plain, masked = corpus.batch(which, lambda t: draws[: len(t)] < 0.4)
    cut = np.split(draws, np.cumsum([len(f) for f in feats])[:-1])
    lists = [joined(f) for f in feats], [joined(f, d < 0.4) for f, d in zip(feats, cut, strict=True)]
    for got, want in zip((plain, masked), lists, strict=True):
        assert np.allclose(got.mean(table), pooled(table, want), atol=1e-12)
        d = rng.normal(size=(6, 5))
        dense, expected = np.zeros_like(table), np.zeros_like(table)
        dense[got.at] = got.back(d)
        for i, rows in enumerate(want):
            np.add.at(expected, rows, d[i] / len(rows))
        assert np.allclose(dense, expected, atol=1e-12)
    assert np.allclose(Pool(e, table, limit=2)([ODD[i] for i in which]), pooled(table, lists[0]), atol=1e-12)


def test_models_side_by_side_equal_models_one_by_one(spark):
    from offlang.model.trainer import BASELINES, fit, fit_all
    from tests.test_paper import SPEC, TEXTS

    df = spark.createDataFrame(TEXTS, "doc_id long, text string, label int")
    specs = [SPEC.but(**b, seed=s) for b in BASELINES.values() for s in (1, 2)] + [SPEC.but(parts=3, rounds=2)]
    for spec, m in zip(specs, fit_all(df, specs), strict=True):
        assert m.spec == spec and np.array_equal(m.table, fit(df, spec).table)


def test_encoding_holds_few_texts_at_a_time(spark, tmp_path):
    """A batch of 4,000 texts of 600 words under 300 MB of address space beyond what the worker has."""
    import subprocess
    import sys
    import os

    code = """
import resource, numpy as np, pyarrow as pa
from offlang.model.predict import _Encode
from offlang.model.trainer import Model, Spec
m = Model.start(Spec())
text = " ".join(f"offensive{i % 97}" for i in range(600))
b = pa.RecordBatch.from_pydict({"doc_id": list(range(4000)), "text": [text] * 4000})
used = int(open("/proc/self/statm").read().split()[0]) * 4096
resource.setrlimit(resource.RLIMIT_AS, (used + (300 << 20),) * 2)
print(sum(x.num_rows for x in _Encode(m)([b])))
"""
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))), env=os.environ | {"OMP_NUM_THREADS": "1"})
    assert out.stdout.strip() == "4000", out.stderr[-500:]


def test_encoded_documents_hold_what_training_made_of_them(spark, tables):
    """Vectors equal those of plain lists of rows under the fitted model, not the untrained one; other labels give others."""
    from offlang.data.split import undersample
    from offlang.model import heads
    from offlang.model.encoder import Reader, joined, pooled
    from offlang.model.trainer import Model, fit
    from offlang.queries.models import SPEC, Q, sides

    vectors = lambda sf: {r["doc_id"]: (r["dim"], r["z"]) for r in Q["encode_documents"](spark, sf).collect()}
    got = vectors(SF)
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    assert set(got) == set(texts) and {dim for dim, _ in got.values()} == {SPEC.out}
    spec, reader = SPEC.but(epochs=1), Reader(SPEC.encoder)
    rows = [joined(reader.features(reader.words(texts[k]))) for k in got]
    of = lambda m: heads.project(m.head, pooled(m.table, rows))[0]
    z = np.array([z for _, z in got.values()])
    assert np.allclose(z, of(fit(undersample(sides(spark, SF)[0]), spec)), atol=1e-5)
    assert not np.isclose(z, of(Model.start(spec)), atol=1e-3).all(1).any()
    other = tables(documents=f"select * from '{SF}/documents.parquet'", labels=f"select * replace (1 - toxic as toxic) from '{SF}/labels.parquet'")
    assert all(not np.allclose(got[k][1], z, atol=1e-4) for k, (_, z) in vectors(other).items())


def test_rows_of_many_words_equal_those_of_each():
    from offlang.model.encoder import HashedSubword, HashedWord

    words = ["a", "ab", "abc", "offensive", "naïve", "9x", "straße", "", "z" * 50]
    for e in (HashedSubword(buckets=1 << 13), HashedWord(buckets=997), HashedSubword(grams=(3,))):
        rows, many = e.rows(words)
        assert [x.tolist() for x in np.split(rows, np.cumsum(many)[:-1])] == [e.word(w).tolist() for w in words]


def test_rates_of_a_table_give_its_confusion_table_back(spark):
    from offlang.functions import table
    from offlang.queries.paper import Q

    counts = {}
    for r in table(spark, SF01, "documents").join(table(spark, SF01, "labels"), "doc_id").select("source", "quality", "toxic").collect():
        counts.setdefault(r["source"], []).append((r["quality"], r["toxic"]))
    got = Q["published_table_check"](spark, SF01).collect()
    assert got
    for r in got:
        x = counts[r["model"]]
        assert [r["tp"], r["fp"], r["fn"], r["tn"]] == pytest.approx([x.count(k) / len(x) for k in ((1, 1), (1, 0), (0, 1), (0, 0))], abs=2e-6)


@pytest.mark.parametrize("name", ["rel_cte_recursive", "published_table_check"])
def test_queries_read_a_given_table(spark, name):
    from offlang import catalog

    df = catalog.queries()[name](spark, SF01)
    assert df.inputFiles()
    assert compare(spark, connect(SF01), catalog.queries()[name], catalog.oracle_sql()[name], SF01)


# op3


def test_every_part_starts_a_span():
    """Twenty-five shared words in sentences of five hold two spans, wherever they stand and whatever their hashes."""
    from offlang.llm.substrings import span_hashes

    rng = np.random.default_rng(3)
    draw = lambda n: " ".join(f"w{i}" for i in rng.integers(0, 10**9, n)) + "."
    for _ in range(50):
        shared = " ".join(draw(5) for _ in range(5))
        a, b = (set(zip(*map(np.ndarray.tolist, span_hashes(f"{draw(7)} {shared} {draw(9)}", 3, 20, None, 1)[:2]), strict=True)) for _ in range(2))
        assert len(a & b) == 2


def test_spans_meet_across_and_within_chunks(spark, monkeypatch):
    """Ids of any order, text or null: the smallest keeps its passage, chunk by chunk or all at once."""
    from offlang.llm import substrings

    passage = " ".join(f"p{i}" for i in range(60)) + "."
    other = lambda k: " ".join(f"o{k}x{i}" for i in range(30)) + "."
    for ids, kind in (([7, 3, None, 5, 9], "long"), (["b", "a", None, "é", "c"], "string")):
        rows = [(k, f"{other(i)}\n{passage}\n{other(i + 10)}") for i, k in enumerate(ids)]
        df = spark.createDataFrame(rows, f"doc_id {kind}, text string")
        for parts in (1, 5):
            got = {r["doc_id"]: r["n_removed"] for r in substrings.remove_repeats(df.repartition(parts), stretch=1).collect()}
            first = min(k for k in ids if k is not None)
            assert got == {k: int(k != first) for k in ids}


def _shuffled(spark, run):
    """What ``run`` returns, and the rows that its stages wrote for shuffles."""
    sc = spark.sparkContext
    jvm, store = sc._jvm, sc._jsc.sc().statusStore()

    def rows():
        sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        stages = store.stageList(jvm.java.util.ArrayList(), False, False, sc._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
        return sum(stages.apply(i).shuffleWriteRecords() for i in range(stages.size()))

    before = rows()
    return run(), rows() - before


@pytest.mark.parametrize("method", ["tfidf_cosine", "lsh"])
def test_pairs_of_answer_selection_stay_in_their_tasks(spark, monkeypatch, method):
    from offlang.chat import retrieval

    rng = np.random.default_rng(7)
    text = lambda: "the of " + " ".join(f"w{x}" for x in rng.integers(0, 60, 6))
    stored, asked = [*(text() for _ in range(400)), "alone"], [text() for _ in range(400)]
    s = spark.createDataFrame(list(enumerate(stored)), "pair_id long, question string")
    q = spark.createDataFrame(list(enumerate(asked)), "query_id long, text string")
    best = lambda: sorted(tuple(r) for r in retrieval.best_answer(q, s, k=2, method=method).collect())
    whole, moved = _shuffled(spark, best)
    assert len(whole) == 800 and moved < 40_000  # 160,000 pairs share a word
    monkeypatch.setattr(retrieval, "BLOCK_ROWS", 90)
    assert best() == whole


def test_signatures_bring_rows_without_candidates_to_every_question(spark, monkeypatch):
    from offlang.chat import retrieval

    common = [f"c{i}" for i in range(200)]
    s = spark.createDataFrame([("b", " ".join(["x", *common])), ("a", " ".join(["x", *common])), ("c", "y z")], "pair_id string, question string")
    q = spark.createDataFrame([("1", " ".join(["x", *[f"d{i}" for i in range(119)]])), ("2", "z y"), ("3", "none")], "query_id string, text string")
    monkeypatch.setattr(retrieval, "BLOCK_ROWS", 1)
    got = sorted(tuple(r) for r in retrieval.best_answer(q, s, method="lsh").collect())
    assert got == [("1", "a", 0.003125, 1), ("2", "c", 1.0, 1)]


def test_scores_round_like_sql(spark):
    from offlang.chat.retrieval import _rounded

    v = np.array([1 / 128, 1 / 640, 3 / 640, 0.1234565, 0.9999995, 0.5, 1.0, 1 / 3])
    want = [r["r"] for r in spark.createDataFrame([(i, float(x)) for i, x in enumerate(v)], "i int, v double").orderBy("i").selectExpr("round(v, 6) as r").collect()]
    assert _rounded(v).tolist() == want


def test_url_rules_of_wide_baskets_are_all_that_there_are(spark):
    from itertools import combinations

    from offlang.llm import urls

    rng = np.random.default_rng(22)
    rows = []
    for _ in range(500):
        a, b = rng.integers(0, 2, 2)
        label = "block" if (a == b) != (rng.random() < 0.05) else "allow"
        noise = [f"n{i:02}" for i in range(19) if rng.random() < (0.93 if label == "block" else 0.8)]
        rows.append(([f"a{a}", f"b{b}", *noise, "all", *(["twin", "twins"] if rng.random() < 0.9 else [])], label))
    assert np.mean([len(t) for t, _ in rows]) > 17
    least, sure, lift = 50, 0.75, 1.2
    names = sorted({x for t, _ in rows for x in t} - {"twins"})
    has = np.array([[x in t for x in names] for t, _ in rows])
    block = np.array([lab == "block" for _, lab in rows])
    confidence, want = {}, {}
    for size in (1, 2, 3, 4):
        for c in combinations(range(len(names)), size):
            at = has[:, c].all(1)
            for verdict, own in (("block", block), ("allow", ~block)):
                k = int((at & own).sum())
                if k < least:
                    continue
                confidence[c, verdict] = x = k / int(at.sum())
                narrower = (confidence.get((p, verdict), 0) for m in range(1, size) for p in combinations(c, m))
                if x >= sure and x / own.mean() >= lift and all(y < x for y in narrower):
                    want[tuple(names[i] for i in c), verdict] = (x, k / len(rows))
    df = spark.createDataFrame(rows, "tokens array<string>, label string")
    got = urls.mine_rules(df, min_support=least / len(rows), min_confidence=sure, min_lift=lift)
    assert (("a0", "b0"), "block") in want and len(want) > 10
    assert {(tuple(words), verdict) for words, verdict, _, _ in got} == set(want)
    for words, verdict, x, support in got:
        assert (x, support) == pytest.approx(want[tuple(words), verdict])
