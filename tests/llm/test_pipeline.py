"""The pipeline's stages, each against brute force on what the one before kept."""

import random
import re

import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from offlang.llm import mixing, nearcopies, quality, secrets, simhash
from offlang.storage import shared_dir

SF = "/root/testdata/sf0.01"


def copies_by_brute_force(rows):
    """Keys of texts that links of 0.8 of the five-word shingles tie to one of a smaller key."""
    held = {}
    for key, text in rows:
        w = re.findall(r"\w+", text.lower()) or text.lower().split()
        if w:
            held[key] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    root = {k: k for k in held}

    def of(k):
        while root[k] != k:
            k = root[k]
        return k

    for a, x in held.items():
        for b, y in held.items():
            if a < b and min(len(x), len(y)) >= 0.8 * max(len(x), len(y)) and len(x & y) >= 0.8 * len(x | y):
                low, high = sorted((of(a), of(b)))
                root[high] = low
    return {k for k in held if of(k) != k}


def test_near_copies_of_odd_rows(spark):
    base = [f"word{i}" for i in range(120)]
    texts = [" ".join(base), " ".join([*base[:60], "other", *base[61:]]), " ".join([*base[:60], *(f"new{i}" for i in range(60))]), "", None, "!!! ???", "one", "One."]
    crowd = [" ".join([*(f"c{i}" for i in range(150)), f"tail{n}"]) for n in range(40)]
    rows = [(n, t) for n, t in enumerate(texts + crowd)]
    docs = spark.createDataFrame([(k, xxhash.xxh64_intdigest(str(k)) >> 1, t) for k, t in rows], "key long, row long, text string")
    for block in (1024, 4):
        folder = shared_dir(spark, "near-test")
        gone = nearcopies.later_copies(docs, folder, block=block).join(docs, "row")
        assert sorted(r["key"] for r in gone.collect()) == sorted(copies_by_brute_force([(k, t or "") for k, t in rows])) == [1, 7, *range(9, 48)]
    assert nearcopies.later_copies(docs.where("key < 0"), shared_dir(spark, "near-test")).count() == 0


def near_groups(spark, texts):
    docs = spark.createDataFrame([(k, xxhash.xxh64_intdigest(str(k)) >> 1, t) for k, t in enumerate(texts)], "key long, row long, text string")
    gone = nearcopies.later_copies(docs, shared_dir(spark, "near-test")).join(docs, "row")
    return sorted(r["key"] for r in gone.collect()), sorted(copies_by_brute_force(list(enumerate(texts))))


def test_word_order_decoys_do_not_hide_copies(spark):
    rng, texts = random.Random(5), []
    for g in range(60):
        a = [f"g{g}w{i}" for i in range(300)]
        b = [*a[:100], f"g{g}x", *a[101:200], f"g{g}y", *a[201:]]
        decoy = [*a[:100], f"g{g}x", *a[101:]]
        rng.shuffle(decoy)
        texts += [" ".join(x) for x in (a, decoy, b)]
    got, want = near_groups(spark, texts)
    assert got == want == [3 * g + 2 for g in range(60)]


def test_copies_meet_at_any_word_distance(spark):
    """Pairs of just over and just under 0.8: new words at the end, spread replacements, repeats, and short texts."""
    rng, texts = random.Random(7), []
    for g in range(60):
        n = rng.choice([8, 30, 120, 400])
        a = [f"g{g}w{rng.randrange(n)}" for _ in range(n)]
        b = a + [f"g{g}new{i}" for i in range((n - 4) // 4)]
        apart = [f"g{g}z{i}" if i % 47 == 20 else w for i, w in enumerate(a)]
        far = a + [f"g{g}far{i}" for i in range((n - 4) // 4 + 2)]
        texts += [" ".join(x) for x in (a, b, apart, far)]
    got, want = near_groups(spark, texts)
    assert got == want and sum(k % 4 == 1 for k in got) == 60


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, kept = docs.columns, [docs]
    for number, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = f"file://{tmp_path}/{number}"
        stage(spark, kept[-1], SF).write.parquet(path)
        kept.append(spark.read.parquet(path))
    start, good, single, clean, mixed, ids = kept
    assert all(x.columns == columns for x in kept[:-1])
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    left = {r["doc_id"] for r in good.collect()}
    assert sum(i in left for i, q in labels.items() if q) > 0.97 * sum(labels.values())
    assert sum(i in left for i, q in labels.items() if not q) < 0.4 * sum(not q for q in labels.values())
    scores = quality.Classifier.fit(start, spark.read.parquet(f"{SF}/labels.parquet")).score(start, ["doc_id"]).collect()
    assert left == {r["doc_id"] for r in scores if r["__score"] >= 0.5}
    names = simhash.near_duplicates(good).collect()
    firsts = {r["component"] for r in names}
    assert {r["doc_id"] for r in simhash.keep_one(good, near=False).collect()} == firsts
    later = copies_by_brute_force([(r["doc_id"], r["text"]) for r in good.collect() if r["doc_id"] in firsts])
    assert later and sorted(r["doc_id"] for r in single.collect()) == sorted(firsts - later)
    found = {r["doc_id"]: r for r in secrets.find_secrets(single).collect()}
    texts = {r["doc_id"]: r["text"] for r in single.collect()}
    assert clean.count() == single.count()
    for r in clean.collect():
        spans = sorted((x["start"], x["end"]) for x in [*found[r["doc_id"]]["base"], *found[r["doc_id"]]["random"]])
        out, at = "", 0
        for a, b in spans:
            if a >= at:
                out += texts[r["doc_id"]][at:a] + "[secret]"
            at = max(at, b)
        want = out + texts[r["doc_id"]][at:]
        assert r["text"] == want and r["n_chars"] == len(want)
    copies = {r["doc_id"]: r["copies"] for r in mixing.mix(clean).collect()}
    got = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert got == {i: n for i, n in copies.items() if n}
    assert ids.count() == mixed.count() and ids.where(F.element_at("ids", -1) != 2).count() == 0


def test_mixed_copies_of_repeated_rows(spark):
    rows = [(i % 3, "same words here", "en", "a", 1) for i in range(9)] + [(None, None, None, None, None)] * 2 + [(50 + i, "w " * (i + 1), "en", "b", 1) for i in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    want = mixing.mix(docs).agg(F.sum("copies")).first()[0]
    assert mixing.mixed_documents(docs).count() == want


def test_a_batch_of_one_cell_or_bucket_alone():
    import numpy as np
    import pyarrow as pa

    sets = [np.arange(10, dtype=np.uint64) + k for k in (0, 1, 40)]
    names = ["cell", "side", "row", "size", "root", "shingles"]
    part = lambda ids: pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in ([7] * len(ids), [2] * len(ids), ids, [10] * len(ids), ids)] + [pa.array([sets[i].tobytes() for i in ids], pa.binary())], names)
    for batches in ([part([0, 1, 2])], [part([0]), part([1]), part([2])]):
        links = [tuple(r.values()) for b in nearcopies._Verified(0.8)(iter(batches)) for r in b.to_pylist()]
        assert links == [(0, 1)]
    bucket = pa.RecordBatch.from_pydict({"bucket": np.array([3, 3]), "fp": np.array([0, 1]), "role": np.array([2, 2], np.int8)})
    roles = {k: v for k, v in vars(simhash).items() if k in ("BOTH", "HELD", "PROBE")}
    bucket = bucket.set_column(2, "role", pa.array([roles["BOTH"]] * 2, pa.int8()))
    assert [r for b in simhash._Verify(2)(iter([bucket])) for r in b.to_pylist()]


def test_a_large_family_dealt_to_blocks(spark):
    """A family of 300 texts, most of them under 0.8 alike, among which some pairs are just over it."""
    rng, texts = random.Random(11), []
    base = [f"w{i}" for i in range(200)]
    for g in range(150):
        a = list(base)
        for n, at in enumerate(rng.sample(range(0, 200, 5), 5)):
            a[at] = f"g{g}x{n}"
        b = list(a)
        b[rng.randrange(1, 200, 5)] = f"g{g}y"
        texts += [" ".join(a), " ".join(b)]
    got, want = near_groups(spark, texts)
    assert got == want and len(got) >= 150
