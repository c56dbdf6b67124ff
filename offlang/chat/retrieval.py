"""Answer selection: the stored answer whose question is most like the query."""

from __future__ import annotations

import math
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.storage import shared_dir, spill
from offlang.text.tokenize import words


def _counts(df: DataFrame, key: str, text: str) -> DataFrame:
    return df.select(key, F.explode(words(F.col(text))).alias("w")).groupBy(key, "w").agg(F.count("*").alias("tf"))


def with_context(pairs: DataFrame, context: int, *, conv: str = "conv_id", seq: str = "seq", query: str = "query", answer: str = "answer") -> DataFrame:
    """``query`` with the ``context`` turns before it in front, so that what was said tells like questions apart."""
    w = Window.partitionBy(conv).orderBy(seq)
    said = [x for i in range(context, 0, -1) for x in (F.lag(query, i).over(w), F.lag(answer, i).over(w))]
    return pairs.withColumn(query, F.concat_ws("\n", *said, query)) if context else pairs


def best_answer(queries: DataFrame, stored: DataFrame, *, k: int = 1, method: str = "tfidf_cosine", model=None) -> DataFrame:
    """``(query_id, pair_id, score, rank)`` from ``queries(query_id, text)`` and ``stored(pair_id, question)``.

    ``tfidf_cosine``: exact cosine of tf x ln(N/df) through shared words.  Words that every question holds weigh
    nothing and are the only ones left out.  ``embedding``: exact cosine of the vectors of a fitted ``model``.
    ``lsh``: candidates by MinHash signatures of the words, ranked by Jaccard similarity; queries that no
    signature brings near anything are compared exactly.  All three meet in blocks of rows, and of a block a query
    keeps its k best, so pairs of a query and a question never leave the task that looks at them.
    """
    if method == "lsh":
        return _by_signature(queries, stored, k)
    if method == "embedding":
        return _by_embedding(queries, stored, k, model)
    if method != "tfidf_cosine":
        raise ValueError(f"unknown method {method!r}")
    n = stored.count()
    folder = shared_dir(stored.sparkSession, "answers")
    tf = spill(_counts(stored, "pair_id", "question"), folder)
    asked = spill(_counts(queries, "query_id", "text"), folder)
    idf = tf.groupBy("w").agg(F.count("*").alias("df")).where(F.col("df") < n).select("w", F.log(F.lit(float(n)) / F.col("df")).alias("idf"))

    def blocks(df, key):
        entries, rows = df.agg(F.count("*"), F.approx_count_distinct(key)).first()
        return _blocks(df.join(idf, "w").select(F.col(key).alias("id"), "w", (F.col("tf") * F.col("idf")).alias("x")), rows, entries)

    return _top(_in_cells(blocks(asked, "query_id"), blocks(tf, "pair_id"), _Cosines(k)), k)


#: Most rows and words of a block.
BLOCK_ROWS, BLOCK_WORDS = 1 << 14, 1 << 19


def _blocks(df: DataFrame, rows: int, entries: int) -> tuple[DataFrame, int]:
    """``(block, pack)`` from ``df(id, w, x)``, dealt by id, and the number of blocks; w and x are a value or a list of them a row."""
    n = max(1, math.ceil(rows / BLOCK_ROWS), math.ceil(entries / BLOCK_WORDS))
    kind = df.schema["id"].dataType.simpleString()
    packed = df.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int")).groupBy("block").applyInArrow(_pack, "block int, pack binary")
    packed.id_type = kind
    return packed, n


def _pack(table: pa.Table) -> pa.Table:
    """One row from those of a block: an Arrow stream of ids in order, each with its words (by a dictionary) and x."""
    table = table.sort_by("id")
    ids, w, x = (table.column(c).combine_chunks() for c in ("id", "w", "x"))
    if pa.types.is_list(w.type):
        ends = [np.concatenate([[0], np.cumsum(pc.list_value_length(c).to_numpy())]) for c in (w, x)]
        w, x = w.flatten(), x.flatten()
    else:
        new = pc.not_equal(ids.slice(1), ids.slice(0, len(ids) - 1)).to_numpy(zero_copy_only=False)
        ends = [np.concatenate([[0], np.flatnonzero(new) + 1, [len(ids)]])] * 2
        ids = ids.take(pa.array(ends[0][:-1]))
    lists = [pa.ListArray.from_arrays(pa.array(e, pa.int32()), c) for e, c in zip(ends, (w.dictionary_encode(), x), strict=True)]
    rows = pa.RecordBatch.from_arrays([ids, *lists], ["id", "w", "x"])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, rows.schema) as out:
        out.write_batch(rows)
    return pa.table({"block": table.column("block").slice(0, 1), "pack": pa.array([sink.getvalue().to_pybytes()], pa.binary())})


class _Block:
    """A pack, read: ids, for each entry its word's code and row, and x as it lies."""

    def __init__(self, pack: pa.Scalar):
        rows = pa.ipc.open_stream(pack.as_buffer()).read_all()
        self.ids, w, x = (rows.column(c).combine_chunks() for c in ("id", "w", "x"))
        self.ends, self.x = w.offsets.to_numpy(), x.values.to_numpy()
        self.codes, self.words = w.values.indices.to_numpy(), w.values.dictionary
        self.rows = np.repeat(np.arange(len(self.ids)), np.diff(self.ends))

    def norms(self) -> np.ndarray:
        return np.sqrt(np.bincount(self.rows, self.x * self.x, len(self.ids)))


def _products(q: _Block, s: _Block, y: np.ndarray, x: np.ndarray):
    """For each row of ``q`` the sums of y * x over the words that it shares with each row of ``s``."""
    order = np.argsort(s.codes, kind="stable")
    holders, x = s.rows[order], x[order]
    first = np.concatenate([[0], np.cumsum(np.bincount(s.codes, minlength=len(s.words)))]).tolist()
    codes = pc.index_in(q.words, value_set=s.words).fill_null(-1).to_numpy()[q.codes].tolist()
    y = y.tolist()
    for a, b in zip(q.ends[:-1].tolist(), q.ends[1:].tolist(), strict=True):
        sums = np.zeros(len(s.ids))
        for e in range(a, b):
            if (c := codes[e]) >= 0:
                at = slice(first[c], first[c + 1])
                sums[holders[at]] += y[e] * x[at]
        yield sums


def _rounded(v: np.ndarray) -> np.ndarray:
    """To six digits as SQL rounds: halves of what the shortest decimal form says go up."""
    big = v * 1e6
    out = np.floor(big + 0.5) / 1e6
    for i in np.flatnonzero(np.abs(big - np.floor(big) - 0.5) < 1e-6):
        out[i] = float(Decimal(repr(float(v[i]))).quantize(Decimal("1e-6"), ROUND_HALF_UP))
    return out


def _best(score: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions and rounded scores of the k best, ties to the first; scores below 0 take no part."""
    least = (score.max() if k == 1 else np.partition(score, -k)[-k]) if len(score) >= k else 0
    near = np.flatnonzero(score >= max(least - 2e-6, 0))
    r = _rounded(score[near])
    top = np.lexsort((near, -r))[:k]
    return near[top], r[top]


class _Cells:
    """Pairs of blocks -> ``(query_id, pair_id, score, found)``."""

    def __init__(self, k: int):
        self.k = k

    def __call__(self, batches):
        for b in batches:
            for row in range(b.num_rows):
                q, s = (_Block(b.column(c)[row]) for c in (0, 1))
                got = [(i, *_best(score, self.k), found) for i, score, found in self.scores(q, s)]
                n = [len(at) for _, at, _, _ in got]
                flat = lambda j: np.concatenate([g[j] for g in got])  # noqa: E731, B023
                yield pa.RecordBatch.from_arrays(
                    [
                        q.ids.take(pa.array(np.repeat([g[0] for g in got], n))),
                        s.ids.take(pa.array(flat(1))),
                        pa.array(flat(2)),
                        pa.array(np.repeat([g[3] for g in got], n)),
                    ],
                    ["query_id", "pair_id", "score", "found"],
                )


class _Cosines(_Cells):
    def scores(self, q: _Block, s: _Block):
        nx, ny = s.norms(), q.norms()
        for i, dot in enumerate(_products(q, s, q.x, s.x)):
            yield i, np.where(dot > 0, dot / (nx * ny[i]), -1.0), True


class _Jaccards(_Cells):
    """Of those that share a signature; where fewer than k do, also of all that share a word, as not ``found``."""

    def scores(self, q: _Block, s: _Block):
        size, of = np.diff(s.ends), np.diff(q.ends)
        qb, sb = q.x.reshape(len(q.ids), -1), s.x.reshape(len(s.ids), -1)
        bands = []
        for b in range(sb.shape[1]):
            order = np.argsort(sb[:, b], kind="stable")
            bands.append((order, *(np.searchsorted(sb[order, b], qb[:, b], side) for side in ("left", "right"))))
        for i, both in enumerate(_products(q, s, np.ones(len(q.codes)), np.ones(len(s.codes)))):
            score = both / (size + of[i] - both)
            met = np.zeros(len(s.ids), bool)
            for order, lo, hi in bands:
                met[order[lo[i] : hi[i]]] = True
            yield i, np.where(met, score, -1.0), True
            if met.sum() < self.k:
                yield i, np.where(both > 0, score, -1.0), False


def _in_cells(queries: tuple[DataFrame, int], stored: tuple[DataFrame, int], kernel: _Cells) -> DataFrame:
    """``kernel`` on each block of queries with each of stored questions; a cell is a partition."""
    (q, nq), (s, ns) = queries, stored
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = q.select(F.col("block").alias("qb"), every(ns).alias("sb"), F.col("pack").alias("q")).repartition(nq * ns, "qb", "sb")
    right = s.select(every(nq).alias("qb"), F.col("block").alias("sb"), F.col("pack").alias("s")).repartition(nq * ns, "qb", "sb")
    return left.join(right, ["qb", "sb"]).select("q", "s").mapInArrow(kernel, f"query_id {q.id_type}, pair_id {s.id_type}, score double, found boolean")


def _top(scored: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "pair_id")
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "pair_id", "score", "rank")


class _Packed:
    """``(id, z)`` -> blocks of unit vectors."""

    def __init__(self, rows: int):
        self.rows = rows

    def __call__(self, batches):
        for b in batches:
            for at in range(0, b.num_rows, self.rows):
                part = b.slice(at, self.rows)
                z = np.array(part.column(1).to_pylist(), float)
                z /= np.maximum(np.sqrt((z * z).sum(1, keepdims=True)), 1e-12)
                yield pa.RecordBatch.from_pydict({"ids": [np.asarray(part.column(0), np.int64).tobytes()], "z": [z.tobytes()]})


class _Nearest:
    """Pairs of blocks -> the k best of each query among the block."""

    def __init__(self, k: int):
        self.k = k

    def __call__(self, batches):
        for b in batches:
            for qi, qz, si, sz in zip(*(b.column(c).to_pylist() for c in range(4)), strict=True):
                qi, si = np.frombuffer(qi, np.int64), np.frombuffer(si, np.int64)
                cos = np.round(np.frombuffer(qz).reshape(len(qi), -1) @ np.frombuffer(sz).reshape(len(si), -1).T, 6)
                best = np.array([np.lexsort((si, -row))[: self.k] for row in cos])
                at = np.repeat(np.arange(len(qi)), best.shape[1])
                yield pa.RecordBatch.from_pydict({"query_id": qi[at], "pair_id": si[best.ravel()], "score": cos[at, best.ravel()]})


def _by_embedding(queries: DataFrame, stored: DataFrame, k: int, model, rows: int = 1024) -> DataFrame:
    """All queries against all stored questions in blocks: a block of either side is one row, and meets by its number."""
    from offlang.model.predict import encode

    if model is None:
        raise ValueError("embedding needs a fitted model")
    folder = shared_dir(queries.sparkSession, "answers")

    def blocks(df, key, text):
        z = encode(df, model, text=text, keep=(key,))
        return spill(z.mapInArrow(_Packed(rows), "ids binary, z binary").withColumn("block", F.monotonically_increasing_id()), folder)

    q, s = blocks(queries, "query_id", "text"), blocks(stored, "pair_id", "question")
    numbers = s.agg(F.collect_list("block").alias("with")).first()["with"]  # a number for each block
    met = q.select(F.col("ids").alias("qi"), F.col("z").alias("qz"), F.explode(F.array(*[F.lit(x) for x in numbers]).cast("array<bigint>")).alias("block")).join(s, "block")
    return _top(met.select("qi", "qz", "ids", "z").mapInArrow(_Nearest(k), "query_id long, pair_id long, score double"), k)


def _by_signature(queries: DataFrame, stored: DataFrame, k: int, bands: int = 24, rows: int = 1) -> DataFrame:
    folder = shared_dir(queries.sparkSession, "answers")

    def blocks(df, key, text):
        t = F.array_distinct(words(F.col(text)))
        least = lambda i: F.array_min(F.transform(F.col("w"), lambda x: F.xxhash64(F.lit(i), x)))
        sig = [least(i) for i in range(bands * rows)]
        band = F.array(*[F.xxhash64(F.lit(b), *sig[b * rows : (b + 1) * rows]) for b in range(bands)])
        signed = spill(df.select(F.col(key).alias("id"), t.alias("w")).where(F.size("w") > 0).select("id", "w", band.alias("x")), folder)
        n, entries = signed.agg(F.count("*"), F.sum(F.size("w"))).first()
        return _blocks(signed, n, entries or 0)

    met = _in_cells(blocks(queries, "query_id", "text"), blocks(stored, "pair_id", "question"), _Jaccards(k))
    # Queries without k candidates take the best of every question that shares a word with them.
    enough = F.count_if("found").over(Window.partitionBy("query_id")) >= k
    return _top(met.withColumn("enough", enough).where("found = enough"), k)
