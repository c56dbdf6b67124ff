"""Substring dedup by sliding spans of sentences.

Sentences end at full stops, exclamation and question marks and line breaks.  Wherever six words pass
without an end, one of them, chosen by the hash of the words themselves, ends a part of the sentence, so a
shared passage is cut alike wherever it starts and stops.  From parts on, the shortest run of at least
``run`` parts with at least ``words`` words is hashed to 128 bits.  Spans meet globally by
hash, packed by bucket, in one shuffle; every sentence part under a span that occurred before - in a smaller document, or earlier in its own - is removed.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.llm.nearcopies import mixed
from offlang.storage import shared_dir, spill

TOKEN = re.compile(r"\S+\s*")
STOPS, CLOSERS = (".", "!", "?"), "\"')]}"
#: The longest part of a sentence that holds no end, in words.  A passage of 51 shared words is cut alike but for five
#: words at either end, and a run has 25 words at most: where every part starts one (``stretch=1``), what stays of a
#: repeated passage is five words at either end at most.  A wider stretch starts runs only at the part of the lowest hash
#: among those that begin in so many words: fewer spans, but up to ``stretch - 1`` words at a passage's start can stay,
#: and a shorter one may hold none.
PART, STRETCH = 6, 10
#: Spans meet in so many buckets by hash; a task packs ``CHUNK`` spans or so before it deals them.
BUCKETS, CHUNK = 4096, 400_000
BASES = tuple(int(b) | 1 for b in mixed(np.array([7, 8], np.uint64)))
PACKED = ("key", np.int64), ("h", np.int64), ("g", np.int64), ("start", np.int32), ("stop", np.int32)


class Words(dict):
    """Tokens -> their words' hashes, or whether they end a sentence: a bounded table of what was seen before."""

    def __init__(self, of, limit: int = 200_000):
        super().__init__()
        self.of, self.limit = of, limit

    def __missing__(self, token):
        if len(self) >= self.limit:
            self.clear()
        self[token] = found = self.of(token)
        return found

    def array(self, tokens, kind) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, tokens), kind, len(tokens))


def word_hash(token: str) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(token.strip().lower())


def ends_sentence(token: str) -> bool:
    word = token.rstrip()
    return word.rstrip(CLOSERS).endswith(STOPS) or "\n" in token[len(word) :]


def tables() -> tuple[Words, Words]:
    return Words(word_hash), Words(ends_sentence)


def part_ends(stop: np.ndarray, h: np.ndarray) -> np.ndarray:
    """True at the last word of each part: sentence ends (``stop``), and the words chosen where ``PART`` words hold none."""
    stop = stop.copy()
    if len(stop) > PART:
        none = ~np.lib.stride_tricks.sliding_window_view(stop, PART).any(axis=1)
        at = np.flatnonzero(none)
        if len(at):
            pair = mixed(h + np.r_[np.uint64(0), h[:-1]] * np.uint64(3))
            near = np.lib.stride_tricks.sliding_window_view(pair, PART)[at]
            stop[at + PART - 1 - near[:, ::-1].argmin(axis=1)] = True
    stop[-1:] = True
    return stop


def run_starts(begin: np.ndarray, h: np.ndarray, stretch: int) -> np.ndarray:
    """Which parts (by their first words) start a run: the lowest hash among those that begin in any ``stretch`` words, and the first."""
    if stretch <= 1:
        return np.ones(len(begin), bool)
    value = np.full(len(h), np.uint64(2**64 - 1))
    value[begin] = mixed(h[begin] ^ np.uint64(1)) >> np.uint64(1)
    near = np.lib.stride_tricks.sliding_window_view(value, min(stretch, len(h)))
    at = near.argmin(axis=1)
    chosen = np.zeros(len(h), bool)
    chosen[np.arange(len(near)) + at] = True
    chosen[0] = True
    return chosen[begin]


def _inverse_power(base: int, n: int) -> np.uint64:
    return np.uint64(pow(pow(base, -1, 1 << 64), n, 1 << 64))


def span_hashes(text: str, run: int, words: int, known: tuple[Words, Words] | None = None, stretch: int = STRETCH):
    """Arrays (hash, second hash, start, end) of the spans of a text, by position."""
    none = np.zeros(0, np.int64)
    tokens = TOKEN.findall(text)
    n = len(tokens)
    if not n or n < words:
        return none.astype(np.uint64), none.astype(np.uint64), none, none
    hashes, ends = known or tables()
    h = hashes.array(tokens, np.uint64)
    stop = np.flatnonzero(part_ends(ends.array(tokens, bool), h)) + 1
    begin = np.r_[0, stop[:-1]]
    first = np.arange(len(stop))
    last = np.maximum(first + min(run, len(stop)), np.searchsorted(stop, begin + words) + 1)
    fits = last <= len(stop)
    tail = np.flatnonzero(fits)[-1]
    ok = fits & run_starts(begin, h, stretch)
    ok[tail], last[tail] = True, len(stop)
    a, z = begin[ok], stop[last[ok] - 1]  # words from a up to z
    found = []
    for base, x in zip(BASES, (h, mixed(h)), strict=True):
        # sum of x[i] * base**i, so a run's hash is its difference brought to a common power
        power = np.r_[np.uint64(1), np.cumprod(np.full(n, base, np.uint64))]
        prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(x * power[:-1], out=prefix[1:])
        found.append(mixed((prefix[z] - prefix[a]) * power[n - a] * _inverse_power(base, n) + (z - a).astype(np.uint64)))
    at = len(text) - len(text.lstrip()) + np.r_[0, np.cumsum(np.fromiter(map(len, tokens), np.int64, n))]
    return *found, at[a], at[z]


def ranks(ids: pa.Array) -> np.ndarray:
    """Dense ranks of ids, from 0; those of nulls come last."""
    try:
        return pc.rank(ids, null_placement="at_end", tiebreaker="dense").to_numpy(zero_copy_only=False).astype(np.int64) - 1
    except pa.ArrowNotImplementedError:
        values = ids.to_pylist()
        place = {v: i for i, v in enumerate(sorted({v for v in values if v is not None}))}
        return np.array([len(place) if v is None else place[v] for v in values], np.int64)


def later(h: np.ndarray, g: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Which spans have the hash of one of a lower rank."""
    order = np.lexsort((rank, g, h))
    h, g, rank = h[order], g[order], rank[order]
    fresh = np.r_[True, (h[1:] != h[:-1]) | (g[1:] != g[:-1])] if len(h) else np.zeros(0, bool)
    first = rank[fresh][np.cumsum(fresh) - 1]
    out = np.zeros(len(h), bool)
    out[order] = rank > first
    return out


class _Spans:
    """``(id, key, text)`` -> packed spans by bucket of their hashes.

    Spans that occurred before in their own text or in a smaller id of the chunk are sure to go: they get a negative
    bucket and meet no others.  So a span that very many texts hold crosses the network once a chunk or so.
    """

    def __init__(self, run: int, words: int, stretch: int):
        self.run, self.words, self.stretch = run, words, stretch

    def __call__(self, batches):
        known = tables()
        ids, out, held, docs, chunk = [], [], 0, 0, 0
        for b in batches:
            ids.append(b.column(0))
            for i, (key, x) in enumerate(zip(b.column(1).to_pylist(), b.column(2), strict=True)):
                h, g, start, end = span_hashes(x.as_py() or "", self.run, self.words, known, self.stretch)
                if len(h):
                    out.append((np.full(len(h), docs + i, np.int32), np.full(len(h), key, np.int64), h.view(np.int64), g.view(np.int64), start.astype(np.int32), end.astype(np.int32)))
                    held += len(h)
                if held > CHUNK:
                    yield from self.dealt(ids, out, chunk)
                    out, held, chunk = [], 0, chunk + 1
            docs += b.num_rows
            if not out:
                ids, docs = [], 0
        if out:
            yield from self.dealt(ids, out, chunk)

    @staticmethod
    def dealt(ids, out, chunk):
        ids = pa.chunked_array(ids).combine_chunks()
        ids = ids.combine_chunks() if isinstance(ids, pa.ChunkedArray) else ids
        doc, key, h, g, start, stop = (np.concatenate(x) for x in zip(*out, strict=True))
        place = np.lexsort((start, doc, g, h))
        again = np.zeros(len(h), bool)
        again[place[1:]] = (h[place[1:]] == h[place[:-1]]) & (g[place[1:]] == g[place[:-1]]) & (doc[place[1:]] == doc[place[:-1]])
        gone = again | later(h, g, ranks(ids)[doc])
        bucket = np.where(gone, -1 - (int(key[0]) + chunk) % BUCKETS, (h >> 20) & (BUCKETS - 1))
        order = np.argsort(bucket, kind="stable")
        bucket = bucket[order]
        cut = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        columns = [x[order] for x in (key, h, g, start, stop)]
        # The hash of what is sure to go is not asked for again.
        ends = np.r_[cut[1:], len(order)]
        lists = pa.ListArray.from_arrays(pa.array(np.r_[cut, len(order)], pa.int32()), ids.take(pa.array(doc[order])))
        packed = [pa.array([c[a:z].tobytes() if bucket[a] >= 0 or n not in ("h", "g") else b"" for a, z in zip(cut, ends, strict=True)], pa.binary()) for (n, _), c in zip(PACKED, columns, strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(bucket[cut].astype(np.int32)), lists, *packed], ["bucket", "ids", *(n for n, _ in PACKED)])


class _Meet:
    """Packed spans in order of their buckets -> ``(key, start, stop)`` of those that occurred before."""

    def __call__(self, batches):
        at, held = None, []
        for b in batches:
            for i, bucket in enumerate(b.column(0).to_pylist()):
                if bucket != at and held:
                    yield self.gone(at, held)
                    held = []
                at = bucket
                held.append((b.column(1)[i].values, *(np.frombuffer(b.column(c)[i].as_py(), kind) for c, (_, kind) in enumerate(PACKED, 2))))
        if held:
            yield self.gone(at, held)

    @staticmethod
    def gone(bucket, held):
        ids, *packed = zip(*held, strict=True)
        key, h, g, start, stop = map(np.concatenate, packed)
        keep = np.ones(len(key), bool) if bucket < 0 else later(h, g, ranks(pa.concat_arrays(ids)))
        return pa.RecordBatch.from_arrays([pa.array(key[keep]), pa.array(start[keep]), pa.array(stop[keep])], ["key", "start", "stop"])


class _Remove:
    """Cuts the spans out of the texts; the last two columns are the text and its packed spans."""

    def __call__(self, batches):
        for b in batches:
            for at in range(0, b.num_rows, 512):
                p = b.slice(at, 512)
                texts, counts, removed, places = [], [], [], []
                for t, s in zip(p.column(p.num_columns - 2), p.column(p.num_columns - 1), strict=True):
                    t, s = t.as_py(), sorted((x["start"], x["stop"]) for x in s.as_py() or [])
                    merged: list[list[int]] = []
                    for a, z in s:
                        if merged and a <= merged[-1][1]:
                            merged[-1][1] = max(merged[-1][1], z)
                        else:
                            merged.append([a, z])
                    out, last = [], 0
                    for a, z in merged:
                        out.append(t[last:a])
                        last = z
                    texts.append("".join([*out, t[last:]]) if merged else t)
                    counts.append(len(merged))
                    removed.append(sum(z - a for a, z in merged))
                    places.append(",".join(f"{a}:{z}" for a, z in merged))
                yield pa.RecordBatch.from_arrays([*p.columns[:-2], pa.array(texts, pa.string()), pa.array(counts, pa.int32()), pa.array(removed, pa.int64()), pa.array(places, pa.string())], [*p.schema.names[:-2], "text", "n_removed", "removed_chars", "removed_spans"])


def remove_repeats(docs: DataFrame, *, run: int = 3, words: int = 20, stretch: int = STRETCH, key: str = "doc_id") -> DataFrame:
    """``key, text, n_removed, removed_chars, removed_spans`` for each row of ``docs``.

    ``text`` is what is left, ``removed_spans`` are ``start:end`` in code points of the given text.  The
    first occurrence is that in the smallest key, null keys last, then the earliest.  Rows with equal key
    and text are one document and are treated alike; different texts under one key don't remove each other's.
    Null texts stay null; texts of fewer than ``words`` words are never touched.  Keys are of any type with an order.
    """
    folder = shared_dir(docs.sparkSession, "substrings")
    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key), F.col("text").cast("string").alias("text"), F.xxhash64(F.col(key), F.col("text").cast("string")).alias("__row"))
    packed = rows.select(F.col(key), "__row", "text").mapInArrow(_Spans(run, words, stretch), f"bucket int, ids array<{kind}>, key binary, h binary, g binary, start binary, stop binary")
    gone = packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_Meet(), "key long, start int, stop int")
    lists = gone.groupBy(F.col("key").alias("__key")).agg(F.collect_set(F.struct("start", "stop")).alias("__spans"))
    lists = spill(lists, folder)
    wide = rows.join(lists, F.col("__row") == F.col("__key"), "left").select(key, "text", "__spans")
    return wide.mapInArrow(_Remove(), f"`{key}` {kind}, text string, n_removed int, removed_chars long, removed_spans string")
