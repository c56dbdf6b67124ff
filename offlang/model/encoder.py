"""Sentence encoders over hashed words and character n-grams."""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np

TOKEN = re.compile(r"[^\W_]+")


def _crc(b: int) -> int:
    for _ in range(8):
        b = b >> 1 ^ 0xEDB88320 * (b & 1)
    return b


#: What zlib.crc32 adds for a byte.
CRC = np.array([_crc(b) for b in range(256)], np.uint32)


@dataclass(frozen=True)
class HashedSubword:
    """Mean of table rows of a word and its character n-grams; row 0 is the mask's own."""

    buckets: int = 1 << 14
    dim: int = 32
    grams: tuple[int, ...] = (4, 5, 6)

    def word(self, w: str) -> np.ndarray:
        framed = f"<{w}>"
        parts = [w, *(framed[i : i + n] for n in self.grams for i in range(len(framed) - n + 1))]
        return np.array([1 + zlib.crc32(p.encode()) % (self.buckets - 1) for p in parts], np.int64)

    def rows(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The rows of ``words``, those of one after those of the other, and how many each has; n-grams of ASCII words are hashed at once."""
        plain = np.fromiter(map(str.isascii, words), bool, len(words))
        odd = {i: self.word(words[i]) for i in np.flatnonzero(~plain).tolist()}
        size = np.fromiter(map(len, words), np.int64, len(words)) + 2
        grams = [np.maximum(size - n + 1, 0) for n in self.grams]
        many = 1 + sum(grams) if grams else np.ones(len(words), np.int64)
        many[~plain] = [len(x) for x in odd.values()]
        start = np.cumsum(many) - many
        out = np.zeros(int(many.sum()), np.int64)
        out[start[plain]] = [zlib.crc32(w.encode()) for w, p in zip(words, plain.tolist(), strict=True) if p]
        if self.grams and plain.any():
            size, text = size[plain], np.frombuffer("".join(f"<{w}>" for w, p in zip(words, plain.tolist(), strict=True) if p).encode(), np.uint8)
            end = np.cumsum(size)
            of = np.repeat(np.arange(len(size)), size)
            at, crc, to = np.arange(len(text)), np.full(len(text), 0xFFFFFFFF, np.uint32), start[plain] + 1
            for n in range(1, max(self.grams) + 1):
                inside = at + n <= end[of]
                at, of, crc = at[inside], of[inside], crc[inside]
                crc = CRC[(crc ^ text[at + n - 1]) & 0xFF] ^ (crc >> np.uint32(8))
                if n in self.grams:
                    out[to[of] + at - (end - size)[of]] = crc ^ np.uint32(0xFFFFFFFF)
                    to = to + np.maximum(size - n + 1, 0)
        out = 1 + out % (self.buckets - 1)
        for i, x in odd.items():
            out[start[i] : start[i] + len(x)] = x
        return out, many


@dataclass(frozen=True)
class HashedWord(HashedSubword):
    """Whole words only: what a misspelling gets past."""

    grams: tuple[int, ...] = ()


@dataclass(frozen=True)
class Precomputed:
    """Vectors that are given: the text column holds them, and only the heads are trained.  A mask zeroes coordinates."""

    dim: int = 64
    buckets: int = 1

    def matrix(self, vectors) -> np.ndarray:
        """Rows of ``dim`` numbers; a missing vector is zero, a missing coordinate too."""
        out = np.zeros((len(vectors), self.dim))
        for i, v in enumerate(vectors):
            if v is not None:
                out[i, : min(len(v), self.dim)] = [0.0 if x is None else x for x in v[: self.dim]]
        return out


class Reader:
    """Texts -> feature rows by word, through a bounded table of known words."""

    def __init__(self, encoder: HashedSubword, limit: int = 200_000):
        self.encoder, self.limit, self.known = encoder, limit, {}

    def words(self, text: str | None) -> list[str]:
        return TOKEN.findall((text or "").lower())

    def features(self, words: list[str]) -> list[np.ndarray]:
        if len(self.known) > self.limit:
            self.known.clear()
        for w in words:
            if w not in self.known:
                self.known[w] = self.encoder.word(w)
        return [self.known[w] for w in words]


def joined(parts: list[np.ndarray], masked: np.ndarray | None = None) -> np.ndarray:
    """The rows of a text; a masked word leaves the mask's row and none of its n-grams."""
    if not parts:
        return np.zeros(1, np.int64)
    if masked is not None:
        parts = [np.zeros(1, np.int64) if m else p for p, m in zip(parts, masked, strict=True)]
    return np.concatenate(parts)


class Counted:
    """A batch as counts of table rows: ``counts[i, j]`` is how often text i holds row ``at[j]``."""

    def __init__(self, at: np.ndarray, counts: np.ndarray):
        self.at, self.counts, self.sizes = at, counts, counts.sum(1)

    def __len__(self) -> int:
        return len(self.counts)

    def mean(self, table: np.ndarray) -> np.ndarray:
        return self.counts @ table[self.at] / self.sizes[:, None]

    def back(self, df: np.ndarray) -> np.ndarray:
        """The gradient of the rows ``at`` from that of the means."""
        return self.counts.T @ (df / self.sizes[:, None])


class Corpus:
    """Texts as numbers of their words, four bytes a word; the table rows of a word are held once.

    The table of known words is bounded: a word that comes back after it was cleared gets a second number and the
    same rows, so counts stay as they are.
    """

    def __init__(self, encoder: HashedSubword, eligible=None, limit: int = 200_000):
        self.encoder, self.limit, self.known, self.texts = encoder, limit, {}, []
        self.eligible = eligible or (lambda words: np.ones(len(words), bool))
        self.n, self.new, self.parts, self.many, self.able = 0, [], [], [], []

    def number(self, word: str) -> int:
        found = self.known.get(word)
        if found is None:
            found = self.known[word] = self.n
            self.n += 1
            self.new.append(word)
        return found

    def add(self, text: str | None) -> None:
        found = TOKEN.findall((text or "").lower())
        self.texts.append(np.fromiter(map(self.number, found), np.int32, len(found)))
        if len(self.new) > 20_000:
            self.take()

    def take(self) -> None:
        """Hashes the words that are new."""
        for at in range(0, len(self.new), 20_000):
            words = self.new[at : at + 20_000]
            rows, many = self.encoder.rows(words)
            self.parts.append(rows.astype(np.uint16 if self.encoder.buckets <= 1 << 16 else np.int32))
            self.many.append(many.astype(np.int32))
            self.able.append(self.eligible(words))
        self.new = []
        if len(self.known) > self.limit:
            self.known = {}

    def ready(self) -> None:
        """To be called once all texts are in."""
        self.take()
        self.known = {}
        none = np.zeros(0, np.int32)
        self.flat = np.concatenate([none, *self.parts]) if not self.parts else np.concatenate(self.parts)
        self.start = np.r_[0, np.cumsum(np.concatenate([none, *self.many]), dtype=np.int64)]
        self.able = np.concatenate([none.astype(bool), *self.able])
        self.parts, self.many = [], []
        self.seen, self.place = np.zeros(self.n + 1, bool), np.zeros(self.n + 1, np.int32)
        self.row_seen, self.row_place = np.zeros(self.encoder.buckets, bool), np.zeros(self.encoder.buckets, np.int32)

    def batch(self, which, mask=None) -> tuple[Counted, Counted]:
        """The texts ``which`` and their masked version, of the same rows; ``mask`` says of words in a row whether they are masked.

        A masked word leaves the mask's row 0 and none of its own, and so does a text without words.
        """
        texts = [self.texts[k] for k in which]
        n, sizes = len(texts), np.array([len(t) for t in texts])
        t = np.concatenate(texts) if n else np.zeros(0, np.int32)
        kinds, cell = compact(t, self.seen, self.place)
        cell = cell + np.repeat(np.arange(n), sizes) * len(kinds)
        held = np.bincount(cell, minlength=n * len(kinds))
        pair = np.flatnonzero(held)
        row, word = np.divmod(pair, max(len(kinds), 1))
        word = kinds[word]
        many = self.start[word + 1] - self.start[word]
        at = np.arange(many.sum()) + np.repeat(self.start[word] - np.cumsum(many) + many, many)
        rows = self.flat[at]
        used, to = compact(np.r_[np.int64(0), rows], self.row_seen, self.row_place)
        to = to[1:] + np.repeat(row * len(used), many)

        def counted(times, extra):
            c = np.bincount(to, np.repeat(times, many), n * len(used)).reshape(n, len(used))
            c[:, 0] += np.where(sizes == 0, 1, extra)
            return Counted(used, c)

        plain = counted(held[pair], 0)
        if mask is None:
            return plain, plain
        hit = mask(t)
        gone = np.bincount(cell[hit], minlength=n * len(kinds))
        return plain, counted((held - gone)[pair], np.bincount(np.repeat(np.arange(n), sizes)[hit], minlength=n))


def compact(values: np.ndarray, seen: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values in order, and the place of each value among them; ``seen`` (all false) and ``place`` are scratch."""
    seen[values] = True
    kinds = np.flatnonzero(seen)
    seen[kinds] = False
    place[kinds] = np.arange(len(kinds))
    return kinds, place[values]


class Pool:
    """Texts -> their pooled vectors under a fitted table: the sum of a word's rows is made once, in a bounded table of known words."""

    def __init__(self, encoder: HashedSubword, table: np.ndarray, limit: int = 100_000):
        self.encoder, self.table, self.limit = encoder, table, limit
        self.known: dict[str, int] = {}
        self.sums, self.sizes = np.zeros((0, table.shape[1])), np.zeros(0)

    def learn(self, words: list[str]) -> None:
        """Numbers for the words that are not known, and room for their sums."""
        new = [w for w in dict.fromkeys(words) if w not in self.known]
        if new and len(self.known) + len(new) > self.limit:
            self.known, new = {}, list(dict.fromkeys(words))
        first = len(self.known)
        if first + len(new) > len(self.sizes):
            room = max(1024, 2 * len(self.sizes), first + len(new))
            sums, sizes = np.zeros((room, self.table.shape[1])), np.zeros(room)
            sums[:first], sizes[:first] = self.sums[:first], self.sizes[:first]
            self.sums, self.sizes = sums, sizes
        for at in range(0, len(new), 2000):
            some = new[at : at + 2000]
            rows, many = self.encoder.rows(some)
            to = slice(first + at, first + at + len(some))
            self.sums[to], self.sizes[to] = np.add.reduceat(self.table[rows], np.cumsum(many) - many, axis=0), many
        self.known.update(zip(new, range(first, first + len(new)), strict=True))

    def __call__(self, texts) -> np.ndarray:
        out = np.empty((len(texts), self.table.shape[1]))
        for a in range(0, len(texts), 32):
            found = [TOKEN.findall((text or "").lower()) for text in texts[a : a + 32]]
            self.learn([w for ws in found for w in ws])
            for i, ws in enumerate(found, a):
                w = np.fromiter(map(self.known.__getitem__, ws), np.int64, len(ws))
                out[i] = self.sums[w].sum(0) / self.sizes[w].sum() if len(w) else self.table[0]
        return out


def pooled(table: np.ndarray, rows: list[np.ndarray] | np.ndarray | Counted) -> np.ndarray:
    if isinstance(rows, np.ndarray):  # given vectors
        return rows
    if isinstance(rows, Counted):
        return rows.mean(table)
    sizes = np.array([len(r) for r in rows])
    flat = table[np.concatenate(rows)]
    return np.add.reduceat(flat, np.r_[0, np.cumsum(sizes)[:-1]], axis=0) / sizes[:, None]
