"""Near copies of whole texts: an exact join on sets of five-word shingles.

Texts that share 0.8 of their shingles share one among the first fifth of either, in any order of all
shingles that is the same for every text.  The order here is by hash, with shingles that a sample found
common at its end, so that lines which many texts hold seldom bring texts together.  Each text is first
held against the smallest that it shares such a shingle with, on whole shingle sets.  Shingles whose texts no true link has
tied by then are dealt to cells, in which every two texts are compared by 128 shingle minima.  Of the pairs that
may be alike a cell gives a spanning forest, which is verified.  What the forests of all cells tie is a family; in
families that verified links don't yet make one, every two texts are held against each other on shingle sets.  Only
links that were verified on shingle sets join texts.  Words are runs of letters, digits and underscores in lower case.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.llm.graph import component_roots
from offlang.llm.lean import Lean
from offlang.storage import forget, spill

TOKEN = re.compile(r"\w+")
MINIMA, WORDS = 128, 5
#: Texts of the sample that finds common shingles, in how many of them a shingle is one, and how many are kept.
SAMPLE, COMMON, MOST = 8192, 3, 50_000
#: Blocks that a large family is dealt to at the least.
SPREAD = 24


def mixed(x: np.ndarray) -> np.ndarray:
    """A fixed bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


FACTORS = (mixed(np.arange(1, MINIMA + 1, dtype=np.uint64)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)
POWERS = mixed(np.arange(1001, 1001 + WORDS, dtype=np.uint64)) | np.uint64(1)


class Sketcher:
    """Word hashes, shingles and one-byte minima of texts, through a bounded table of words already hashed."""

    def __init__(self, limit: int = 200_000):
        self.known, self.limit = {}, limit

    def hashes(self, words) -> np.ndarray:
        import xxhash

        known = self.known
        if len(known) > self.limit:
            known.clear()
        for w in words:
            if w not in known:
                known[w] = xxhash.xxh64_intdigest(w)
        return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))

    def shingles(self, h: np.ndarray) -> np.ndarray:
        """Sorted distinct hashes of the runs of five words (all words, if fewer)."""
        size = min(WORDS, len(h))
        s = np.zeros(len(h) - size + 1, np.uint64)
        for k in range(size):
            s += h[k : len(h) - size + 1 + k] * POWERS[k]
        return np.unique(mixed(s))

    def minima(self, shingles: np.ndarray) -> np.ndarray:
        s, least = (shingles >> np.uint64(32)).astype(np.uint32), np.full(MINIMA, 2**32 - 1, np.uint32)
        for at in range(0, len(s), 1024):
            np.minimum(least, (s[at : at + 1024, None] * FACTORS).min(axis=0), out=least)
        return (least >> np.uint32(4)).astype(np.uint8)

    def words(self, text: str) -> np.ndarray:
        """Word hashes in their order; a text of other signs alone has its runs between spaces for words."""
        return self.hashes(TOKEN.findall(text.lower()) or text.lower().split())


class Order:
    """An order of all shingles: by hash, and the common ones after all others, the rarer first."""

    def __init__(self, common: list[int]):
        self.at = np.array(common, np.int64).view(np.uint64)
        self.rank = np.argsort(self.at)
        self.at = self.at[self.rank]

    def prefix(self, shingles: np.ndarray, alike: float) -> np.ndarray:
        """The first of ``shingles``: a set that shares ``alike`` with this one has one of them among its own."""
        n = len(shingles)
        size = n - math.ceil(alike * n - 1e-9) + 1
        if not len(self.at):
            return shingles[:size]
        i = np.minimum(np.searchsorted(self.at, shingles), len(self.at) - 1)
        known = self.at[i] == shingles
        first = shingles[~known][:size]
        if len(first) < size:
            last = shingles[known][np.argsort(self.rank[i[known]])]
            first = np.r_[first, last[: size - len(first)]]
        return first


class _Sketches:
    """``(row, text)`` -> the number of shingles, their minima and the prefix of each text that has words."""

    def __init__(self, order: Order, alike: float):
        self.order, self.alike = order, alike

    def __call__(self, batches):
        sketch = Sketcher()
        for batch in batches:
            rows, sizes, minima, prefix = [], [], [], []
            for row, text in zip(batch.column(0), batch.column(1), strict=True):
                h = sketch.words(text.as_py() or "")
                if not len(h):
                    continue
                s = sketch.shingles(h)
                rows.append(row.as_py())
                sizes.append(len(s))
                minima.append(sketch.minima(s).tobytes())
                prefix.append(self.order.prefix(s, self.alike).view(np.int64))
            if rows:
                ends = np.r_[0, np.cumsum([len(x) for x in prefix])].astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(prefix)))
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(sizes, pa.int64()), pa.array(minima, pa.binary()), lists], ["row", "size", "minima", "prefix"])


class _Runs:
    """``(shingle, row)`` in order -> those of shingles with two rows or more: ``(shingle, row, first, block)``.

    ``first`` is the shingle's smallest row.  A run of any length goes through in pieces.
    """

    def __init__(self, block: int):
        self.block = block

    def __call__(self, batches):
        held, start, seen = None, None, 0  # a last row that may be alone; the open run's (shingle, first); its rows so far
        for batch in batches:
            s, r = (np.asarray(batch.column(i)) for i in (0, 1))
            if held is not None:
                s, r = np.r_[held[0], s], np.r_[held[1], r]
                start, seen, held = None, 0, None
            if not len(s):
                continue
            new = np.r_[start is None or s[0] != start[0], s[1:] != s[:-1]]
            at = np.flatnonzero(new)
            if new[0]:
                start, seen = None, 0
            begins = at if new[0] else np.r_[0, at]
            of = np.searchsorted(begins, np.arange(len(s)), side="right") - 1
            first, place = r[begins][of], np.arange(len(s)) - begins[of]
            if not new[0]:
                first[of == 0], place[of == 0] = start[1], place[of == 0] + seen
            if place[-1] == 0:
                held = (s[-1:], r[-1:])
            start, seen = (s[-1], first[-1]), int(place[-1]) + 1
            more = np.r_[~new[1:], False]
            keep = (place > 0) | more
            if keep.any():
                yield pa.RecordBatch.from_pydict({"shingle": s[keep], "row": r[keep], "first": first[keep], "block": place[keep] // self.block})


def whole_cells(batches, read):
    """The columns that ``read`` makes of batches sorted by the first of them, cut where one of its values ends."""
    rest = None
    for batch in batches:
        c = read(batch)
        if rest is not None:
            c = [np.concatenate(x) for x in zip(rest, c, strict=True)]
        if not len(c[0]):
            continue
        last = np.searchsorted(c[0], c[0][-1])
        if last:
            yield [x[:last] for x in c]
        rest = [x[last:] for x in c]
    if rest is not None:
        yield rest


class _Forest:
    """Rows sorted by cell -> of each cell a spanning forest of the links between rows of unlike roots.

    ``side`` tells the two blocks of a cell apart; a cell of one block has side 2 alone, and all its pairs meet.
    A cell may run over several batches.  Sizes must allow ``least``; ``linked`` tells which rows link to one.
    """

    def __init__(self, least: float):
        self.least = least

    def __call__(self, batches):
        for cell, side, row, size, root, more in whole_cells(batches, self.read):
            starts = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
            out, held = [], 0
            for a, b in zip(starts.tolist(), np.r_[starts[1:], len(cell)].tolist(), strict=True):
                r, tied, of = row[a:b], root[a:b].copy(), self.linked(size[a:b], more[a:b])
                for i in range(b - a - 1):
                    j = slice(i + 1, b - a)
                    n, other = size[a:b][j], side[a:b][j]
                    good = (tied[j] != tied[i]) & (np.minimum(n, size[a + i]) >= self.least * np.maximum(n, size[a + i]) - 1e-9)
                    good &= (other == 2) | (other != side[a + i])
                    at = np.flatnonzero(good) + i + 1
                    at = of(i, at) if len(at) else at
                    if len(at):
                        kinds, first = np.unique(tied[at], return_index=True)
                        at = at[first]
                        tied[np.isin(tied, kinds)] = tied[i]
                        out.append(np.stack([np.minimum(r[at], r[i]), np.maximum(r[at], r[i])]))
                        held += len(at)
                if held > 100_000:
                    yield self.rows(out)
                    out, held = [], 0
            if out:
                yield self.rows(out)

    @staticmethod
    def rows(out):
        e = np.unique(np.concatenate(out, axis=1), axis=1)
        return pa.RecordBatch.from_pydict({"a": e[0], "b": e[1]})


class _Maybe(_Forest):
    """``(cell, side, row, size, root, minima)``: links are pairs with ``maybe`` of their minima in common."""

    def __init__(self, least: float, maybe: float):
        super().__init__(least)
        self.maybe = maybe

    def read(self, batch):
        return [*(np.asarray(batch.column(i)) for i in range(5)), np.frombuffer(b"".join(batch.column(5).to_pylist()), np.uint8).reshape(-1, MINIMA)]

    def linked(self, size, minima):
        return lambda i, at: at[(minima[at] == minima[i]).mean(axis=1) >= self.maybe]


class _Verified(_Forest):
    """``(cell, side, row, size, root, shingles)``: links are pairs with ``least`` of their shingles in common."""

    def read(self, batch):
        sets = np.empty(batch.num_rows, object)
        for i, x in enumerate(batch.column(5)):
            sets[i] = np.frombuffer(x.as_py(), np.uint64)
        return [*(np.asarray(batch.column(i)) for i in range(5)), sets]

    def linked(self, size, sets):
        known, at = np.unique(np.concatenate(sets), return_inverse=True)
        starts, mark = np.r_[0, np.cumsum(size)], np.zeros(len(known), np.uint8)

        def of(i, j):
            mine, low = at[starts[i] : starts[i + 1]], j[0]
            mark[mine] = 1
            both = np.add.reduceat(mark[at[starts[low] :]], starts[low:-1] - starts[low], dtype=np.int64)[j - low]
            mark[mine] = 0
            return j[both >= self.least * (size[i] + size[j] - both)]

        return of


class _Alike:
    """``(a, b, minima of a, minima of b)`` -> the pairs whose minima agree in a share of at least ``least``."""

    def __init__(self, least: float):
        self.least = least

    def __call__(self, batches):
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(-1, MINIMA) for i in (2, 3))
            yield batch.filter(pa.array((x == y).mean(axis=1) >= self.least)).select(["a", "b"])


class _Shingles:
    """``(row, text)`` -> ``(row, shingles)``, packed or as lists."""

    def __init__(self, lists: bool = False):
        self.lists = lists

    def __call__(self, batches):
        sketch = Sketcher()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                found = [sketch.shingles(h) if len(h := sketch.words(t.as_py())) else np.zeros(0, np.uint64) for t in part.column(1)]
                made = pa.array([x.view(np.int64) for x in found], pa.list_(pa.int64())) if self.lists else pa.array([x.tobytes() for x in found], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), made], ["row", "shingles"])


class _Share:
    """``(a, b, shingles of a, shingles of b)`` -> the pairs with at least ``least`` of their shingles in common."""

    def __init__(self, least: float):
        self.least = least

    def __call__(self, batches):
        for batch in batches:
            stay = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = (np.frombuffer(v.as_py(), np.uint64) for v in (x, y))
                both = len(np.intersect1d(x, y, assume_unique=True))
                stay.append(both >= self.least * (len(x) + len(y) - both))
            yield batch.filter(pa.array(stay, pa.bool_())).select(["a", "b"])


def _beside(edges: DataFrame, side: DataFrame, value: str) -> DataFrame:
    """``(a, b, x, y)``: edges with the values of both ends."""
    left, right = (side.select(F.col("row").alias(end), F.col(value).alias(name)) for end, name in (("a", "x"), ("b", "y")))
    return edges.join(left, "a").join(right, "b").select("a", "b", "x", "y")


def common_shingles(text: DataFrame) -> list[int]:
    """The shingles that several texts of a sample of fixed size hold, the rarer first; any list gives the same links."""
    n = text.count()
    some = text.where(F.pmod(F.xxhash64("row", F.lit(1)), F.lit(max(1, n))) < SAMPLE)
    found = some.where("text is not null").mapInArrow(Lean(_Shingles(lists=True)), "row bigint, shingles array<bigint>")
    counts = found.select(F.explode("shingles").alias("s")).groupBy("s").agg(F.count("*").alias("n")).where(F.col("n") >= COMMON)
    return [r["s"] for r in counts.orderBy(F.desc("n"), "s").limit(MOST).collect()][::-1]


def within_families(maybes: DataFrame, rooted, sketches: DataFrame, text: DataFrame, folder: str, alike: float) -> DataFrame:
    """``(a, b)``: of each family that ``maybes(a, b)`` tie, links that join all its rows that share ``alike`` of
    their shingles, where ``rooted`` doesn't tell that links join them already.

    Pairs are held against each other on shingle sets in the tasks, so what leaves a task is a forest.  A family is
    dealt to blocks of at most some 1024 rows and two million shingles, and to ``SPREAD`` blocks where these have 32 rows.
    """
    family = component_roots(maybes, folder).select(F.col("node").alias("row"), F.col("root").alias("family"))
    members = spill(rooted(family.join(sketches.select("row", "size"), "row")), folder)
    blocks = F.greatest(F.ceil(F.col("n") / 1024), F.ceil(F.col("shingles") / 2_000_000), F.least(F.lit(SPREAD), F.ceil(F.col("n") / 32))).alias("blocks")
    sizes = members.groupBy("family").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count("*").alias("n"), F.sum("size").alias("shingles"))
    members = spill(members.join(sizes.where("low <> high").select("family", blocks), "family"), folder)
    sets = text.join(members, "row").select("row", "text", "family", "size", "root", "blocks")
    sets = spill(sets.mapInArrow(Lean(_Shingles()), "row bigint, shingles binary").join(members, "row"), folder)
    dealt = sets.withColumn("block", F.pmod(F.xxhash64("row", F.lit(3)), "blocks")).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    side = F.when(F.col("block") == F.col("other"), 2).when(F.col("block") < F.col("other"), 0).otherwise(1).cast("long")
    cell = F.xxhash64("family", F.least("block", "other"), F.greatest("block", "other"))
    cells = dealt.select(cell.alias("cell"), side.alias("side"), "row", "size", "root", "shingles").repartition("cell").sortWithinPartitions("cell", "row")
    found = spill(cells.mapInArrow(Lean(_Verified(alike)), "a bigint, b bigint"), folder)
    forget(members)
    forget(sets)
    return found


def later_copies(rows: DataFrame, folder: str, *, maybe: float = 0.68, alike: float = 0.8, block: int = 1024) -> DataFrame:
    """``rows(row, key, text)`` -> ``(row)`` of the near copies of a row with a smaller key, transitively.

    ``row`` is unique.  Texts without words have no copies here.  Copies share ``alike`` of their shingles;
    ``maybe`` is what the minima must agree in (standard error 0.035) before the shingles are looked at.  A
    shingle of over ``block`` texts is dealt to blocks and every two blocks meet in a task of their own, so
    none is cut short and none grows.  Shingles that the very same texts share are dealt once.
    """
    text = rows.select("row", F.col("text").cast("string"))
    order = Order(common_shingles(text))
    sketches = spill(text.mapInArrow(Lean(_Sketches(order, alike)), "row bigint, size bigint, minima binary, prefix array<bigint>"), folder)
    posted = sketches.select(F.explode("prefix").alias("shingle"), "row").repartition("shingle").sortWithinPartitions("shingle", "row")
    met = spill(posted.mapInArrow(Lean(_Runs(block)), "shingle bigint, row bigint, first bigint, block bigint"), folder)

    def verified(edges: DataFrame) -> DataFrame:
        ends = edges.select(F.col("a").alias("row")).union(edges.select("b")).distinct()
        sets = spill(text.join(ends, "row").mapInArrow(Lean(_Shingles()), "row bigint, shingles binary"), folder)
        found = spill(_beside(edges, sets, "shingles").mapInArrow(Lean(_Share(alike)), "a bigint, b bigint"), folder)
        forget(sets)
        return found

    star = met.where("first <> row").groupBy(F.col("row").alias("b")).agg(F.min("first").alias("a")).select("a", "b")
    star = spill(_beside(star, sketches, "minima").mapInArrow(Lean(_Alike(maybe)), "a bigint, b bigint"), folder)
    links = verified(star)
    roots = spill(component_roots(links, folder), folder)

    def rooted(df: DataFrame) -> DataFrame:
        return df.join(roots.withColumnRenamed("node", "row"), "row", "left").withColumn("root", F.coalesce("root", "row"))

    marks = [F.bit_xor(F.xxhash64(F.lit(k), "row")).alias(f"x{k}") for k in (1, 2)]
    groups = rooted(met.select("shingle", "row", "block")).groupBy("shingle").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.max("block").alias("blocks"), F.count("*").alias("n"), *marks)
    loose = spill(groups.where("low <> high").groupBy("x1", "x2", "n", "blocks").agg(F.min("shingle").alias("shingle")).select("shingle", "blocks"), folder)
    cells = met.select("shingle", "row", "block").join(loose, "shingle").withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks"))))
    side = F.when(F.col("block") == F.col("other"), 2).when(F.col("block") < F.col("other"), 0).otherwise(1).cast("long")
    cells = spill(cells.select(F.xxhash64("shingle", F.least("block", "other"), F.greatest("block", "other")).alias("cell"), side.alias("side"), "row"), folder)
    forget(met)
    now = spill(rooted(cells), folder)
    open_ = now.groupBy("cell").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("cell")
    wide = now.join(open_, "cell").join(sketches.select("row", "size", "minima"), "row").select("cell", "side", "row", "size", "root", "minima")
    maybes = spill(wide.repartition("cell").sortWithinPartitions("cell", "row").mapInArrow(Lean(_Maybe(alike, maybe)), "a bigint, b bigint").distinct(), folder)
    links = links.union(verified(maybes))
    roots = spill(component_roots(links, folder), folder)
    links = spill(links.union(within_families(links.union(maybes), rooted, sketches, text, folder, alike)), folder)
    roots = spill(component_roots(links, folder), folder)
    placed = spill(roots.join(rows.select("row", "key"), F.col("node") == F.col("row")).select("root", "row", "key"), folder)
    first = placed.groupBy("root").agg(F.min(F.struct("key", "row")).alias("first"))
    later = spill(placed.join(first, "root").where("row <> first.row").select("row"), folder)
    for done in (sketches, cells, now, maybes, placed):
        forget(done)
    return later
