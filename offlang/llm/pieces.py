"""SentencePiece encoding and decoding through a table of distinct marked words.

Where no piece of a vocabulary crosses from text into a white-space marker, a text falls apart into marked
words - a run of markers and the text up to the next one - that are segmented on their own.  Each task
keeps a table of the distinct marked words it has met, segments a word once, when it is new, and lays a
text's ids together by position.  The table is local to a task and bounded, so no word is shuffled.
"""

from __future__ import annotations

import re
from array import array
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offlang.llm.lean import Lean

MARK = "▁"
CHUNK = re.compile(f"[ {MARK}]+[^ {MARK}]*")


def load_model(spark: SparkSession, path: str) -> bytes:
    """The bytes of a vocabulary file (bounded by the vocabulary, not by the data), local or remote."""
    try:
        with open(path.removeprefix("file://"), "rb") as f:
            return f.read()
    except OSError:
        return bytes(spark.read.format("binaryFile").load(path).select("content").first()[0])


class WordTable:
    """Encodes whole texts exactly as the library does, word by distinct word.

    ``limit`` bounds the table: when it is full it starts anew, which costs time and changes nothing else.
    """

    def __init__(self, model: bytes, limit: int = 150_000):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.limit, self.words = limit, {}
        pieces = [self.sp.id_to_piece(i) for i in range(self.sp.get_piece_size())]
        self.separable = not any(re.search(f"[^{MARK}]{MARK}", x) for x in pieces) and "".join(self.sp.encode("  a ", out_type=str)) == f"{MARK * 3}a{MARK}"
        self.mark = self.sp.piece_to_id(MARK)

    def packed(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as 32-bit integers side by side."""
        if not self.separable:  # a vocabulary whose pieces cross markers, or that squeezes white space
            return [array("i", self.sp.encode(t)).tobytes() for t in texts]
        parts = [CHUNK.findall(" " + t) if t else () for t in texts]
        met = set(chain.from_iterable(parts))
        table = self.words
        new = list(met.difference(table))
        if len(table) + len(new) > self.limit:
            table.clear()
            new = list(met)
        # The library puts a marker before what it is given: the word goes in without its first one.
        for x, ids in zip(new, self.sp.encode([x[1:] for x in new], num_threads=1), strict=True):
            table[x] = array("i", ids if len(x) > 1 else [self.mark]).tobytes()
        return [b"".join(map(table.__getitem__, p)) for p in parts]

    def encode(self, text: str) -> list[int]:
        return array("i", self.packed([text])[0]).tolist()


class _Encode:
    def __init__(self, model: bytes, eos: bool, decode: bool):
        self.model, self.eos, self.decode = model, eos, decode

    def __call__(self, batches):
        table = WordTable(self.model)
        tail = array("i", [table.sp.eos_id()] if self.eos else []).tobytes()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids = [x + tail for x in table.packed([x or "" for x in part.column(part.num_columns - 1).to_pylist()])]
                ends = np.cumsum([0, *map(len, ids)]) // 4
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(ids), np.int32)))
                names, columns = [*part.schema.names[:-1], "ids"], [*part.columns[:-1], lists]
                if self.decode:
                    names, columns = [*names, "decoded"], [*columns, decoded(table.sp, lists)]
                yield pa.RecordBatch.from_arrays(columns, names)


def decoded(sp, lists) -> pa.Array:
    """The library's decode(ids) of each list."""
    flat, ends = np.asarray(lists.values), np.asarray(lists.offsets)
    return pa.array([sp.decode(flat[a:b].tolist()) if b > a else "" for a, b in zip(ends[:-1], ends[1:], strict=True)], pa.string())


class _Decode:
    def __init__(self, model: bytes):
        self.model = model

    def __call__(self, batches):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=self.model)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = decoded(sp, part.column(part.schema.get_field_index("ids")))
                yield pa.RecordBatch.from_arrays([*part.columns, texts], [*part.schema.names, "decoded"])


def encode_documents(docs: DataFrame, model: bytes, *, key: str = "doc_id", text: str = "text", eos: bool = True, decode: bool = False) -> DataFrame:
    """``(key, ids)`` of each row's whole text; null and empty texts have the end id alone.

    ``decode`` adds ``decoded``, the text that the ids give back, in the same pass.

    One row for each row of ``docs``, repeated and null keys included; other columns are left out, so
    none of them can clash.
    """
    rows = docs.select(F.col(key), F.col(text).cast("string").alias("__text"))
    kind = rows.schema[0].dataType.simpleString()
    return rows.mapInArrow(Lean(_Encode(model, eos, decode)), f"`{key}` {kind}, ids array<int>" + ", decoded string" * decode)


def decode_documents(encoded: DataFrame, model: bytes) -> DataFrame:
    """Adds ``decoded`` to a table with a column ``ids``; null ids decode to the empty text."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in encoded.schema) + ", decoded string"
    return encoded.mapInArrow(Lean(_Decode(model)), schema)
