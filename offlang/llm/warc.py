"""WARC archives with records compressed one by one under a dictionary that the archive carries.

An archive is a Zstandard stream: a skippable frame holds the dictionary, then every record is a frame
of its own, so a record can be read by its offset alone.  Archives are written by Spark's own text
writer - one row is one whole archive, and the line separator is an empty skippable frame, which every
Zstandard reader passes over.  So writing uses Spark's commit protocol on any file system, and a lost
executor leaves no half archive behind.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offlang.storage import shared_dir, spill

# Fixed values of the formats: Zstandard's frame magics, and the magic the WARC/1.1 Zstandard profile
# gives to the dictionary's skippable frame.
ZSTD_MAGIC = 0xFD2FB528
DICTIONARY_MAGIC = 0x184D2A5D
EMPTY_FRAME = "P*M\x18\x00\x00\x00\x00"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

RECORD_SCHEMA = "page_id long, target_uri string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def train_dictionary(pages: DataFrame, payload: str = "html", *, size: int = 64 << 10, samples: int = 400, sample_bytes: int = 16 << 10) -> bytes:
    """A Zstandard dictionary from a fixed-size, hash-ranked sample of the records to archive.

    The sample is ``samples`` records wherever they lie, of each at most ``sample_bytes`` (it only tunes
    compression; every record is archived whole).  Too few or too small records give b"": no dictionary.
    """
    rank = F.xxhash64(payload)
    seen = pages.where(F.octet_length(F.col(payload)) > 0)
    # Ranks first: only they come from every task, the texts from the chosen rows alone.
    last = seen.select(rank.alias("h")).orderBy("h").limit(samples).agg(F.max("h").alias("h")).first()["h"]
    if last is None:
        return b""
    text = F.substring(F.col(payload), 1, sample_bytes)
    rows = seen.where(rank <= last).select(rank.alias("h"), text.alias("t")).groupBy("h").agg(F.min("t").alias("t")).orderBy("h").collect()
    parts = [r["t"].encode() for r in rows]
    if sum(map(len, parts)) < 20 * 1024:
        return b""
    try:
        return zstandard.train_dictionary(size, parts).as_bytes()
    except zstandard.ZstdError:
        return b""


def _field(value: str) -> str:
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", value)


def _identifier(page_id) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def make_record(page_id, url, payload: bytes, digest: str, keeper, date: str) -> bytes:
    """One WARC/1.1 record: a response, or a revisit without payload if ``keeper`` is given."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if keeper is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if keeper is None else 'revisit'}", f"WARC-Record-ID: {_identifier(page_id)}", f"WARC-Date: {date}"]
    if page_id is not None:
        head.append(f"Page-ID: {page_id}")
    if url is not None:
        head.append(f"WARC-Target-URI: {_field(url)}")
    head.append(f"WARC-Payload-Digest: sha1:{digest}")
    if keeper is not None:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {_identifier(keeper)}", f"Refers-To-Page-ID: {keeper}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def read_record(record: bytes) -> dict:
    """Header fields (lower-cased names) and block of one record."""
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    length = int(fields["content-length"])
    if not lines[0].startswith("WARC/") or rest[length : length + 4] != b"\r\n\r\n":
        raise ValueError("broken WARC record")
    return fields | {"block": rest[:length]}


def frames(data: bytes) -> Iterator[tuple[int, memoryview]]:
    """(magic, bytes) of each frame of a Zstandard stream; skippable frames give their content."""
    view, at = memoryview(data), 0
    while at < len(view):
        magic, size = struct.unpack_from("<II", view, at) if at + 8 <= len(view) else (0, 0)
        if 0x184D2A50 <= magic <= 0x184D2A5F:
            yield magic, view[at + 8 : at + 8 + size]
            at += 8 + size
            continue
        if magic != ZSTD_MAGIC:
            raise ValueError(f"no Zstandard frame at byte {at}")
        end = at + zstandard.frame_header_size(view[at : at + 18])
        last = False
        while not last:
            block = int.from_bytes(view[end : end + 3], "little")
            last, kind, size = bool(block & 1), block >> 1 & 3, block >> 3
            end += 3 + (1 if kind == 1 else size)
        end += 4 * zstandard.get_frame_parameters(view[at : at + 18]).has_checksum
        yield magic, view[at:end]
        at = end


def read_archive(data: bytes) -> Iterator[dict]:
    """The records of one archive."""
    plain = zstandard.ZstdDecompressor()
    reader = plain
    for magic, part in frames(data):
        if magic == DICTIONARY_MAGIC:
            words = bytes(part)
            if words[:4] == ZSTD_MAGIC.to_bytes(4, "little"):
                words = plain.decompress(words)
            reader = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(words))
        elif magic == ZSTD_MAGIC:
            yield read_record(reader.decompress(part))


class ArchiveWriter:
    """Batches of ``(page_id, url, html, digest, keeper)`` -> one binary row for each whole archive."""

    def __init__(self, dictionary: bytes, archive_bytes: int, level: int, date: str):
        self.dictionary, self.archive_bytes, self.level, self.date = dictionary, archive_bytes, level, date

    def start(self, squeeze) -> bytearray:
        out = bytearray()
        if self.dictionary:
            out += struct.pack("<II", DICTIONARY_MAGIC, len(self.dictionary)) + self.dictionary
        info = b"software: offlang\r\nformat: WARC File Format 1.1\r\n"
        head = f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: {_identifier('info')}\r\nWARC-Date: {self.date}\r\nContent-Type: application/warc-fields\r\nContent-Length: {len(info)}\r\n\r\n"
        return out + squeeze.compress(head.encode() + info + b"\r\n\r\n")

    def __call__(self, batches):
        words = zstandard.ZstdCompressionDict(self.dictionary) if self.dictionary else None
        squeeze = zstandard.ZstdCompressor(level=self.level, dict_data=words, write_checksum=True)
        out = None
        for batch in batches:
            for row in zip(*(batch.column(i) for i in range(5)), strict=True):
                page_id, url, html, digest, keeper = (x.as_py() for x in row)
                out = self.start(squeeze) if out is None else out
                digest = base64.b32encode(bytes.fromhex(digest)).decode()
                out += squeeze.compress(make_record(page_id, url, (html or "").encode(), digest, keeper, self.date))
                if len(out) >= self.archive_bytes:
                    yield pa.RecordBatch.from_pydict({"archive": [bytes(out)]})
                    out = None
        if out is not None:
            yield pa.RecordBatch.from_pydict({"archive": [bytes(out)]})


def plan_records(pages: DataFrame, folder: str, *, min_bytes: int = 0) -> DataFrame:
    """Adds to each page its payload digest (hexadecimal) and, for a revisit, the page whose response it repeats."""
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    rows = pages.select("page_id", "url", "html", F.sha1(html).alias("digest"), F.octet_length(html).alias("bytes"))
    met = rows.where(F.col("bytes") >= min_bytes).groupBy("digest").agg(F.count("*").alias("n"), F.max("page_id").alias("last"))
    repeated = spill(met.where("n > 1").select(F.col("digest").alias("met"), "last"), folder)
    found = rows.join(repeated, F.col("digest") == F.col("met"), "left")
    keeper = F.when(F.col("last").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("last")), F.col("last"))
    return found.select("page_id", "url", "html", "digest", keeper.alias("keeper"))


def write_archives(pages: DataFrame, path: str, *, min_bytes: int = 0, archive_bytes: int = 16 << 20, level: int = 3, date: str = "2024-01-01T00:00:00Z", dictionary: bytes | None = None) -> None:
    """Archive every row of ``pages(page_id, url, html)`` below ``path``.

    Of rows with equal payloads of at least ``min_bytes`` bytes, that with the largest page_id becomes the
    response and the others revisit it; repeated rows with that id are all responses, as are rows without
    any id to refer to.  Null html is an empty payload, a null url leaves its field out, white space and
    control characters of a url are percent-encoded.  No rows, no archives.  Other columns are ignored.
    Archives are closed at ``archive_bytes``, so neither writer nor reader holds more than one and a record.
    """
    spark = pages.sparkSession
    words = train_dictionary(pages) if dictionary is None else dictionary
    planned = plan_records(pages, shared_dir(spark, "warc-plan"), min_bytes=min_bytes)
    made = planned.mapInArrow(ArchiveWriter(words, archive_bytes, level, date), "archive binary")
    made.select(F.col("archive").cast("string").alias("value")).write.option("lineSep", EMPTY_FRAME).option("maxRecordsPerFile", 1).text(path)


def _records(batches):
    names = [x.split()[0] for x in RECORD_SCHEMA.split(", ")]
    types = pa.schema([("page_id", pa.int64()), ("target_uri", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])
    for batch in batches:
        for archive in batch.column(0):
            rows, held = [], 0
            for x in read_archive(archive.as_buffer()):
                if x["warc-type"] not in ("response", "revisit"):
                    continue
                http, _, body = x["block"].partition(b"\r\n\r\n")
                size = int(re.search(rb"Content-Length: (\d+)", http)[1])
                digest = x["warc-payload-digest"].removeprefix("sha1:")
                if x["warc-type"] == "response" and (len(body) != size or base64.b32encode(hashlib.sha1(body).digest()).decode() != digest):
                    raise ValueError(f"payload of page {x.get('page-id')} doesn't match its digest")
                back = x.get("refers-to-page-id")
                rows.append((int(x["page-id"]) if "page-id" in x else None, x.get("warc-target-uri"), size, digest, x["warc-type"], int(back) if back else None, body if x["warc-type"] == "response" else None))
                held += len(body)
                if held > 8 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types.types, strict=True)], names)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types.types, strict=True)], names)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """The page records of every archive below ``path``; payloads are held against their digests."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    return files.select("content").mapInArrow(_records, RECORD_SCHEMA)
