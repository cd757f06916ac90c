"""WARC archives with Zstandard: one frame per record behind a dictionary frame.

An archive starts with a skippable frame (magic 0x184D2A5D) that holds the compression dictionary, raw or itself a
Zstandard frame. Each record is one frame of its own with its content size in the header. The reader loads the
dictionary, then walks the frames one at a time by their declared blocks, checks version line, header fields, block
length, digests and the closing blank lines, and raises ArchiveError on whatever doesn't hold.

Archives are files in a folder that all executors share; Spark lists and reads them with its binary-file source,
so any store that Spark reads will do. A task writes its archives under names of its own and renames each at the
end; a rerun task writes equal bytes under the same names. An archive holds at most `archive_bytes` of payload (at
least one record), so a task never needs more than one archive in memory.

Defined results: null html is an empty payload, null url an empty target; rows that share page id and payload are
all responses if that id is the largest; a null page id is the smallest; repeated rows give one record each; an
empty table gives no archive and an empty result; only page_id, url and html are read.
"""

from __future__ import annotations

import hashlib
import os
import struct
import uuid
from base64 import b32encode
from collections.abc import Iterator
from urllib.parse import unquote, urlparse

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, table

# Fixed values of the archive format.
DICT_MAGIC = 0x184D2A5D
ZSTD_MAGIC = 0xFD2FB528
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"

REVISIT_BYTES = 1000
ARCHIVE_BYTES = 8 << 20
DICT_BYTES = 32 << 10
DICT_SAMPLE = 400
SALT = 16


class ArchiveError(ValueError):
    """An archive that breaks the format."""


def train_dictionary(samples: list[bytes], size: int = DICT_BYTES) -> bytes:
    """A dictionary from the samples; with too few to train on, none (empty)."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes() if len(samples) >= 8 else b""
    except zstandard.ZstdError:
        return b""


def dictionary_frame(dictionary: bytes) -> bytes:
    packed = zstandard.ZstdCompressor(level=9).compress(dictionary)
    return struct.pack("<II", DICT_MAGIC, len(packed)) + packed


def record_bytes(fields: list[tuple[str, str]], block: bytes) -> bytes:
    head = b"".join(f"{k}: {v}\r\n".encode() for k, v in [*fields, ("Content-Length", str(len(block)))])
    return VERSION + b"\r\n" + head + b"\r\n" + block + b"\r\n\r\n"


def page_record(page_id, url: str, payload: bytes, sha1: str, refers_to) -> bytes:
    """A resource record that holds the page, or a revisit record that names the page it repeats."""
    digest = "sha1:" + b32encode(bytes.fromhex(sha1)).decode()
    clean = "".join(c for c in url or "" if c.isprintable())
    fields = [
        ("WARC-Type", "response" if refers_to is None else "revisit"),
        ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id} {sha1} {clean}')}>"),
        ("WARC-Date", DATE),
        ("WARC-Target-URI", clean),
        ("WARC-Payload-Digest", digest),
        ("X-Page-Id", "" if page_id is None else str(page_id)),
    ]
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    if refers_to is None:
        return record_bytes([*fields, ("Content-Type", "application/http; msgtype=response")], head + payload)
    return record_bytes([*fields, ("WARC-Profile", REVISIT_PROFILE), ("X-Refers-To-Page-Id", str(refers_to)), ("Content-Type", "application/http; msgtype=response")], head)


def archive(records: Iterator[bytes], dictionary: bytes, level: int = 3) -> bytes:
    d = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    c = zstandard.ZstdCompressor(level=level, dict_data=d, write_content_size=True, write_checksum=True)
    out = [dictionary_frame(dictionary)]
    out += [c.compress(r) for r in records]
    return b"".join(out)


def frame_end(data: bytes | memoryview, at: int) -> int:
    """Where the frame that starts at `at` ends, from its header and block headers alone."""
    if at + 5 > len(data) or struct.unpack_from("<I", data, at)[0] != ZSTD_MAGIC:
        raise ArchiveError(f"no frame at byte {at}")
    try:
        head = zstandard.frame_header_size(bytes(data[at : at + 18]))
        checksum = zstandard.get_frame_parameters(bytes(data[at : at + 18])).has_checksum
    except zstandard.ZstdError as e:
        raise ArchiveError(f"bad frame header at byte {at}: {e}") from e
    at += head
    while True:
        if at + 3 > len(data):
            raise ArchiveError("a frame is cut off")
        word = int.from_bytes(data[at : at + 3], "little")
        last, kind, size = word & 1, word >> 1 & 3, word >> 3
        if kind == 3:
            raise ArchiveError(f"reserved block kind at byte {at}")
        at += 3 + (1 if kind == 1 else size)
        if last:
            at += 4 * checksum
            if at > len(data):
                raise ArchiveError("a frame is cut off")
            return at


def load_dictionary(data: bytes) -> tuple[bytes, int]:
    """The dictionary of the leading skippable frame and where the records start."""
    if len(data) < 8:
        raise ArchiveError("no dictionary frame")
    magic, size = struct.unpack_from("<II", data, 0)
    if magic != DICT_MAGIC:
        raise ArchiveError("no dictionary frame")
    if 8 + size > len(data):
        raise ArchiveError("the dictionary is cut off")
    body = data[8 : 8 + size]
    if body[:4] == struct.pack("<I", ZSTD_MAGIC):
        try:
            body = zstandard.ZstdDecompressor().decompress(body)
        except zstandard.ZstdError as e:
            raise ArchiveError(f"bad dictionary: {e}") from e
    return body, 8 + size


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Header fields (names in lower case) and block of one record, all lengths checked."""
    head, found, rest = raw.partition(b"\r\n\r\n")
    if not found:
        raise ArchiveError("a header without end")
    lines = head.split(b"\r\n")
    if lines[0] not in (b"WARC/1.0", b"WARC/1.1"):
        raise ArchiveError(f"bad version line {lines[0][:20]!r}")
    fields = {}
    for line in lines[1:]:
        name, colon, value = line.partition(b":")
        if not colon or not name or name != name.strip():
            raise ArchiveError(f"bad header line {line[:40]!r}")
        if name.lower().decode() in fields:
            raise ArchiveError(f"field {name!r} comes twice")
        fields[name.lower().decode()] = value.strip().decode()
    for name in ("warc-type", "warc-record-id", "warc-date", "content-length"):
        if name not in fields:
            raise ArchiveError(f"no field {name}")
    if not fields["content-length"].isdecimal():
        raise ArchiveError("bad content length")
    n = int(fields["content-length"])
    if len(rest) != n + 4 or rest[n:] != b"\r\n\r\n":
        raise ArchiveError(f"block of {len(rest) - 4} bytes, {n} declared")
    return fields, rest[:n]


def read_archive(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(fields, block) of each record, one frame at a time."""
    dictionary, at = load_dictionary(data)
    d = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)
    while at < len(data):
        end = frame_end(data, at)
        try:
            raw = d.decompress(data[at:end])
        except zstandard.ZstdError as e:
            raise ArchiveError(f"bad frame at byte {at}: {e}") from e
        yield parse_record(raw)
        at = end


def page_row(fields: dict[str, str], block: bytes) -> tuple:
    """page_id, payload bytes, SHA-1, type and referred page of a page record; digest and lengths are checked."""
    head, found, payload = block.partition(b"\r\n\r\n")
    length = next((h.split(b":")[1].strip() for h in head.split(b"\r\n") if h.lower().startswith(b"content-length:")), None)
    if not found or length is None or not head.startswith(b"HTTP/"):
        raise ArchiveError("a block without HTTP header")
    algorithm, _, digest = fields.get("warc-payload-digest", "").partition(":")
    if algorithm != "sha1" or len(digest) != 32:
        raise ArchiveError("no payload digest")
    if fields["warc-type"] == "response":
        if int(length) != len(payload) or b32encode(hashlib.sha1(payload).digest()).decode() != digest:
            raise ArchiveError("a payload that doesn't match its length or digest")
    elif fields["warc-type"] != "revisit" or payload:
        raise ArchiveError(f"unexpected record {fields['warc-type']}")
    from base64 import b32decode

    page, refers = fields.get("x-page-id", ""), fields.get("x-refers-to-page-id", "")
    return int(page) if page else None, int(length), b32decode(digest).hex(), fields["warc-type"], int(refers) if refers else None


def _put(folder: str, name: str, data: bytes) -> None:
    """Writes one file into a shared folder, whole or not at all."""
    url = urlparse(folder)
    if url.scheme in ("", "file"):
        path = unquote(url.path)
        os.makedirs(path, exist_ok=True)
        part = f"{path}/.{name}.{uuid.uuid4().hex}"
        with open(part, "wb") as f:
            f.write(data)
        os.replace(part, f"{path}/{name}")
    else:
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(folder)
        store.create_dir(path, recursive=True)
        with store.open_output_stream(f"{path}/{name}") as f:
            f.write(data)


def marked(pages: DataFrame) -> DataFrame:
    """page_id, url, payload, sha1, refers_to: later copies of large payloads point to the largest page id."""
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.coalesce(F.col("url"), F.lit("")).alias("url"), F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload"))
    base = base.withColumn("sha1", F.sha1("payload")).withColumn("big", F.octet_length("payload") >= REVISIT_BYTES)
    again = base.where("big").groupBy("sha1").agg(F.max("page_id").alias("top"), F.count("*").alias("n")).where("n > 1").drop("n")
    # one payload may fill a third of the table: its rows are salted, and the few digests that repeat are copied
    again = again.select("sha1", "top", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))).alias("salt"))
    base = base.withColumn("salt", F.pmod(F.hash("page_id", "url"), F.lit(SALT)))
    joined = base.join(again, ["sha1", "salt"], "left")
    refers = F.when(F.col("big") & F.col("top").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("top")), F.col("top"))
    return joined.select("page_id", "url", "payload", "sha1", refers.alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES, dict_sample: int = DICT_SAMPLE) -> DataFrame:
    """Archives of all pages in the folder; returns their names and record counts (runs once, at once)."""
    sample = pages.where(F.col("html").isNotNull()).select(F.xxhash64("page_id").alias("h"), F.substring("html", 1, 4096).alias("t"))
    last = sample.select("h").orderBy("h").limit(dict_sample).agg(F.max("h")).first()[0]
    rows = sample.where(F.col("h") <= last).limit(2 * dict_sample).collect() if last is not None else []
    dictionary = train_dictionary([r["t"].encode() for r in sorted(rows)])

    def run(batches):
        from pyspark import TaskContext

        part, n, held, size = TaskContext.get().partitionId(), 0, [], 0

        def flush():
            name = f"pages-{part:05d}-{n:05d}.warc.zst"
            _put(folder, name, archive(iter(held), dictionary))
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([len(held)], pa.int64())], names=["name", "records"])

        for b in batches:
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if held and size + len(row[2]) > archive_bytes:
                    yield flush()
                    n, size = n + 1, 0
                    held.clear()
                held.append(page_record(*row))
                size += len(row[2])
        if held:
            yield flush()

    spark = pages.sparkSession
    ordered = marked(pages).sortWithinPartitions("page_id", "sha1", "url")  # a rerun task writes the same archives
    found = ordered.mapInArrow(run, "name string, records long").collect()  # names only: one per archive
    return spark.createDataFrame(found, "name string, records long")


SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(spark: SparkSession, folder: str) -> DataFrame:
    """One row per page record of the archives in the folder."""

    def run(batches):
        for b in batches:
            for data in b.column(0).to_pylist():
                rows = [page_row(*r) for r in read_archive(data)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(map(list, zip(*rows, strict=True)), SHAPE.types, strict=True)], schema=SHAPE)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.zst").load(folder).select("content")
    return files.mapInArrow(run, SCHEMA)


SHAPE = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])


def op8_warc_zstd(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark).rstrip('/')}/warc_{uuid.uuid4().hex}"
    names = write_archives(table(spark, sf_dir, "pages"), folder)
    if names.isEmpty():
        return spark.createDataFrame([], SCHEMA)
    return read_archives(spark, folder)


ORACLE = {
    "op8_warc_zstd": f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS payload, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
t AS (SELECT payload, max(page_id) AS top FROM p WHERE n >= {REVISIT_BYTES} GROUP BY payload)
SELECT p.page_id, CAST(p.n AS BIGINT) AS payload_bytes, sha1(p.payload) AS payload_digest,
       CASE WHEN t.top IS NULL OR t.top = p.page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN t.top <> p.page_id THEN t.top END AS refers_to
FROM p LEFT JOIN t ON p.n >= {REVISIT_BYTES} AND p.payload = t.payload
"""
}
QUERIES = {"op8_warc_zstd": op8_warc_zstd}
