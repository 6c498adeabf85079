"""WARC archives compressed with Zstandard: one frame for each record, the dictionary in front.

Writing: records of a partition are gathered into archives of bounded size. An archive starts with
a skippable frame that holds the dictionary its records are compressed with (trained on the first
payloads of the partition; without enough of them an archive has no dictionary), then one frame for
each record. Reading: the leading skippable frame is taken as dictionary (plain or itself
compressed), frame borders are found by walking block headers, each frame is decoded by itself, and
each record is validated: version line, the named fields that a record must have, the block length,
the closing blank lines, the payload digest, and that frame and record end together. A record that
fails comes out as a row with ``error`` set; the others of its archive are still read. A dictionary that can't be
used gives such a row too, and so do the frames that need it.

Payloads that occur more than once are written once: the record of the largest ``page_id`` is a
response, the others are revisits that name it and keep the payload's length and digest in their
headers.

Defined cases: a null payload counts as empty. Null ``page_id``: such a row is a response if no
other row of its payload has an id, else a revisit; several rows of the same largest id are all
responses. A null URL is written as an empty target. An empty table gives no archive. Extra columns
of the input are not looked at.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import RowBuffer
from subspace.runtime import ship, stage

# Fixed values of the formats: skippable frame of a dictionary, frame magic, record version.
SKIPPABLE, FRAME = 0x184D2A5D, 0xFD2FB528
VERSION = b"WARC/1.1"
REVISIT_PROFILE = b"http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NEEDED = (b"warc-type", b"warc-record-id", b"warc-date", b"content-length")

ARCHIVE_BYTES = 4 << 20
DICT_BYTES = 16 << 10
SAMPLE_BYTES, SAMPLES = 1 << 20, 64
WRITTEN_AT = b"2024-01-01T00:00:00Z"


def digest_of(payload: bytes) -> bytes:
    return base64.b32encode(hashlib.sha1(payload).digest())


def record_id(page_id: int | None, digest: bytes) -> bytes:
    """Stable id, so that a revisit can name a record of another archive."""
    return b"<urn:uuid:%s>" % str(uuid.uuid5(uuid.NAMESPACE_URL, f"{page_id}:{digest.decode()}")).encode()


def build_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    digest = digest_of(payload)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    target = "".join((url or "").splitlines()).encode("utf-8", "surrogatepass")
    fields = [
        (b"WARC-Type", b"response" if refers_to is None else b"revisit"),
        (b"WARC-Record-ID", record_id(page_id, digest)),
        (b"WARC-Date", WRITTEN_AT),
        (b"WARC-Target-URI", target),
        (b"WARC-Payload-Digest", b"sha1:" + digest),
        (b"Content-Type", b"application/http; msgtype=response"),
        (b"X-Page-ID", b"" if page_id is None else b"%d" % page_id),
    ]
    block = http + payload
    if refers_to is not None:
        block = http
        fields += [(b"WARC-Profile", REVISIT_PROFILE), (b"WARC-Refers-To", record_id(refers_to, digest)), (b"X-Refers-To-Page", b"%d" % refers_to)]
    fields.append((b"Content-Length", b"%d" % len(block)))
    head = b"".join(b"%s: %s\r\n" % f for f in fields)
    return VERSION + b"\r\n" + head + b"\r\n" + block + b"\r\n\r\n"


class ArchiveWriter:
    """Frames of one archive; the dictionary is trained once and used for all archives of a task."""

    def __init__(self, samples: list[bytes], level: int = 3):
        self.dictionary = None
        if len(samples) >= 8:
            try:
                self.dictionary = zstandard.train_dictionary(DICT_BYTES, samples)
            except zstandard.ZstdError:  # too little or too uniform: go without
                pass
        self.compressor = zstandard.ZstdCompressor(level=level, dict_data=self.dictionary, write_checksum=True)
        self.start()

    def start(self) -> None:
        raw = self.dictionary.as_bytes() if self.dictionary else b""
        self.parts = [struct.pack("<II", SKIPPABLE, len(raw)) + raw] if raw else []
        self.size = sum(map(len, self.parts))
        self.records = 0

    def add(self, record: bytes) -> None:
        self.parts.append(self.compressor.compress(record))
        self.size += len(self.parts[-1])
        self.records += 1

    def take(self) -> bytes:
        data = b"".join(self.parts)
        self.start()
        return data


def frame_end(data: memoryview, at: int) -> int:
    """End of the frame that starts at ``at``, by its header and block headers alone."""
    flags = data[at + 4]
    single = bool(flags & 0x20)
    header = 5 + (not single) + (0, 1, 2, 4)[flags & 3] + ((1 if single else 0), 2, 4, 8)[flags >> 6]
    at += header
    while True:
        block = int.from_bytes(data[at : at + 3], "little")
        if at + 3 > len(data):
            raise ValueError("block header cut off")
        at += 3 + (1 if (block >> 1) & 3 == 1 else block >> 3)
        if block & 1:
            return at + 4 * bool(flags & 4)


def open_dictionary(raw: bytes) -> zstandard.ZstdCompressionDict:
    """A dictionary from the content of its skippable frame, plain or compressed, with or without a declared size."""
    if raw[:4] == struct.pack("<I", FRAME):
        reader = zstandard.ZstdDecompressor().decompressobj()
        raw = reader.decompress(raw)
        if not reader.eof:
            raise zstandard.ZstdError("its frame is cut off")
    dictionary = zstandard.ZstdCompressionDict(raw)
    zstandard.ZstdDecompressor(dict_data=dictionary).decompressobj().decompress(b"")  # an unusable one is refused here
    return dictionary


def read_frames(archive: bytes) -> Iterator[bytes | ValueError]:
    """The decoded frames in order; an error in place of a frame that can't be decoded."""
    data, at, dictionary = memoryview(archive), 0, None
    if len(data) >= 8 and struct.unpack_from("<I", data)[0] == SKIPPABLE:
        size = struct.unpack_from("<I", data, 4)[0]
        raw = bytes(data[8 : 8 + size])
        at = 8 + size
        if at > len(data):
            yield ValueError("dictionary cut off")
            return
        try:
            dictionary = open_dictionary(raw)
        except zstandard.ZstdError as e:
            yield ValueError(f"dictionary unreadable: {e}")
    reader = zstandard.ZstdDecompressor(dict_data=dictionary)
    while at < len(data):
        try:
            magic = struct.unpack_from("<I", data, at)[0]
            if 0x184D2A50 <= magic <= 0x184D2A5F:
                at += 8 + struct.unpack_from("<I", data, at + 4)[0]
                continue
            if magic != FRAME:
                raise ValueError("no frame where one should start")
            end = frame_end(data, at)
            if end > len(data):
                raise ValueError("frame cut off")
        except (ValueError, IndexError, struct.error) as e:
            yield ValueError(f"archive unreadable from byte {at}: {e}")
            return
        try:
            yield reader.decompress(data[at:end]) if zstandard.frame_content_size(data[at:end]) >= 0 else reader.decompressobj().decompress(data[at:end])
        except zstandard.ZstdError as e:
            yield ValueError(f"frame at byte {at}: {e}")
        at = end


def parse_record(raw: bytes) -> dict:
    """Fields (lower-case names), block and payload of one record; raises ValueError if it's not valid."""
    head, mark, rest = raw.partition(b"\r\n\r\n")
    lines = head.split(b"\r\n")
    if not mark or not lines[0].startswith(b"WARC/1."):
        raise ValueError("no version line")
    fields: dict[bytes, bytes] = {}
    for line in lines[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            raise ValueError("header line without a colon")
        fields[name.strip().lower()] = value.strip()
    if missing := [n for n in NEEDED if n not in fields]:
        raise ValueError(f"missing {missing[0].decode()}")
    if not fields[b"content-length"].isdigit():
        raise ValueError("content-length is no number")
    length = int(fields[b"content-length"])
    if rest[length:] != b"\r\n\r\n":
        raise ValueError("block length or record end is wrong")
    block = rest[:length]
    http, mark, payload = block.partition(b"\r\n\r\n")
    kind = fields[b"warc-type"]
    declared = fields.get(b"warc-payload-digest", b"").removeprefix(b"sha1:")
    said = next((v for n, _, v in (x.partition(b":") for x in http.split(b"\r\n")[1:]) if n.strip().lower() == b"content-length"), b"").strip()
    if kind == b"response":
        if not mark or (said and int(said) != len(payload)):
            raise ValueError("payload length differs from its header")
        if declared and digest_of(payload) != declared:
            raise ValueError("payload digest differs")
    return {"type": kind.decode(), "fields": fields, "payload": payload, "length": int(said or len(payload)), "digest": (declared or digest_of(payload)).decode()}


ARCHIVES = pa.schema([("records", pa.int64()), ("content", pa.binary())])
RECORDS = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("error", pa.string())])
RECORDS_DDL = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, error string"


def with_revisits(pages: DataFrame) -> DataFrame:
    """``page_id, url, payload, refers_to``. Digests that occur once never leave the aggregation, and
    payloads don't take part in it. Repeated ones are kept as a table first: beside an aggregation over the same
    key, adaptive execution could not split the rows of a payload that a third of all pages have."""
    rows = pages.select("page_id", "url", F.coalesce(F.col("html").cast("binary"), F.lit(b"")).alias("payload"))
    rows = rows.withColumn("digest", F.unhex(F.sha1("payload")))
    repeated = rows.groupBy("digest").agg(F.count("*").alias("copies"), F.max("page_id").alias("first_id")).where("copies > 1").select("digest", "first_id")
    repeated = stage(repeated, "repeated-payloads")
    joined = rows.join(repeated.hint("merge"), "digest", "left")
    points = F.when(~F.col("page_id").eqNullSafe(F.col("first_id")), F.col("first_id"))
    return joined.select("page_id", "url", "payload", points.alias("refers_to"))


def write_archives(rows: DataFrame) -> DataFrame:
    """``records, content``: archives of about ``ARCHIVE_BYTES`` from ``page_id, url, payload, refers_to``."""
    ship(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = None
        for batch in batches:
            columns = {f.name: batch.column(i) for i, f in enumerate(batch.schema)}
            if writer is None and batch.num_rows:
                writer = ArchiveWriter(_samples(columns["payload"]))
            for at in range(batch.num_rows):
                page_id, url, payload, refers_to = (columns[c][at].as_py() for c in ("page_id", "url", "payload", "refers_to"))
                writer.add(build_record(page_id, url, payload or b"", refers_to))
                if writer.size >= ARCHIVE_BYTES:
                    count = writer.records
                    yield pa.RecordBatch.from_arrays([pa.array([count], pa.int64()), pa.array([writer.take()], pa.binary())], schema=ARCHIVES)
        if writer is not None and writer.records:
            count = writer.records
            yield pa.RecordBatch.from_arrays([pa.array([count], pa.int64()), pa.array([writer.take()], pa.binary())], schema=ARCHIVES)

    return rows.select("page_id", "url", "payload", "refers_to").mapInArrow(run, "records long, content binary")


def _samples(payloads: pa.Array) -> list[bytes]:
    """First payloads for the dictionary: SAMPLES of them and SAMPLE_BYTES at most."""
    found, size = [], 0
    for value in payloads[:SAMPLES]:
        data = (value.as_py() or b"")[: SAMPLE_BYTES // SAMPLES]
        if data:
            found.append(data)
            size += len(data)
    return found


def read_archives(archives: DataFrame, column: str = "content") -> DataFrame:
    """One row for each record of the archives in a binary column (of a table, or of ``binaryFile``)."""
    ship(archives.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(RECORDS)
        for batch in batches:
            for content in batch.column(0):
                for raw in read_frames(content.as_py() or b""):
                    out.add(_row(raw), 256)
                    if out.full:
                        yield out.take()
        if out.bytes:
            yield out.take()

    return archives.select(column).mapInArrow(run, RECORDS_DDL)


def _row(raw: bytes | ValueError) -> tuple:
    try:
        if isinstance(raw, ValueError):
            raise raw
        record = parse_record(raw)
        fields = record["fields"]
        number = lambda name: int(fields[name]) if fields.get(name) else None
        return (number(b"x-page-id"), record["length"], record["digest"], record["type"], number(b"x-refers-to-page"), None)
    except ValueError as e:
        return (None, None, None, None, None, str(e))


def op8_warc_zstd(spark, sf_dir: str) -> DataFrame:
    """Every row of ``pages`` written to archives and read back from them."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return read_archives(write_archives(with_revisits(pages))).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "error")


ORACLE = """
with p as (select page_id, coalesce(html, '') as html from pages),
h as (select page_id, strlen(html) as n, sha1(html) as hex from p),
m as (select hex, max(page_id) as last from h group by hex),
b as (select hex, last, list_transform(range(0, 8), lambda g: ('0x' || substr(hex, g * 5 + 1, 5))::bigint) as g from m),
d as (select hex, last, list_aggregate(list_transform(g, lambda v:
    substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (v >> 15) + 1, 1) || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((v >> 10) & 31) + 1, 1)
    || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((v >> 5) & 31) + 1, 1) || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (v & 31) + 1, 1)), 'string_agg', '') as digest from b)
select page_id, n::bigint as payload_bytes, digest as payload_digest, case when page_id = last then 'response' else 'revisit' end as record_type,
    case when page_id <> last then last end as refers_to, null::varchar as error
from h join d using (hex)
"""
