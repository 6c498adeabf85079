"""Media columns: Ogg containers written to and read from a binary column.

A text's bytes are kept as unsigned 8-bit PCM in a logical stream of raw-PCM packets, beside a
second logical stream of index packets, so that every stored container is multiplexed. Reading
does what any Ogg demuxer must: find the capture pattern, verify the page checksum, split the page
into segments by its lacing values, join segments over page borders into packets, sort pages into
logical streams by serial number, and turn granule positions into time stamps.

Checksum: Ogg's CRC-32 runs over the same polynomial as zlib's with the bits in the opposite order,
starts at 0 and is not inverted. Bytes and result bit-reversed, zlib's routine computes it at the
speed of C.

Defined cases: a null text counts as empty; the payload is zero-padded to a positive multiple of
64 bytes; equal texts give equal containers (the serial numbers come from the payload). A container
with a damaged page yields the packets of its intact pages and counts the damaged ones; bytes that
are no container yield no stream. Repeated rows give repeated results, an empty table none; extra
columns of the input are not looked at.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import RowBuffer
from subspace.runtime import ship

# Fixed values of the container format: capture pattern, header flags, page header layout.
CAPTURE = b"OggS"
CONTINUED, FIRST, LAST = 1, 2, 4
HEADER = struct.Struct("<4sBBqIIIB")
MAX_SEGMENTS, SEGMENT = 255, 255
# Fixed values of the raw-PCM mapping: identification, version 0.0, unsigned 8-bit samples.
PCM_HEAD = struct.Struct(">8sHHIIBBHI")
PCM_MAGIC, PCM_U8 = b"PCM     ", 1

ALIGN = 64
RATE = 8000
FRAME = 4096  # samples of a data packet
_REVERSED = bytes(int(f"{x:08b}"[::-1], 2) for x in range(256))


def ogg_crc(data: bytes) -> int:
    raw = zlib.crc32(data.translate(_REVERSED), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(raw.to_bytes(4, "little").translate(_REVERSED), "big")


def lacing(length: int) -> bytes:
    """Segment sizes of one packet: full segments and one shorter, which may be empty."""
    return b"\xff" * (length // SEGMENT) + bytes([length % SEGMENT])


class StreamWriter:
    """Pages of one logical stream. Packets are given with the granule position at their end."""

    def __init__(self, serial: int):
        self.serial, self.sequence = serial, 0
        self.sizes, self.body = bytearray(), bytearray()
        self.granule, self.continued = -1, False

    def page(self, flags: int = 0) -> bytes:
        flags |= CONTINUED if self.continued else 0
        head = HEADER.pack(CAPTURE, 0, flags, self.granule, self.serial, self.sequence, 0, len(self.sizes))
        page = bytearray(head + bytes(self.sizes) + self.body)
        page[22:26] = ogg_crc(bytes(page)).to_bytes(4, "little")
        self.sequence += 1
        self.continued = bool(self.sizes) and self.sizes[-1] == SEGMENT
        self.sizes, self.body, self.granule = bytearray(), bytearray(), -1
        return bytes(page)

    def packet(self, data: bytes, granule: int) -> Iterator[bytes]:
        """Add a packet; yields the pages that became full."""
        sizes, at = lacing(len(data)), 0
        while sizes:
            room = MAX_SEGMENTS - len(self.sizes)
            part, sizes = sizes[:room], sizes[room:]
            taken = sum(part)
            self.sizes += part
            self.body += data[at : at + taken]
            at += taken
            if not sizes:
                self.granule = granule
            if len(self.sizes) == MAX_SEGMENTS and sizes:
                yield self.page()
        if len(self.sizes) == MAX_SEGMENTS:
            yield self.page()


def write_container(payload: bytes, n_bytes: int) -> bytes:
    """One PCM stream and one index stream, pages interleaved, both opened before any data page."""
    base = zlib.crc32(payload)
    sound, index = StreamWriter(base), StreamWriter(base ^ 0x5A5A5A5A)
    out: list[bytes] = []
    out += sound.packet(PCM_HEAD.pack(PCM_MAGIC, 0, 0, PCM_U8, RATE, 8, 1, FRAME, 0), 0)
    out.append(sound.page(FIRST))
    out += index.packet(b"index\0" + struct.pack("<QQ", n_bytes, len(payload)), 0)
    out.append(index.page(FIRST))
    for at in range(0, len(payload), FRAME):
        frame = payload[at : at + FRAME]
        end = at + len(frame)
        out += sound.packet(frame, end)
        out += index.packet(struct.pack("<QII", at, len(frame), zlib.crc32(frame)), end)
    out.append(index.page(LAST))
    out.append(sound.page(LAST))
    return b"".join(out)


@dataclass
class LogicalStream:
    serial: int
    packets: list[bytes] = field(default_factory=list)
    granules: list[int] = field(default_factory=list)  # -1 where a packet isn't the last on its page
    pages: int = 0
    gaps: int = 0
    open: list[bytes] = field(default_factory=list)
    expected: int | None = None
    ended: bool = False

    def timestamps_us(self, rate: int) -> list[int | None]:
        """Time of the end of each packet; only those that close a page carry a granule position."""
        return [None if g < 0 else g * 1_000_000 // rate for g in self.granules]


def read_container(data: bytes) -> tuple[dict[int, LogicalStream], int]:
    """Logical streams by serial number in order of appearance, and the number of damaged pages."""
    streams: dict[int, LogicalStream] = {}
    at, damaged = 0, 0
    while (at := data.find(CAPTURE, at)) >= 0:
        if at + HEADER.size > len(data):
            damaged += 1
            break
        _, version, flags, granule, serial, sequence, crc, count = HEADER.unpack_from(data, at)
        start = at + HEADER.size
        sizes = data[start : start + count]
        end = start + count + sum(sizes)
        page = data[at:end]
        if version or len(sizes) < count or end > len(data) or crc != ogg_crc(page[:22] + bytes(4) + page[26:]):
            damaged += 1
            at += len(CAPTURE)  # look for the next page inside: the length can't be trusted
            continue
        stream = streams.setdefault(serial, LogicalStream(serial))
        _join(stream, flags, granule, sequence, sizes, data, start + count)
        at = end
    return streams, damaged


def _join(stream: LogicalStream, flags: int, granule: int, sequence: int, sizes: bytes, data: bytes, at: int) -> None:
    """Add a page's segments to the packets of its stream."""
    lost = stream.expected is not None and sequence != stream.expected
    stream.gaps += lost
    stream.expected = (sequence + 1) & 0xFFFFFFFF
    stream.pages += 1
    if lost or not flags & CONTINUED:
        stream.open = []
    # after a gap the rest of a continued packet is useless
    skip = bool(flags & CONTINUED) and (lost or not stream.open)
    start = at
    done = len(stream.packets)
    for size in sizes:
        at += size
        if size < SEGMENT:
            if not skip:
                stream.packets.append(b"".join([*stream.open, data[start:at]]))
                stream.granules.append(-1)
            stream.open, skip, start = [], False, at
    if at > start or (sizes and sizes[-1] == SEGMENT):
        if not skip:
            stream.open.append(data[start:at])
    if len(stream.packets) > done:
        stream.granules[-1] = granule
    stream.ended |= bool(flags & LAST)


def payload_of(streams: dict[int, LogicalStream]) -> tuple[bytes, LogicalStream | None, int, dict]:
    """Samples of the PCM stream, that stream, its rate and the fields of the index stream."""
    sound, rate, about = None, RATE, {}
    for stream in streams.values():
        head = stream.packets[0] if stream.packets else b""
        if head.startswith(PCM_MAGIC) and len(head) >= PCM_HEAD.size and sound is None:
            sound, rate = stream, PCM_HEAD.unpack_from(head)[4] or RATE
        elif head.startswith(b"index\0") and len(head) == 22:
            n, padded = struct.unpack_from("<QQ", head, 6)
            marks = [struct.unpack("<QII", p) for p in stream.packets[1:] if len(p) == 16]
            about = {"n_bytes": n, "payload_bytes": padded, "marks": marks}
    return (b"".join(sound.packets[1:]) if sound else b""), sound, rate, about


def features(samples: bytes, sound: LogicalStream | None, rate: int, about: dict, n_streams: int, damaged: int) -> str:
    """Facts of the stream in one text: structure, time and the level of the 8-bit samples."""
    good = sum(zlib.crc32(samples[at : at + n]) == crc for at, n, crc in about.get("marks", []))
    times = [t for t in (sound.timestamps_us(rate) if sound else []) if t is not None]
    pages, packets = (sound.pages, len(sound.packets)) if sound else (0, 0)
    return (
        f"streams={n_streams};pages={pages};packets={packets};damaged={damaged};frames_ok={good}/{len(about.get('marks', []))};"
        f"duration_us={times[-1] if times else 0};stamps={len(times)};peak={max(samples, default=0)};floor={min(samples, default=0)}"
    )


MEDIA = pa.schema([("doc_id", pa.int64()), ("media", pa.binary())])
FACTS = pa.schema(
    [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]
)


def encode_texts(docs: DataFrame) -> DataFrame:
    """``doc_id, media``: one container for each row of ``doc_id, text``."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(MEDIA)
        for batch in batches:
            for key, raw in zip(batch.column(0), batch.column(1), strict=True):
                data = raw.as_py() or b""
                payload = data + bytes(-len(data) % ALIGN if data else ALIGN)
                media = write_container(payload, len(data))
                out.add((key.as_py(), media), len(media))
                if out.full:
                    yield out.take()
        if out.bytes:
            yield out.take()

    return docs.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id long, media binary")


def describe_media(media: DataFrame) -> DataFrame:
    """Read the containers of ``doc_id, media`` back and describe what they hold."""
    ship(media.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(FACTS)
        for batch in batches:
            for key, raw in zip(batch.column(0), batch.column(1), strict=True):
                data = raw.as_py() or b""
                streams, damaged = read_container(data)
                samples, sound, rate, about = payload_of(streams)
                fact = features(samples, sound, rate, about, len(streams), damaged)
                row = (key.as_py(), about.get("n_bytes"), len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-ALIGN:]), len(data), hashlib.sha256(data).hexdigest(), fact)
                out.add(row, 512)
                if out.full:
                    yield out.take()
        if out.bytes:
            yield out.take()

    ddl = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return media.select("doc_id", "media").mapInArrow(run, ddl)


def packets_of(media: DataFrame) -> DataFrame:
    """One row for each packet: ``doc_id, serial, packet, granule, time_us, bytes``. ``time_us`` is null
    for packets that don't close a page, and for streams without a known rate."""
    ship(media.sparkSession)
    schema = pa.schema([("doc_id", pa.int64()), ("serial", pa.int64()), ("packet", pa.int32()), ("granule", pa.int64()), ("time_us", pa.int64()), ("bytes", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = RowBuffer(schema)
        for batch in batches:
            for key, raw in zip(batch.column(0), batch.column(1), strict=True):
                streams, _ = read_container(raw.as_py() or b"")
                rate = payload_of(streams)[2]
                for stream in streams.values():
                    for at, (packet, granule, time) in enumerate(zip(stream.packets, stream.granules, stream.timestamps_us(rate), strict=True)):
                        out.add((key.as_py(), stream.serial, at, granule if granule >= 0 else None, time, packet), len(packet) + 64)
                        if out.full:
                            yield out.take()
        if out.bytes:
            yield out.take()

    return media.select("doc_id", "media").mapInArrow(run, "doc_id long, serial long, packet int, granule long, time_us long, bytes binary")


def op1_ogg_media(spark, sf_dir: str) -> DataFrame:
    """Every text of ``documents`` stored as Ogg, read back and described."""
    return describe_media(encode_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
