"""Ogg media columns: texts stored as 8-bit samples in pages of two logical streams, and read back.

Stream one holds a head packet (magic, sample width, rate) and then packets of samples, its granule position counting
samples; stream two holds one comment packet with the unpadded byte count.  Reading verifies every page's checksum and
sequence number, joins packets from lacing values (over page ends too), parts the streams by serial number and
turns granule positions into times.  A broken page raises ValueError; nothing is guessed.

Nulls: a null text is empty and gives 64 zero samples; a null doc_id is kept.  Equal texts give equal bytes.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Fixed values of the container: capture pattern, flags, header fields before the lacing values, most segments.
CAPTURE = b"OggS"
CONTINUED, FIRST, LAST = 1, 2, 4
HEADER = struct.Struct("<4sBBqIIIB")
SEGMENTS, SEGMENT = 255, 255
NO_GRANULE = -1
#: Ours: the head packet, rate, samples to a packet, serial numbers.
HEAD = struct.Struct("<8sBI")
MAGIC = b"U8SAMPLE"
RATE, PACKET, SAMPLES, COMMENT = 8000, 4096, 1, 2
BLOCK = 64

MIRROR = bytes(int(f"{b:08b}"[::-1], 2) for b in range(256))


def checksum(data: bytes) -> int:
    """The container's CRC (0x04c11db7, most significant bit first, from 0): zlib's mirrored CRC over mirrored bytes."""
    state = zlib.crc32(data.translate(MIRROR), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(state.to_bytes(4, "little").translate(MIRROR), "big")


def page(serial: int, number: int, flags: int, granule: int, lacing: bytes, body: bytes) -> bytes:
    head = HEADER.pack(CAPTURE, 0, flags, granule, serial, number, 0, len(lacing)) + lacing
    return head[:22] + struct.pack("<I", checksum(head + body)) + head[26:] + body


class Stream:
    """Writes one logical stream's pages."""

    def __init__(self, serial: int):
        self.serial, self.number, self.lacing, self.body, self.granule, self.open = serial, 0, bytearray(), bytearray(), NO_GRANULE, False

    def flush(self, flags: int = 0) -> bytes:
        flags |= (CONTINUED if self.open else 0) | (FIRST if self.number == 0 else 0)
        out = page(self.serial, self.number, flags, self.granule, bytes(self.lacing), bytes(self.body))
        self.open = bool(self.lacing) and self.lacing[-1] == SEGMENT
        self.number += 1
        self.lacing, self.body, self.granule = bytearray(), bytearray(), NO_GRANULE
        return out

    def put(self, packet: bytes, granule: int) -> bytes:
        """Pages that were filled by this packet."""
        out, at = b"", 0
        for k in range(len(packet) // SEGMENT + 1):
            if len(self.lacing) == SEGMENTS:
                out += self.flush()
            part = packet[at : at + SEGMENT]
            at += len(part)
            self.lacing.append(len(part))
            self.body += part
        self.granule = granule
        return out


def mux(payload: bytes, comment: bytes, rate: int = RATE, packet: int = PACKET) -> bytes:
    """One physical stream: both first pages, then samples with the comment page after the first of them."""
    one, two = Stream(SAMPLES), Stream(COMMENT)
    one.put(HEAD.pack(MAGIC, 8, rate), 0)
    two.put(b"U8COMMENT", 0)
    out = [one.flush(), two.flush()]
    out.append(two.put(comment, 0) + two.flush(LAST))
    for at in range(0, len(payload), packet):
        part = payload[at : at + packet]
        out.append(one.put(part, at + len(part)))
    out.append(one.flush(LAST))
    return b"".join(out)


@dataclass
class Packet:
    data: bytes
    page: int
    granule: int  # of its page if it is the last packet that ends there, else NO_GRANULE


def demux(media: bytes) -> dict[int, list[Packet]]:
    """The packets of every logical stream, by serial number."""
    at, streams, parts, numbers, ended = 0, {}, {}, {}, set()
    while at < len(media):
        if len(media) - at < HEADER.size:
            raise ValueError("a page header is cut short")
        capture, version, flags, granule, serial, number, crc, count = HEADER.unpack_from(media, at)
        if capture != CAPTURE or version:
            raise ValueError("no page begins here")
        lacing = media[at + 27 : at + 27 + count]
        stop = at + 27 + count + sum(lacing)
        if len(lacing) < count or stop > len(media):
            raise ValueError("a page is cut short")
        if checksum(media[at : at + 22] + b"\0\0\0\0" + media[at + 26 : stop]) != crc:
            raise ValueError(f"page {number} of stream {serial} fails its checksum")
        if (serial not in streams) != bool(flags & FIRST) or number != numbers.get(serial, 0) or serial in ended:
            raise ValueError(f"page {number} of stream {serial} is out of order")
        numbers[serial] = number + 1
        held, got = parts.setdefault(serial, bytearray()), streams.setdefault(serial, [])
        if bool(held or serial in parts and parts.get((serial, "open"))) != bool(flags & CONTINUED):
            raise ValueError(f"page {number} of stream {serial} breaks a packet")
        body, last = at + 27 + count, None
        for n in lacing:
            held += media[body : body + n]
            body += n
            if n < SEGMENT:
                got.append(last := Packet(bytes(held), number, NO_GRANULE))
                held.clear()
        parts[serial, "open"] = bool(lacing) and lacing[-1] == SEGMENT
        if last:
            last.granule = granule
        if flags & LAST:
            ended.add(serial)
        at = stop
    if set(streams) - ended or any(v for k, v in parts.items() if not isinstance(k, tuple)):
        raise ValueError("a stream has no end")
    return streams


def stamped(packets: list[Packet], rate: int) -> list[tuple[float, float]]:
    """(start, end) seconds of each sample packet: granule positions where pages give them, packet sizes between."""
    ends, at = [], 0
    for p in packets:
        at = p.granule if p.granule != NO_GRANULE else at + len(p.data)
        ends.append(at)
    return [((e - len(p.data)) / rate, e / rate) for p, e in zip(packets, ends)]


def read_samples(media: bytes) -> tuple[bytes, bytes, int, list[tuple[float, float]]]:
    """Samples, comment, rate and packet times of what mux() wrote."""
    streams = demux(media)
    (head, *packets), (_, comment) = streams[SAMPLES], streams[COMMENT]
    magic, bits, rate = HEAD.unpack(head.data)
    if magic != MAGIC or bits != 8:
        raise ValueError("not a stream of 8-bit samples")
    times = stamped(packets, rate)
    samples = b"".join(p.data for p in packets)
    if packets and packets[-1].granule != len(samples):
        raise ValueError("the last granule position differs from the number of samples")
    return samples, comment.data, rate, times


def feature(samples: bytes, rate: int, times: list[tuple[float, float]]) -> str:
    """rate, seconds, packets, mean, root mean square and zero crossings about 128, all from what was read back."""
    x = np.frombuffer(samples, np.uint8)
    centred = x.astype(np.int32) - 128
    crossings = int(np.count_nonzero((centred[1:] < 0) != (centred[:-1] < 0)))
    return f"u8;rate={rate};seconds={times[-1][1] if times else 0:.6f};packets={len(times)};sum={int(x.sum(dtype=np.int64))};squares={int((centred.astype(np.int64) ** 2).sum())};crossings={crossings}"


def padded(data: bytes) -> bytes:
    """Zero bytes up to a positive multiple of 64."""
    return data + bytes(-len(data) % BLOCK or (0 if data else BLOCK))


def to_media(documents: DataFrame) -> DataFrame:
    """doc_id, media of every document."""

    def store(batches):
        for batch in batches:
            ids, texts = batch.column("doc_id").to_pylist(), common.texts_of(batch, "text")
            for some, parts in common.chunks_by_bytes(ids, texts, 16 << 20):
                yield pa.RecordBatch.from_pydict({"doc_id": pa.array(some, pa.int64()), "media": pa.array([mux(padded(t), struct.pack("<q", len(t))) for t in parts], pa.binary())})

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(store, "doc_id long, media binary")


def read_media(media: DataFrame) -> DataFrame:
    """What the stored bytes hold."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def read(batches):
        for batch in batches:
            out = []
            for doc, value in zip(batch.column("doc_id").to_pylist(), batch.column("media")):
                stored = value.as_py()
                samples, comment, rate, times = read_samples(stored)
                out.append((doc, struct.unpack("<q", comment)[0], len(samples), hashlib.sha256(samples).hexdigest(), zlib.crc32(samples[-BLOCK:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(samples, rate, times)))
            kinds = [pa.string() if x.endswith("string") else pa.int64() for x in schema.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out) if out else [[]] * 8, kinds)], names=[x.split()[0] for x in schema.split(", ")])

    return media.select("doc_id", "media").mapInArrow(read, schema)


def op6_ogg(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text stored as an Ogg stream and read back."""
    path = common.scratch(spark, "ogg")
    to_media(common.table(spark, sf_dir, "documents")).write.parquet(path)
    return read_media(spark.read.parquet(path))
