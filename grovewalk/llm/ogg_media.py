"""Ogg containers in a binary column: writing, verifying, demultiplexing, timing.

A page has a checksum over all its bytes, lacing values that give the lengths of
its packets (a value of 255 goes on in the next value, at a page's end in the
stream's next page), the serial number of its logical stream, and the granule
position that the last packet ending on it reaches.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import rows_of

# Fixed values of the container format.
CAPTURE = b"OggS"
HEAD = "<4sBBqIIIB"
CONTINUED, FIRST, LAST = 1, 2, 4
NO_PACKET_ENDS = -1

#: What the stored form says of its samples: unsigned 8-bit, one channel.
RATE = 8000
MAGIC = b"PCM8samp"
PACKET = 4096
STREAMS = 2
SERIAL = 0x47525657

_REVERSED = bytes(int(f"{b:08b}"[::-1], 2) for b in range(256))


def checksum(page: bytes) -> int:
    """CRC-32 with polynomial 0x04C11DB7, most significant bit first, from 0.

    zlib's runs least significant bit first over the same polynomial, so bytes
    and result are mirrored.
    """
    crc = zlib.crc32(page.translate(_REVERSED), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(crc.to_bytes(4, "little").translate(_REVERSED), "big")


@dataclass
class Stream:
    """A logical stream while it is written or read."""

    serial: int
    sequence: int = 0
    pending: bytearray = field(default_factory=bytearray)
    open: bool = False
    packets: list = field(default_factory=list)
    faults: list = field(default_factory=list)
    first: bool = False
    last: bool = False


def write_pages(stream: Stream, packets: list[tuple[bytes, int]], last: bool) -> list[bytes]:
    """The pages of packets (bytes, granule position at their end)."""
    pages, values, body, granule, continued = [], bytearray(), bytearray(), NO_PACKET_ENDS, False

    def end(final: bool) -> None:
        nonlocal values, body, granule, continued
        flags = CONTINUED * continued | FIRST * (stream.sequence == 0) | LAST * final
        head = struct.pack(HEAD, CAPTURE, 0, flags, granule, stream.serial, stream.sequence, 0, len(values))
        page = bytearray(head + values + body)
        page[22:26] = checksum(bytes(page)).to_bytes(4, "little")
        pages.append(bytes(page))
        stream.sequence += 1
        continued = bool(values) and values[-1] == 255
        values, body, granule = bytearray(), bytearray(), NO_PACKET_ENDS

    for data, at in packets:
        lacing = b"\xff" * (len(data) // 255) + bytes([len(data) % 255])
        done = 0
        while done < len(lacing):
            if len(values) == 255:
                end(False)
            part = lacing[done : done + 255 - len(values)]
            body += data[255 * done : 255 * (done + len(part))]
            values += part
            done += len(part)
        granule = at
    end(last)
    return pages


def pack(payload: bytes) -> bytes:
    """An Ogg file of 8-bit samples: packets of 4096 dealt over two logical streams, each with a header packet."""
    streams = [Stream(SERIAL + i) for i in range(STREAMS)]
    out = [p for i, s in enumerate(streams) for p in write_pages(s, [(MAGIC + struct.pack("<IBB", RATE, i, STREAMS), 0)], False)]
    cut = [(payload[i : i + PACKET], min(i + PACKET, len(payload))) for i in range(0, len(payload), PACKET)]
    per_page = 14  # 14 packets of 17 lacing values fill a page
    mine = [cut[i::STREAMS] for i in range(STREAMS)]
    for k in range(0, max(1, len(mine[0])), per_page):
        for s, packets in zip(streams, mine):
            if packets[k : k + per_page] or k == 0:
                out += write_pages(s, packets[k : k + per_page], k + per_page >= len(packets))
    return b"".join(out)


@dataclass
class Media:
    """What a file holds: logical streams by serial number, pages, and what is wrong."""

    streams: dict[int, Stream]
    pages: int
    bad_checksums: int
    skipped_bytes: int


def unpack(media: bytes) -> Media:
    """Read a file: pages with a wrong checksum are counted and left out, as is what lies between pages.

    A packet that lost a page, or that does not end, is dropped and noted in the
    faults of its stream. An empty file has no streams.
    """
    out, at = Media({}, 0, 0, 0), 0
    while at < len(media):
        if media[at : at + 4] != CAPTURE or at + 27 > len(media):
            found = media.find(CAPTURE, at + 1)
            found = len(media) if found < 0 else found
            out.skipped_bytes += found - at
            at = found
            continue
        _, version, flags, granule, serial, sequence, crc, n = struct.unpack_from(HEAD, media, at)
        lacing = media[at + 27 : at + 27 + n]
        size = 27 + n + sum(lacing)
        page = media[at : at + size]
        if version or len(lacing) < n or len(page) < size or checksum(page[:22] + b"\0\0\0\0" + page[26:]) != crc:
            out.bad_checksums += 1
            out.skipped_bytes += 4
            at += 4
            continue
        at += size
        out.pages += 1
        s = out.streams.setdefault(serial, Stream(serial))
        lost = sequence != s.sequence
        if lost:
            s.faults.append(f"gap before page {sequence}")
        if s.open and (lost or not flags & CONTINUED):
            s.faults.append("packet without end")
            s.pending.clear()
            s.open = False
        drop = bool(flags & CONTINUED) and not s.open  # the rest of a packet whose beginning is lost
        s.sequence, s.first, s.last = sequence + 1, s.first or bool(flags & FIRST), s.last or bool(flags & LAST)
        body, ended = 27 + n, []
        for value in lacing:
            if not drop:
                s.pending += page[body : body + value]
                s.open = True
            body += value
            if value < 255:
                if not drop:
                    ended.append(bytes(s.pending))
                s.pending.clear()
                s.open = drop = False
        # the page's granule position is that of the last packet that ends on it
        s.packets += [(p, granule if i == len(ended) - 1 else None) for i, p in enumerate(ended)]
    for s in out.streams.values():
        if s.open:
            s.faults.append("packet without end")
        if not s.last:
            s.faults.append("no last page")
    return out


def timed_packets(stream: Stream, stride: int = 1) -> list[tuple[bytes, int]]:
    """(data, granule position at its end): positions of packets that end inside a page are counted back from the page's.

    stride: the number of streams over which packets of one length are dealt; between two of a stream lie those of the others.
    """
    out, run = [], []
    for data, granule in stream.packets[1:]:
        run.append(data)
        if granule is not None:
            back = []
            for d in reversed(run):
                back.append((d, granule))
                granule -= len(d) + (stride - 1) * PACKET
            out += reversed(back)
            run = []
    return out


def samples(media: Media) -> bytes:
    """The samples of all streams in order of time."""
    timed = [(at, d) for s in media.streams.values() for d, at in timed_packets(s, len(media.streams))]
    return b"".join(d for _, d in sorted(timed, key=lambda x: x[0]))


def features(media: Media, payload: bytes) -> str:
    """Streams, pages, packets, duration by granule positions in microseconds, mean and deviation of the samples."""
    ends = [g for s in media.streams.values() for _, g in s.packets if g is not None]
    a = np.frombuffer(payload, np.uint8)
    faults = sum(len(s.faults) for s in media.streams.values())
    return f"streams={len(media.streams)};pages={media.pages};packets={sum(len(s.packets) for s in media.streams.values())};us={max(ends, default=0) * 1_000_000 // RATE};bad={media.bad_checksums};faults={faults};mean={a.mean() if len(a) else 0:.4f};dev={a.std() if len(a) else 0:.4f}"


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + b"\0" * (-len(raw) % 64 if raw else 64)


def _store(batches):
    for part, (texts,) in rows_of(batches, ("text",), 64):
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len((t or "").encode()) for t in texts], pa.int64()), pa.array([pack(padded(t)[1]) for t in texts], pa.binary())], names=["doc_id", "n_bytes", "media"])


def store(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media: each text (null: empty) as UTF-8, padded with zeros to a positive multiple of 64, as an Ogg file.

    Equal texts give equal files; an empty table an empty result; other columns are ignored.
    """
    return docs.select("doc_id", "text").mapInArrow(_store, "doc_id long, n_bytes long, media binary")


def _read_back(batches):
    for part, (ids, sizes, media) in rows_of(batches, ("doc_id", "n_bytes", "media"), 64):
        cols: list[list] = [[] for _ in range(6)]
        for m in media:
            read = unpack(m or b"")
            payload = samples(read)
            row = (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(m or b""), hashlib.sha256(m or b"").hexdigest(), features(read, payload))
            for c, v in zip(cols, row):
                c.append(v)
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])


def read_back(stored: DataFrame) -> DataFrame:
    """Digests and features of doc_id, n_bytes, media (null: an empty file)."""
    return stored.select("doc_id", "n_bytes", "media").mapInArrow(_read_back, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def _demux(batches):
    for part, (ids, media) in rows_of(batches, ("media_id", "media"), 64):
        rows = []
        for i, m in zip(ids, media):
            for s in unpack(m or b"").streams.values():
                rows += [{"media_id": i, "serial": s.serial, "packet": k, "data": d, "granule": g, "at_us": None if g is None or g < 0 else g * 1_000_000 // RATE, "faults": s.faults} for k, (d, g) in enumerate(s.packets)]
        yield pa.RecordBatch.from_pylist(rows, schema=pa.schema([("media_id", pa.int64()), ("serial", pa.int64()), ("packet", pa.int32()), ("data", pa.binary()), ("granule", pa.int64()), ("at_us", pa.int64()), ("faults", pa.list_(pa.string()))]))


def demultiplex(files: DataFrame, media_id: str = "doc_id", media: str = "media") -> DataFrame:
    """One row a packet of any Ogg files: media_id, serial, packet, data, granule (where its page ends with it), at_us, faults of its stream."""
    named = files.select(F.col(media_id).cast("long").alias("media_id"), F.col(media).alias("media"))
    return named.mapInArrow(_demux, "media_id long, serial long, packet int, data binary, granule long, at_us long, faults array<string>")
