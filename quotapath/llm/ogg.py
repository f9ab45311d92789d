"""Media columns in Ogg: pages with checksums, lacing, several logical streams, granule times."""

from __future__ import annotations

import hashlib
import itertools
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch

#: Fixed values of the container format.
CAPTURE, CONTINUED, FIRST, LAST, NO_GRANULE = b"OggS", 1, 2, 4, -1
HEADER = struct.Struct("<4sBBqIIIB")

_MIRROR = bytes(int(f"{b:08b}"[::-1], 2) for b in range(256))

#: Header packets of the two streams that ``write_samples`` makes.
SAMPLES, NOTES = struct.Struct("<8sIBQ"), b"ogg.notes"
SAMPLE_MAGIC = b"pcm8    "
RATE, BLOCK = 8000, 192


def checksum(page: bytes) -> int:
    """The container's CRC-32: polynomial 0x04C11DB7, high bit first, from 0.

    It mirrors the CRC-32 of zlib, so mirrored bytes go through that one.
    """
    low = zlib.crc32(page.translate(_MIRROR), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(low.to_bytes(4, "little").translate(_MIRROR), "big")


def _page(serial: int, number: int, flags: int, granule: int, lacing: bytes, body: bytes) -> bytes:
    head = HEADER.pack(CAPTURE, 0, flags, granule, serial, number, 0, len(lacing)) + lacing
    crc = checksum(head + body)
    return b"".join((head[:22], crc.to_bytes(4, "little"), head[26:], body))


def paginate(serial: int, packets: list[bytes], granules: list[int]) -> list[bytes]:
    """Pages of one logical stream; the first packet has the first page alone.

    A packet that fills all 255 lacing values of a page goes on in the next one.
    """
    pages, lacing, body, flags, granule = [], bytearray(), [], FIRST, NO_GRANULE

    def close(last: bool) -> None:
        nonlocal lacing, body, granule
        pages.append(_page(serial, len(pages), flags | (LAST if last else 0), granule, bytes(lacing), b"".join(body)))
        lacing, body, granule = bytearray(), [], NO_GRANULE

    for i, (p, g) in enumerate(zip(packets, granules, strict=True)):
        at, ended = 0, False
        while not ended:
            room = 255 - len(lacing)
            full = min((len(p) - at) // 255, room)
            lacing += b"\xff" * full
            body.append(p[at : at + 255 * full])
            at += 255 * full
            if len(lacing) < 255:
                lacing.append(len(p) - at)
                body.append(p[at:])
                granule, ended = g, True
            last = ended and i == len(packets) - 1
            if len(lacing) == 255 or last or (ended and i == 0):
                close(last)
                flags = 0 if ended else CONTINUED
    return pages


@dataclass
class Stream:
    serial: int
    packets: list[bytes] = field(default_factory=list)
    #: Granule position of the page on which each packet ends.
    granules: list[int] = field(default_factory=list)
    pages: int = 0
    ended: bool = False
    _open: bytes | None = None


def demultiplex(data: bytes) -> dict[int, Stream]:
    """Logical streams of a physical one, by serial number in order of appearance.

    Raises ValueError on a wrong checksum, a lost or repeated page, a cut page, or bytes
    that belong to no page.
    """
    out: dict[int, Stream] = {}
    at = 0
    while at < len(data):
        if data[at : at + 4] != CAPTURE or len(data) < at + 27:
            raise ValueError(f"no page at byte {at}")
        _, version, flags, granule, serial, number, crc, n = HEADER.unpack_from(data, at)
        body = at + 27 + n
        lacing = data[at + 27 : body]
        end = body + sum(lacing)
        if version or len(lacing) < n or end > len(data):
            raise ValueError(f"page at byte {at} is cut or of another version")
        if checksum(data[at : at + 22] + b"\0\0\0\0" + data[at + 26 : end]) != crc:
            raise ValueError(f"wrong checksum at byte {at}")
        s = out.get(serial)
        if s is None:
            if not flags & FIRST:
                raise ValueError(f"stream {serial} has no first page")
            s = out[serial] = Stream(serial)
        if number != s.pages or bool(flags & CONTINUED) != (s._open is not None):
            raise ValueError(f"stream {serial} misses a page before {number}")
        s.pages += 1
        whole = [] if s._open is None else [s._open]
        s._open = None
        rest = lacing
        while rest:
            full = len(rest) - len(rest.lstrip(b"\xff"))
            done = full < len(rest)
            size = 255 * full + (rest[full] if done else 0)
            whole.append(data[body : body + size])
            body += size
            rest = rest[full + 1 :]
            if done:
                s.packets.append(b"".join(whole))
                s.granules.append(granule)
                whole = []
            else:
                s._open = b"".join(whole)
        s.ended = bool(flags & LAST)
        at = end
    return out


def packet_times(stream: Stream, sizes: list[int], rate: int) -> list[tuple[float, float]]:
    """(start, end) seconds of data packets: counted back from the granule of the page they end on."""
    out: list[tuple[float, float]] = []
    i = 0
    for granule, group in itertools.groupby(stream.granules):
        n = len(list(group))
        at = granule - sum(sizes[i : i + n])
        for k in sizes[i : i + n]:
            out.append((at / rate, (at + k) / rate))
            at += k
        i += n
    return out


def write_samples(payload: bytes, note: bytes = b"", packet: int = 20 * BLOCK) -> bytes:
    """8-bit samples and a stream of notes, multiplexed; equal input, equal bytes."""
    serial = zlib.crc32(payload)
    packets = [SAMPLES.pack(SAMPLE_MAGIC, RATE, 1, len(payload))]
    granules = [0]
    for at in range(0, len(payload), packet):
        packets.append(payload[at : at + packet])
        granules.append(min(at + packet, len(payload)))
    samples = paginate(serial, packets, granules)
    notes = paginate(serial ^ 0xFFFFFFFF, [NOTES, note], [0, len(payload)])
    # All first pages stand before any other page.
    return b"".join([samples[0], notes[0], notes[1], *samples[1:]])


def read_samples(data: bytes) -> tuple[bytes, Stream, dict[int, Stream]]:
    """Samples, their stream, and all streams; raises ValueError if anything is amiss."""
    streams = demultiplex(data)
    for s in streams.values():
        if s.packets and s.packets[0][:8] == SAMPLE_MAGIC:
            _, rate, channels, n = SAMPLES.unpack(s.packets[0])
            payload = b"".join(s.packets[1:])
            if not s.ended or len(payload) != n or s.granules[-1] != n:
                raise ValueError("samples are cut")
            return payload, s, streams
    raise ValueError("no stream of samples")


def padded(text: bytes) -> bytes:
    return text.ljust(max(1, -(-len(text) // BLOCK)) * BLOCK, b" ")


def to_ogg(docs: DataFrame) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_bytes, media binary)``: the text's bytes as samples.

    Null text is the empty text; even that has one block of blanks.  Every row gives one row.
    """

    def make():
        def step(part):
            raw = [(t or "").encode() for t in part.column("text").to_pylist()]
            media = [write_samples(padded(x), b"bytes=%d" % len(x)) for x in raw]
            return batch(["doc_id", "n_bytes", "media"], [part.column("doc_id"), pa.array([len(x) for x in raw], pa.int64()), pa.array(media, pa.binary())])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, n_bytes long, media binary")


def read_ogg(media: DataFrame) -> DataFrame:
    """``(doc_id, n_bytes, media)`` -> digests and features of what is stored, read back.

    A damaged or null file gives null digests and its fault as ``feature`` (``fault: ...``).
    """
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def facts(data: bytes | None):
        data = data or b""
        stored = (len(data), hashlib.sha256(data).hexdigest())
        try:
            payload, s, streams = read_samples(data)
        except ValueError as e:
            return (None, None, None, *stored, f"fault: {e}")
        x = np.frombuffer(payload, np.uint8)
        times = packet_times(s, [0, *map(len, s.packets[1:])], RATE)
        feature = f"streams={len(streams)};pages={sum(t.pages for t in streams.values())};packets={len(s.packets)};seconds={times[-1][1]:.3f};sum={int(x.sum(dtype=np.int64))};peak={int(x.max())};changes={int(np.count_nonzero(x[1:] != x[:-1]))}"
        return (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), *stored, feature)

    def make():
        def step(part):
            cols = list(zip(*map(facts, part.column("media").to_pylist()), strict=True))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            return batch(names, [part.column("doc_id"), part.column("n_bytes"), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))])

        return step

    return arrow_map(media.select("doc_id", "n_bytes", "media"), make, schema, text="media")
