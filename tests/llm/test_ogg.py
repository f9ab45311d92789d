import hashlib
import os
import zlib

import pytest

from quotapath.llm import ogg


def slow_checksum(data):
    crc = 0
    for b in data:
        crc ^= b << 24
        for _ in range(8):
            crc = (crc << 1 ^ 0x04C11DB7 if crc >> 31 else crc << 1) & 0xFFFFFFFF
    return crc


def test_checksum():
    for n in (0, 1, 27, 300):
        data = os.urandom(n)
        assert ogg.checksum(data) == slow_checksum(data)


@pytest.mark.parametrize("sizes", [[0], [1, 0, 254, 255, 256, 510, 0], [65025, 65024, 65026, 1], [200_000, 5], [255 * 254, 255, 3]])
def test_packets_survive_pages(sizes):
    packets = [b"head", *(os.urandom(n) for n in sizes)]
    ends = [0]
    for n in sizes:
        ends.append(ends[-1] + n)
    pages = ogg.paginate(7, packets, ends)
    got = ogg.demultiplex(b"".join(pages))[7]
    assert got.packets == packets
    assert got.ended and got.pages == len(pages)
    assert got.granules[-1] == ends[-1]
    times = ogg.packet_times(got, [0, *sizes], 1)
    assert [t for _, t in times] == ends


def test_interleaved_streams():
    a = ogg.paginate(1, [b"a", b"x" * 70_000], [0, 9])
    b = ogg.paginate(2, [b"b", b"y" * 70_000], [0, 9])
    mixed = b"".join(p for pair in zip(a, b, strict=True) for p in pair)
    got = ogg.demultiplex(mixed)
    assert got[1].packets == [b"a", b"x" * 70_000] and got[2].packets == [b"b", b"y" * 70_000]


@pytest.mark.parametrize("spoil", [lambda d: d[:200] + b"\0" + d[201:], lambda d: d[:-3], lambda d: d[:100], lambda d: d + b"x", lambda d: b""])
def test_damage_is_told(spoil):
    data = ogg.write_samples(ogg.padded(b"some text " * 900))
    assert ogg.read_samples(data)[0] == ogg.padded(b"some text " * 900)
    with pytest.raises(ValueError):
        ogg.read_samples(spoil(data))


def test_query(edges, no_docs, docs):
    for df in (edges, docs):
        texts = {r.doc_id: (r.text or "").encode() for r in df.collect()}
        got = ogg.read_ogg(ogg.to_ogg(df)).collect()
        assert len(got) == df.count()
        for r in got:
            t = texts[r.doc_id]
            p = t + b" " * (-len(t) % 192 if t else 192)
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(t), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]))
    same = {(r.media_sha256, r.feature) for r in ogg.read_ogg(ogg.to_ogg(edges)).where("doc_id in (4, 5)").collect()}
    assert len(same) == 1
    assert ogg.read_ogg(ogg.to_ogg(no_docs)).collect() == []


def test_fault_row(spark):
    df = spark.createDataFrame([(1, 5, bytearray(b"OggSjunk")), (2, 0, None)], "doc_id long, n_bytes long, media binary")
    for r in ogg.read_ogg(df).collect():
        assert r.payload_sha256 is None and r.feature.startswith("fault:")
