from __future__ import annotations

import hashlib
import io
import struct
import zipfile
import zlib

import pytest

from phrasecat.llm import ogg_media as O
from phrasecat.llm import zip_warc as Z


def slow_crc(data: bytes) -> int:
    c = 0
    for b in data:
        c ^= b << 24
        for _ in range(8):
            c = ((c << 1) ^ 0x04C11DB7 if c & 0x80000000 else c << 1) & 0xFFFFFFFF
    return c


def test_page_crc_is_the_bitwise_one():
    for data in (b"", b"a", b"OggS" + bytes(range(256)), b"\xff" * 77):
        assert O.page_crc(data) == slow_crc(data)


@pytest.mark.parametrize("size", [0, 1, 191, 192, 193, 960, 961, 255 * 192, 70_000, 200_001])
def test_round_trip(size):
    text = "".join(chr(97 + i % 26) for i in range(size))
    payload, n = O.padded(text)
    assert n == size and len(payload) % 192 == 0 and len(payload) >= 192 and payload.rstrip(b" ") == text.encode()
    streams, damaged = O.read_ogg(O.write_ogg(payload))
    sound, level = sorted(streams.values(), key=lambda s: s.packets[0][:4], reverse=True)
    assert not damaged and b"".join(sound.packets[1:]) == payload and sound.ended and level.ended
    times = O.timestamps(sound)
    assert times == [min((i + 1) * O.PACKET, len(payload)) / O.RATE for i in range(len(times))]


def test_lacing_of_multiples_of_255_and_foreign_streams():
    packets = [b"x" * 510, b"", b"y" * 3]
    lacing = b"".join(O.lacing_of(len(p)) for p in packets)
    pages = O.one_page(7, 0, 2, 0, O.lacing_of(1), b"h") + O.one_page(8, 0, 2, 0, O.lacing_of(1), b"k") + O.one_page(7, 1, 4, 9, lacing, b"".join(packets))
    streams, damaged = O.read_ogg(b"junk" + pages)
    assert streams[7].packets == [b"h", *packets] and streams[8].packets == [b"k"] and damaged == 1


def test_damage_and_loss_are_seen():
    payload = bytes(i % 251 for i in range(192 * 1000))
    media = O.write_ogg(payload)
    at = media.find(b"OggS", 3000)
    broken = media[: at + 40] + bytes([media[at + 40] ^ 1]) + media[at + 41 :]
    streams, damaged = O.read_ogg(broken)
    assert damaged and sum(s.lost for s in streams.values())
    assert b"".join(next(s for s in streams.values() if s.packets[0][:4] == b"SMP8").packets[1:]) != payload


def test_media_query(spark, odd_docs, no_docs):
    rows = O.media_features(odd_docs).collect()
    assert len(rows) == 8 and O.media_features(no_docs).count() == 0
    blank = {(r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows if r.doc_id in (1, 2)}
    assert blank == {(192, hashlib.sha256(b" " * 192).hexdigest(), zlib.crc32(b" " * 16))}
    assert len({(r.media_sha256, r.feature) for r in rows if r.doc_id in (5, 6)}) == 1


def test_zip64_directory_by_hand():
    data = b"hello stored world"
    extra = struct.pack("<HHQQQ", 1, 24, len(data), len(data), 0)
    local = struct.pack("<4s5H3I2H", b"PK\x03\x04", 45, 0, 0, 0, 0, zlib.crc32(data), len(data), len(data), 1, 0) + b"m"
    central = struct.pack("<4s6H3I5H2I", b"PK\x01\x02", 45, 45, 0, 0, 0, 0, zlib.crc32(data), 0xFFFFFFFF, 0xFFFFFFFF, 1, len(extra), 0, 0, 0, 0, 0xFFFFFFFF) + b"m" + extra
    at = len(local) + len(data)
    end64 = struct.pack("<4sQ2H2I4Q", b"PK\x06\x06", 44, 45, 45, 0, 0, 1, 1, len(central), at)
    tail = struct.pack("<4sIQI", b"PK\x06\x07", 0, at + len(central), 1) + struct.pack("<4s4H2IH", b"PK\x05\x06", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 3) + b"end"
    raw = local + data + central + end64 + tail
    reads = []

    def read(offset, n):
        reads.append(n)
        return raw[offset : offset + n]

    z = Z.ZipReader(read, len(raw))
    assert z.members["m"].size == len(data) and z.range("m", 6, 6) == b"stored"
    with pytest.raises(ValueError):
        z.range("m", 10, 100)
    with pytest.raises(ValueError):
        Z.ZipReader(lambda o, n: b"x" * n, 100)


def test_archives_hold_and_give_back_records():
    records = [Z.record("response", "http://x/1", 1, b"<p>a</p>", None), Z.record("revisit", None, 0, b"<p>a</p>", 1), Z.record("response", "u\r\nInjected: 1", None, b"", None)]
    packed = Z.pack(records)
    assert zipfile.ZipFile(io.BytesIO(packed)).testzip() is None
    got = list(Z.records_of(packed))
    assert [p for _, p in got] == [b"<p>a</p>", b"", b""] and got[1][0]["x-refers-to-page-id"] == "1" and "injected" not in got[2][0]
    with pytest.raises(ValueError):
        Z.parse_record(records[0].replace(b"<p>a", b"<p>b"))


def test_warc_query(spark):
    pages = spark.createDataFrame(
        [(1, "u", "x", 9), (2, "u", "x", 9), (3, None, "y", 9), (4, "u", None, 9), (5, "u", "", 9), (5, "u", "", 9), (None, "u", "z", 9)], "page_id long, url string, html string, digest int"
    )
    got = {(r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in Z.warc_round_trip(pages).collect()}
    assert got == {(1, 1, "revisit", 2), (2, 1, "response", None), (3, 1, "response", None), (4, 0, "revisit", 5), (5, 0, "response", None), (None, 1, "response", None)}
    assert Z.warc_round_trip(pages).count() == 7 and Z.warc_round_trip(pages.filter("false")).count() == 0
    assert {r.record_type for r in Z.warc_round_trip(pages, revisit_least=1).filter("page_id IN (4, 5)").collect()} == {"response"}


def test_an_archive_file_is_read_by_ranges(tmp_path):
    records = [Z.record("response", f"http://x/ä b {i}", i, bytes([65 + i]) * 5000, None) for i in range(20)]
    (tmp_path / "a.zip").write_bytes(Z.pack(records))

    class Counted:
        def __init__(self, f):
            self.f, self.taken = f, 0

        def seek(self, *at):
            return self.f.seek(*at)

        def read(self, n):
            self.taken += n
            return self.f.read(n)

    with open(tmp_path / "a.zip", "rb") as f:
        stream = Counted(f)
        z = Z.ZipReader.of(stream)
        index = z.whole(Z.INDEX_MEMBER).decode().splitlines()
        assert index[0] == " CDX N b a m s k r M S V g" and len(index) == 21 and all(len(x.split(" ")) == 11 for x in index[1:])
        before = stream.taken
        line = index[8].split(" ")
        fields, payload = Z.parse_record(z.range(line[10], int(line[9]), int(line[8])))
        assert fields["x-page-id"] == "7" and payload == b"H" * 5000 and line[5] == Z.base32_sha1(payload)
        assert stream.taken - before < 6000  # one record, not the archive


def test_hot_payloads_meet_their_original_by_broadcast(spark):
    from pyspark.sql import functions as F

    pages = spark.range(3000).select(F.col("id").alias("page_id"), F.lit("u").alias("url"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("p"), (F.col("id") % 900).cast("string"))).alias("html"))
    got = Z.with_originals(pages).collect()
    best = {}
    for i in range(3000):
        key = "hot" if i % 3 == 0 else f"p{i % 900}"
        best[key] = max(best.get(key, -1), i)
    assert sorted((r.page_id, r.refers_to) for r in got) == sorted((i, b if (b := best["hot" if i % 3 == 0 else f"p{i % 900}"]) != i else None) for i in range(3000))
