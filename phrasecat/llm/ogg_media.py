"""Ogg container: page checksums, packet reassembly from lacing, demultiplexing, granule timestamps.

``write_ogg`` stores bytes losslessly as 8-bit samples in one logical stream, multiplexed with a second
one that carries a level (loudness) packet per sample page.  ``read_ogg`` is a general reader: it finds
pages, checks their CRC, resynchronises after damage, puts packets together across pages and separates
logical streams by serial number.

Defined results: null or empty text -> a payload of 192 spaces; a text of any length is held once in
memory by the task that owns its row; equal texts give equal bytes (nothing depends on doc_id); repeated
rows give repeated results; an empty table gives an empty table; other columns are never read.
"""

from __future__ import annotations

import hashlib
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame

from phrasecat.llm.shared import Layout, map_texts, texts_of

UNIT = 192  # payloads are padded with spaces to a positive multiple of this
PACKET = 5 * UNIT  # samples in a full packet
RATE = 8000  # samples a second
HEAD = Layout("<4sBBIQ")  # magic, version, bits, rate, samples
PAGE = Layout("<4sBBqIIIB")
LEVEL = Layout("<IBB")  # sum, min, max of a page's samples
_FLIP = bytes(int(f"{i:08b}"[::-1], 2) for i in range(256))


def page_crc(data: bytes) -> int:
    """The container's CRC-32 (most significant bit first, start 0, no final inversion), by zlib's mirrored one."""
    mirrored = zlib.crc32(data.translate(_FLIP), 0xFFFFFFFF) ^ 0xFFFFFFFF
    return int.from_bytes(mirrored.to_bytes(4, "little").translate(_FLIP), "big")


def lacing_of(size: int) -> bytes:
    return b"\xff" * (size // 255) + bytes([size % 255])


def one_page(serial: int, number: int, flags: int, granule: int, lacing: bytes, body: bytes) -> bytes:
    blank = PAGE.pack(b"OggS", 0, flags, granule, serial, number, 0, len(lacing)) + lacing + body
    return blank[:22] + page_crc(blank).to_bytes(4, "little") + blank[26:]


def padded(text: str) -> tuple[bytes, int]:
    raw = text.encode("utf-8", "surrogatepass")
    return raw + b" " * (-len(raw) % UNIT if raw else UNIT), len(raw)


def write_ogg(payload: bytes) -> bytes:
    """Two multiplexed logical streams; the first page of each comes before all others, as the format asks."""
    sound = zlib.crc32(payload)
    level = sound ^ 0x5A5A5A5A
    heads = [HEAD.pack(b"SMP8", 1, 8, RATE, len(payload)), HEAD.pack(b"LEVL", 1, 8, RATE, len(payload))]
    pages = [one_page(s, 0, 2, 0, lacing_of(HEAD.size), h) for s, h in zip((sound, level), heads, strict=True)]
    full, rest = divmod(len(payload), PACKET)
    lacing = lacing_of(PACKET) * full + (lacing_of(rest) if rest else b"")
    at = done = number = 0
    open_packet = False
    while lacing:
        mine, lacing = lacing[:255], lacing[255:]
        body = payload[at : (at := at + sum(mine))]
        ended = len(mine) - mine.count(255)
        done += ended
        samples = min(done * PACKET, len(payload))
        number += 1
        last = not lacing
        pages.append(one_page(sound, number, open_packet | (4 * last), samples if ended else -1, mine, body))
        pages.append(one_page(level, number, 4 * last, samples, lacing_of(LEVEL.size), LEVEL.pack(sum(body), min(body), max(body))))
        open_packet = mine[-1] == 255
    return b"".join(pages)


@dataclass
class Stream:
    packets: list[bytes] = field(default_factory=list)
    #: per page: packets complete so far, granule position
    marks: list[tuple[int, int]] = field(default_factory=list)
    ended: bool = False
    lost: int = 0
    pages: int = 0
    _part: list[bytes] = field(default_factory=list)
    _next: int | None = None


def read_ogg(data: bytes) -> tuple[dict[int, Stream], int]:
    """Logical streams by serial number, and how many stretches of bytes were skipped as damaged."""
    streams: dict[int, Stream] = {}
    at = damaged = 0
    while (found := data.find(b"OggS", at)) >= 0:
        damaged += found > at
        at = found
        if at + PAGE.size > len(data):
            break
        _, version, flags, granule, serial, number, crc, n = PAGE.unpack_from(data, at)
        lacing = data[at + PAGE.size : at + PAGE.size + n]
        end = at + PAGE.size + n + sum(lacing)
        page = data[at:end]
        if version or end > len(data) or page_crc(page[:22] + b"\0\0\0\0" + page[26:]) != crc:
            damaged += 1
            at += 4
            continue
        stream = streams.setdefault(serial, Stream())
        stream.pages += 1
        if stream._next is not None and number != stream._next:  # a page is missing: what it began can't be finished
            stream.lost += 1
            stream._part = []
        skip_first = bool(flags & 1) and not stream._part
        if not flags & 1:
            stream._part = []
        stream._next = number + 1
        pos = at + PAGE.size + n
        start = pos
        for size in lacing:
            pos += size
            if size < 255:
                if not skip_first:
                    stream.packets.append(b"".join([*stream._part, data[start:pos]]))
                stream._part, start, skip_first = [], pos, False
        if lacing and lacing[-1] == 255 and not skip_first:
            stream._part.append(data[start:pos])
        stream.marks.append((len(stream.packets), granule))
        stream.ended |= bool(flags & 4)
        at = end
    return streams, damaged + (at < len(data) and found < 0)


def timestamps(stream: Stream, rate: int = RATE) -> list[float]:
    """End time in seconds of each data packet: a page's granule belongs to the last packet that ends on it,
    the others on the page are counted back from it by their own samples."""
    ends, before = [0.0] * len(stream.packets), 1
    for upto, granule in stream.marks:
        if granule < 0 or upto <= before:
            continue
        for k in range(upto - 1, before - 1, -1):
            ends[k] = granule / rate
            granule -= len(stream.packets[k])
        before = upto
    return ends[1:]


def digest(text: str) -> tuple:
    payload, n_bytes = padded(text)
    media = write_ogg(payload)
    streams, damaged = read_ogg(media)
    sound = next(s for s in streams.values() if s.packets and s.packets[0][:4] == b"SMP8")
    levels = next(s for s in streams.values() if s.packets and s.packets[0][:4] == b"LEVL")
    back = b"".join(sound.packets[1:])
    samples = np.frombuffer(back, np.uint8)
    signs = samples >= 128
    times = timestamps(sound)
    feature = ":".join(
        map(str, (len(streams), sound.pages + levels.pages, len(sound.packets) - 1, damaged + sound.lost + levels.lost, round(times[-1] * 1e6), round(times[0] * 1e6),
                  int(samples.sum(dtype=np.int64)), int(np.count_nonzero(signs[1:] != signs[:-1])), sum(LEVEL.unpack(p)[0] for p in levels.packets[1:])))
    )
    return n_bytes, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest(), feature


def media_features(docs: DataFrame) -> DataFrame:
    """One row per document: its payload as read back from the container, the container's own size and hash, features.

    ``feature``: streams, pages, packets, faults, end and first packet time in microseconds, sample sum,
    mid-line crossings, level sum.
    """
    return map_texts(
        texts_of(docs), digest, "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    )
