"""Secret scans with a recursive decoding worklist.

A text is scanned, then unwrapped: percent escapes, Unicode escapes, base64 runs and compressed bytes
each give a layer, which is scanned and unwrapped in turn until no new layer appears.  A layer seen
before (by digest) is not entered again, so cycles end.  A layer knows by runs of characters which stretch of
the text above they came from, so a secret inside any layer is reported as a span of the whole text.

Defined results: null or empty text -> no secrets, the hash of the empty string; spans are Unicode code
points, end exclusive; ties sort by start, kind as listed, end; repeated rows give repeated results; an
empty table gives an empty table.  Compressed bytes are unpacked to their end, all members or streams,
in windows of about ``MAX_LAYER`` bytes that share ``OVERLAP`` bytes, each a layer (memory bound).  Inside compressed
bytes, a base64 run or compressed stream that crosses a window's edge and is longer than the overlap is read in parts.
"""

from __future__ import annotations

import base64
import binascii
import bz2
import codecs
import hashlib
import lzma
import re
import zlib
from array import array
from bisect import bisect_right
from collections import deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema

from phrasecat.llm.shared import from_columns, map_texts, pieces, texts_of

MAX_LAYER, OVERLAP = 1 << 24, 1 << 20

# The patterns of the contract and the least lengths of what they find, kinds in order.
KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")  # a maximal run of 24 or more is what [0-9a-f]+ finds and keeps
ASSIGN_LEAST, ACCESS_LEAST = 6, 20

_KEY = re.compile(r"(?:password|passwd|secret|token|api_?key)", re.IGNORECASE | re.ASCII)
_PERCENT = re.compile(r"(?:%[0-9A-Fa-f]{2})+")
_UNICODE = re.compile(r"\\u[0-9A-Fa-f]{4}|\\U[0-9A-Fa-f]{8}|\\x[0-9A-Fa-f]{2}|\\u\{[0-9A-Fa-f]{1,6}\}|&#[0-9]{1,7};|&#[xX][0-9A-Fa-f]{1,6};")
# maximal runs of each alphabet; they may overlap, and a run of both alphabets is one
_BASE64 = (re.compile(r"[A-Za-z0-9+/]{16,}={0,2}"), re.compile(r"[A-Za-z0-9_-]{16,}={0,2}"))
_MAGIC = re.compile("\x1f\x8b\x08|BZh[1-9]1AY|\xfd7zXZ\x00|x[\x01\x5e\x9c\xda]")


def find(text: str) -> list[tuple[str, int, int]]:
    """The base spans, by start, then kind as listed."""
    found = []
    if _KEY.search(text):
        found += [(0, m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        found += [(1, m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    found += [(2, m.start(), m.end()) for m in HEX.finditer(text)]
    return [(KINDS[k], s, e) for s, k, e in sorted((s, k, e) for k, s, e in found)]


class Runs:
    """Where the characters of a decoded text come from, as runs of one rule each.

    Character i of a run starts at base + (off * num) // den of the text above, where off = first + i * unit, and ends
    at base + ceil((off + unit) * num / den).  Plain text is one run (unit, num, den = 1); six columns of 8 bytes a run.
    """

    def __init__(self):
        self.at, self.base, self.first, self.unit, self.num, self.den = (array("q") for _ in range(6))
        self.size = 0

    def add(self, count: int, base: int, unit: int = 1, num: int = 1, den: int = 1, first: int = 0) -> None:
        if not count:
            return
        if self.at and self.unit[-1] == unit and self.num[-1] == num and self.den[-1] == den:
            done = (self.size - self.at[-1]) * unit
            if (self.base[-1] == base and self.first[-1] + done == first) or (den == 1 and self.base[-1] + (self.first[-1] + done) * num == base + first * num):
                self.size += count
                return
        for column, value in zip((self.at, self.base, self.first, self.unit, self.num, self.den), (self.size, base, first, unit, num, den), strict=True):
            column.append(value)
        self.size += count

    def cell(self, i: int) -> tuple[int, int]:
        r = bisect_right(self.at, i) - 1
        off = self.first[r] + (i - self.at[r]) * self.unit[r]
        return self.base[r] + off * self.num[r] // self.den[r], self.base[r] - (-(off + self.unit[r]) * self.num[r] // self.den[r])


class Layer:
    """A decoded text; ``span`` maps its code points back to the original text (all to ``at`` if that is given).

    Maps run forward, so a stretch goes from where its first character starts to where its last one ends, level by level.
    """

    def __init__(self, text: str, maps: tuple[Runs, ...] = (), at: tuple[int, int] | None = None):
        self.text, self.maps, self.at = text, maps, at

    @property
    def outermost(self) -> bool:
        return not self.maps and self.at is None

    def span(self, start: int, end: int) -> tuple[int, int]:
        if self.at is not None:
            return self.at
        for runs in self.maps:
            start, end = runs.cell(start)[0], runs.cell(end - 1)[1]
        return start, end

    def part(self, text: str, runs: Runs) -> Layer:
        """A layer whose characters came from this layer's stretches ``runs``."""
        return Layer(text, at=self.at) if self.at is not None else Layer(text, (runs, *self.maps))


def _replaced(layer: Layer, pattern: re.Pattern, decode) -> Layer | None:
    """The layer with every match decoded; ``decode(match, runs)`` adds the runs of the characters it gives, or gives None."""
    out, runs, at = [], Runs(), 0
    for m in pattern.finditer(layer.text):
        before = len(out)
        out.append(layer.text[at : m.start()])
        if (got := decode(m, runs, m.start() - at)) is None:
            del out[before:]
            continue
        out.append(got)
        at = m.end()
    if not out:
        return None
    out.append(layer.text[at:])
    runs.add(len(layer.text) - at, at)
    return layer.part("".join(out), runs)


def _percent(m: re.Match, runs: Runs, plain: int) -> str:
    runs.add(plain, m.start() - plain)
    raw = bytes.fromhex(m[0].replace("%", ""))
    text, wide = _decoded(raw)
    if not wide or len(text) == len(raw):
        runs.add(len(text), m.start(), num=3)
        return text
    at = m.start()
    for ch in text:
        size = 3 * len(ch.encode("utf-8"))
        runs.add(1, at, num=size)
        at += size
    return text


def _unicode(m: re.Match, runs: Runs, plain: int) -> str | None:
    s = m[0]
    code = int(s[2:-1]) if s[0] == "&" and s[2] not in "xX" else int(re.sub(r"[^0-9A-Fa-f]", "", s[3:] if s[0] == "&" else s[2:]), 16)
    if code > 0x10FFFF or 0xD800 <= code < 0xE000:
        return None
    runs.add(plain, m.start() - plain)
    runs.add(1, m.start(), num=len(s))
    return chr(code)


_PACKED = ((b"\x1f\x8b", lambda: zlib.decompressobj(31)), (b"BZh", bz2.BZ2Decompressor), (b"\xfd7zXZ", lzma.LZMADecompressor), (b"x", zlib.decompressobj))


class Bytes:
    """The bytes of a text from ``at`` on, one a character (latin-1), handed out in growing pieces; or plain bytes."""

    def __init__(self, source: str | bytes, at: int = 0):
        self.source, self.at, self.step = source, at, 1 << 10

    def head(self, n: int = 8) -> bytes:
        got = self.source[self.at : self.at + n]
        return got if isinstance(got, bytes) else got.encode("latin-1", "replace")

    def next(self) -> bytes:
        got = self.head(self.step)
        self.at += len(got)
        self.step = min(self.step * 4, 1 << 20)
        return got


def _members(source: Bytes) -> Iterator[bytes]:
    """Pieces of what the members or streams of the source hold, in turn; the source is left behind the last complete one.

    A stream that ends early or breaks gives what comes before.
    """
    while (make := next((make for magic, make in _PACKED if source.head().startswith(magic)), None)) is not None:
        one, began, data = make(), source.at, b""
        try:
            while not one.eof:
                if not data and getattr(one, "needs_input", True):
                    data = source.next()
                    if not data:
                        if hasattr(one, "flush") and (got := one.flush()):
                            yield got
                        break
                got = one.decompress(data, MAX_LAYER)
                data = getattr(one, "unconsumed_tail", b"")
                if got:
                    yield got
        except (zlib.error, OSError, EOFError, lzma.LZMAError):
            pass
        if not one.eof:
            source.at = began
            return
        source.at -= len(one.unused_data)
        while source.head(1) == b"\0":  # members may be padded
            source.at += 1


def _unpacked(source: Bytes) -> Iterator[str]:
    """The text of compressed bytes in windows; none if they are not compressed."""
    hold, fresh, inside = bytearray(), False, 0
    for got in _members(source):
        hold += got
        fresh = True
        if len(hold) >= MAX_LAYER + OVERLAP:
            yield _window(bytes(hold), inside)
            del hold[:-OVERLAP]
            fresh, inside = False, 1
    if fresh:
        yield _window(bytes(hold), inside)


def _window(raw: bytes, inside: int) -> str:
    """A window's text; characters cut at its edges are whole in the next window or the one before."""
    if _MAGIC.match(raw[:8].decode("latin-1")):
        return raw.decode("latin-1")
    skip = 0
    while inside and skip < 3 and skip < len(raw) and raw[skip] & 0xC0 == 0x80:
        skip += 1
    try:
        return codecs.getincrementaldecoder("utf-8")().decode(raw[skip:])
    except UnicodeDecodeError:
        return raw.decode("latin-1")


def _decoded(raw: bytes) -> tuple[str, bool]:
    """The text of the bytes, UTF-8 or else Latin-1 (which loses none), and whether it was UTF-8."""
    try:
        return raw.decode("utf-8"), True
    except UnicodeDecodeError:
        return raw.decode("latin-1"), False


def _base64_layers(layer: Layer):
    runs = {m.span(): m for pattern in _BASE64 for m in pattern.finditer(layer.text)}
    for _, m in sorted(runs.items()):
        run = m[0].rstrip("=")
        if len(run) % 4 == 1:
            run = run[:-1]
        try:
            raw = base64.b64decode(run + "=" * (-len(run) % 4), altchars=b"-_" if "-" in run or "_" in run else None)
        except (binascii.Error, ValueError):
            continue
        source = Bytes(raw)
        for inner in _unpacked(source):
            yield Layer(inner, at=layer.span(m.start(), m.end()))
        if source.at < len(raw):
            text, wide = _decoded(raw)
            cells = Runs()
            if not wide or len(text) == len(raw):
                cells.add(len(text), m.start(), num=4, den=3)
            else:
                at = 0
                for ch in text:
                    size = len(ch.encode("utf-8"))
                    cells.add(1, m.start(), size, 4, 3, at)
                    at += size
            yield layer.part(text, cells)


def _packed_layers(layer: Layer):
    done = 0
    for m in _MAGIC.finditer(layer.text):
        if m.start() < done:
            continue  # inside members that are unpacked already
        source = Bytes(layer.text, m.start())
        for inner in _unpacked(source):
            yield Layer(inner, at=layer.span(m.start(), len(layer.text)))
        done = source.at


def unwrap(layer: Layer):
    """The layers directly under this one."""
    text = layer.text
    if "%" in text and (got := _replaced(layer, _PERCENT, _percent)):
        yield got
    if ("\\" in text or "&#" in text) and (got := _replaced(layer, _UNICODE, _unicode)):
        yield got
    yield from _base64_layers(layer)
    yield from _packed_layers(layer)


def scan(text: str) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """Base spans, and those of all layers together (each once, in order)."""
    base = find(text)
    every = set(base)
    seen = {hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=16).digest()}
    todo = deque([Layer(text)])
    while todo:
        for inner in unwrap(todo.popleft()):
            if not inner.text:
                continue
            mark = hashlib.blake2b(inner.text.encode("utf-8", "surrogatepass"), digest_size=16).digest()
            # the same decoded text elsewhere in the document is a layer of its own, so its place counts too
            if (mark, at := inner.span(0, len(inner.text))) in seen:
                continue
            if mark in seen and at == (0, len(text)):
                continue  # decoding came back to an outer layer
            seen |= {(mark, at), mark} if at == (0, len(text)) else {(mark, at)}
            every |= {(kind, *inner.span(s, e)) for kind, s, e in find(inner.text)}
            todo.append(inner)
    return base, sorted(every, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def listed(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def row(text: str) -> tuple:
    base, every = scan(text)
    n = [sum(k == kind for k, _, _ in base) for kind in KINDS]
    return *n, hashlib.sha256(listed(base).encode()).hexdigest(), listed(every)


def secret_spans(docs: DataFrame) -> DataFrame:
    """One row per document: base counts by kind, hash of the base spans, all spans with those of decoded layers."""
    return map_texts(texts_of(docs), row, "n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(text: str) -> str:
    """The text with each stretch covered by spans replaced by one mark naming its first kind."""
    _, spans = scan(text)
    out, at = [], 0
    for kind, s, e in spans:
        if s >= at:
            out += [text[at:s], f"[{kind}]"]
        at = max(at, e)
    return "".join([*out, text[at:]]) if spans else text


def redacted(docs: DataFrame) -> DataFrame:
    """The documents (all their columns) with the secrets of their texts replaced; null texts stay null."""
    where = docs.columns.index("text")
    schema = to_arrow_schema(docs.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = [t if t is None else redact(t) for t in batch.column(where).to_pylist()]
            yield from_columns([*batch.columns[:where], texts, *batch.columns[where + 1 :]], schema)

    return docs.mapInArrow(run, docs.schema)
