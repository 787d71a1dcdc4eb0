from __future__ import annotations

import base64
import bz2
import gzip
import hashlib
import lzma
import random
import re
import urllib.parse
import zlib

import pytest

from phrasecat.llm import secret_layers as L

KEY = "password=hunter2secret"


def slow_base(text):
    out = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        if len(m[2]) >= 6:
            out.append((m.start(), 0, "assign", m.end()))
    out += [(m.start(), 1, "access", m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, "hex", m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 24]
    return [(k, s, e) for s, _, k, e in sorted(out)]


@pytest.mark.parametrize(
    "text",
    ["", KEY, "secret=token:abcdefgh", 'API_KEY" : "abc_def.ghi', "aPiKeY=123456 token=12345", "AKIA" + "A" * 15, "AKIAAKIA" + "Z" * 16, "f" * 23, "xF" + "0a" * 12 + "G", "paſsword=abcdefg Key", "é" * 5 + KEY],
)
def test_base_equals_the_plain_patterns(text):
    assert L.find(text) == slow_base(text)


def whole(text, inner):
    """The span of ``inner`` in ``text``."""
    return text.index(inner), text.index(inner) + len(inner)


@pytest.mark.parametrize(
    "wrap",
    [
        lambda s: urllib.parse.quote(s, safe=""),
        lambda s: urllib.parse.quote(urllib.parse.quote(s, safe=""), safe=""),
        lambda s: "".join(f"\\u{ord(c):04x}" for c in s),
        lambda s: "".join(f"&#x{ord(c):x};" for c in s),
        lambda s: base64.b64encode(s.encode()).decode(),
        lambda s: base64.b64encode(base64.b64encode(s.encode())).decode(),
        lambda s: base64.b64encode(gzip.compress(s.encode())).decode(),
        lambda s: base64.urlsafe_b64encode(bz2.compress(s.encode())).decode(),
        lambda s: urllib.parse.quote(base64.b64encode(gzip.compress(base64.b64encode(s.encode()))).decode(), safe=""),
    ],
)
def test_layers_are_unwrapped_and_mapped(wrap):
    token = wrap(KEY)
    text = f"Über dem Text {token} steht nichts"
    base, every = L.scan(text)
    assert base == slow_base(text)
    extra = [x for x in every if x not in base]
    s, e = whole(text, token)
    assert any(k == "assign" and s <= a < b <= e for k, a, b in extra), (token, every)


def test_exact_map_through_url_and_base64():
    text = "x %70assword=hunter2secret y"
    assert ("assign", 2, 26) in L.scan(text)[1]
    inner = "abc " + KEY + " zz"
    text = "-- " + base64.b64encode(inner.encode()).decode()
    (span,) = [x for x in L.scan(text)[1] if x[0] == "assign"]
    assert span[1] == 3 + 4 * 4 // 3 and base64.b64encode(inner.encode()).decode()[span[1] - 3 : span[2] - 3]


def test_ends_on_cycles_and_garbage():
    for text in ("%25" * 50, "%2525252525", "\\u005c\\u0075005c", "A" * 4000, "QUFB" * 500, "\x1f\x8b\x08" + "q" * 50, "%ff%fe%00", "\\ud800 \\U00110000"):
        base, every = L.scan(text)
        assert set(base) <= set(every)
    nested = KEY
    for _ in range(25):
        nested = urllib.parse.quote(nested, safe="")
    assert any(k == "assign" for k, _, _ in L.scan(nested)[1])


def test_redact_and_query(spark, odd_docs, no_docs):
    assert L.redact(f"a {KEY} b") == "a [assign] b" and L.redact("nothing") == "nothing"
    rows = {r.doc_id: r for r in L.secret_spans(odd_docs).collect()}
    assert rows[1].base_sha256 == rows[2].base_sha256 == hashlib.sha256(b"").hexdigest() and rows[1].spans == ""
    assert L.secret_spans(no_docs).count() == 0
    assert L.redacted(odd_docs).columns == odd_docs.columns and L.redacted(odd_docs).filter("doc_id = 1").first().text is None


@pytest.mark.parametrize("pack", [zlib.compress, bz2.compress, lambda b: gzip.compress(b)[:9] + b"\x03" + gzip.compress(b)[10:], lambda b: b"~~?" + b])
def test_url_safe_layers_are_read_whole(pack):
    rng = random.Random(4)
    split = 0
    for _ in range(40):
        noise = "".join(rng.choice("ghijklmnopqrstuvwxyz ?~") for _ in range(300))
        token = base64.urlsafe_b64encode(pack(f"{noise} {KEY}".encode())).decode()
        split += bool(re.search("[A-Za-z0-9]{16}[A-Za-z0-9]*[-_]", token))
        assert any(k == "assign" for k, _, _ in L.scan(f"see {token} end")[1]), token
    assert split > 30
    assert any(k == "assign" for k, _, _ in L.scan("run_" + base64.b64encode(KEY.encode()).decode())[1])


@pytest.mark.parametrize("odd", ["\u00a0", "\u200b", "\u00ad", "\ufeff", "\f", "\x1b[31m", "\0", b"\xe9", b"\xff\xfe"])
@pytest.mark.parametrize("pack", [lambda b: b, gzip.compress, lambda b: base64.b64encode(b)])
def test_one_odd_character_does_not_hide_a_layer(odd, pack):
    raw = b"note:" + (odd if isinstance(odd, bytes) else odd.encode()) + KEY.encode() + b" end"
    token = base64.b64encode(pack(raw)).decode()
    found = [x for x in L.scan(f"a {token} z")[1] if x[0] == "assign"]
    assert found and all(2 <= s < e <= 2 + len(token) for _, s, e in found)


@pytest.mark.parametrize("pack", [gzip.compress, bz2.compress, lzma.compress, zlib.compress])
@pytest.mark.parametrize("at", [0, 1, 20, 41])
def test_all_members_and_windows_are_unpacked(pack, at, monkeypatch):
    parts = [f"part {i} nothing here. ".encode() for i in range(42)]
    parts[at] += KEY.encode() + b" "
    found = lambda raw: any(k == "assign" for k, _, _ in L.scan(f"see {base64.b64encode(raw).decode()} end")[1])
    assert found(b"".join(pack(p) for p in parts))
    # windows far smaller than the stream, their edges inside secrets and characters of two and three bytes
    monkeypatch.setattr(L, "MAX_LAYER", 100)
    monkeypatch.setattr(L, "OVERLAP", 40)
    for shift in range(0, 40, 3):
        text = b"." * shift + ("é€" * 30).encode() + b"".join(parts) + ("€é" * 60).encode()
        assert found(pack(text))


def spelt(rng, text):
    """The text with every character plain, percent-encoded, or escaped, and each character's stretch in the result."""
    out, cells, at = [], [], 0
    for ch in text:
        way = rng.randrange(4)
        piece = ch if way == 0 else urllib.parse.quote(ch, safe="") if way == 1 and not ch.isalnum() else f"\\u{ord(ch):04x}" if way == 2 else f"&#{ord(ch)};"
        out.append(piece)
        cells.append((at, at + len(piece)))
        at += len(piece)
    return "".join(out), cells


@pytest.mark.parametrize("seed", range(25))
def test_spans_of_layers_against_character_by_character_maps(seed):
    rng = random.Random(seed)
    pad = lambda: "".join(rng.choice("ab xyz.é€😀ß ") for _ in range(rng.randrange(30)))
    left, right = pad() + " ", " " + pad()
    token, cells = spelt(rng, KEY)
    first, last = cells[0][0], cells[-1][1]
    text = left + token + right
    assert ("assign", len(left) + first, len(left) + last) in L.scan(text)[1] or token == KEY
    # the same below base64: a character's stretch is that of the bytes it stands in
    raw = text.encode()
    begin, end = len(left.encode()) + len(token[:first].encode()), len(left.encode()) + len(token[:last].encode())
    outer = "## " + base64.b64encode(raw).decode() + " ##"
    spans = [x for x in L.scan(outer)[1] if x[0] == "assign"]
    assert ("assign", 3 + begin * 4 // 3, 3 + -(-end * 4 // 3)) in spans


def test_streams_that_stand_in_the_text_itself():
    for pack in (gzip.compress, zlib.compress, bz2.compress, lzma.compress):
        text = "x^2 and x^3: " + pack(KEY.encode()).decode("latin-1") + " end"
        assert any(k == "assign" and s == 13 for k, s, _ in L.scan(text)[1]), pack
    assert L.scan("x^2 + x\x9c " * 20_000)[1] == []


def test_a_secret_behind_twenty_megabytes_of_a_layer():
    token = base64.b64encode(gzip.compress(b"." * 20_000_000 + b" " + KEY.encode())).decode()
    assert any(k == "assign" for k, _, _ in L.scan(f"see {token} end")[1])


def test_a_long_text_with_escapes_stays_small():
    import subprocess
    import sys

    code = """
import resource, sys
from phrasecat.llm import secret_layers as L
text = ("plain words go on and on %41 é\\\\u0041 " * 600_000)[:20_000_000] + "p%61ssword=hunter2secret"
assert L.scan(text)[1] == [("assign", 20_000_000, 20_000_024)]
print(resource.getrusage(resource.RUSAGE_SELF).ru_maxrss // 1024)
"""
    done = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-500:]
    assert int(done.stdout) < 1000
