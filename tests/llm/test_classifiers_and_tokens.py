from __future__ import annotations

import re

import numpy as np
from phrasecat import _tokenizer_assets
import pytest
import tokenizers

from phrasecat.llm import quality_cnn as Q
from phrasecat.llm import token_counts as T
from phrasecat.llm import toxic_mil as X
from phrasecat.llm.labelled import held_out_measures, remainder_of

PATH = _tokenizer_assets.path("word_bpe_49k.json")
ODD = ["", " ", "ΑΣ ΟΔΥΣΣΕΥΣ Σ", "<|endoftext|>hi<|startoftext|> <|endoftext|", "aaaaaaaaaaaaaa aaaa aaaaaaa", "İstanbul 12345 don't they'll éa \x1c x\x1dy", "it's 'S 'LL  a b 　", "🙂🙂 𝔘 ﬁ ½ ٣", "a" * 5000, "é" * 300]


def test_counts_equal_the_library(spark, sf):
    texts = ODD + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    want = [len(e.ids) for e in tokenizers.Tokenizer.from_file(PATH).encode_batch(texts, add_special_tokens=False)]
    assert T.Counter(T.load_merger(PATH))(texts) == want
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in T.token_counts(docs, PATH, 2048).collect()}
    assert [got[i].n_tokens for i in range(len(texts))] == want and got[0].over_limit is False
    assert all(got[i].n_bytes == len(t.encode()) and got[i].over_limit == (want[i] > 2048) for i, t in enumerate(texts))


def test_counts_on_odd_tables(spark, odd_docs, no_docs):
    assert {r.n_tokens for r in T.token_counts(odd_docs, PATH, 10).filter("doc_id < 4").collect()} == {0}
    assert T.token_counts(no_docs, PATH, 10).count() == 0


def test_chunks_cover_every_byte():
    for size in (0, 1, 255, 256, 257, 448, 449, 5000):
        text = bytes(1 + i % 255 for i in range(size))
        chunks, counts = Q.chunks_of([b"", text])
        starts = list(Q.chunk_starts(size))
        assert counts.tolist() == [1, len(starts)] and (not size or starts[-1] + Q.CHUNK >= size)
        assert all(bytes(c[: min(Q.CHUNK, size - s)]) == text[s : s + Q.CHUNK] for c, s in zip(chunks[1:], starts, strict=True))


def test_gradients_agree_with_differences():
    rng = np.random.default_rng(0)
    chunks, counts, y = rng.integers(0, 256, (5, Q.CHUNK)).astype(np.uint8), np.array([2, 3]), np.array([0.0, 1.0], np.float32)
    n = lambda *s: rng.normal(0, 0.3, s).astype(np.float64)
    net = Q.Net(n(256, Q.DIM), n(Q.WIDTH * Q.DIM, Q.FILTERS), n(Q.FILTERS), n(3 * Q.FILTERS, Q.HIDDEN), n(Q.HIDDEN), n(Q.HIDDEN), n(1))

    def loss():
        win = np.ascontiguousarray(net.windows(chunks)).reshape(-1, Q.WIDTH * Q.DIM) @ net.filters
        r = np.tanh(win.reshape(5, Q.PLACES, Q.FILTERS).max(1) + net.shift)
        at = np.array([0, 2])
        pooled = np.hstack([np.maximum.reduceat(r, at), np.add.reduceat(r, at) / counts[:, None], np.minimum.reduceat(r, at)])
        p = net.head(pooled)[0]
        return -np.mean(y * np.log(p) + (1 - y) * np.log(1 - p))

    for p, g in zip(net.parameters(), Q.gradients(net, chunks, counts, y), strict=True):
        for k in np.argsort(-np.abs(g.ravel()))[:3]:
            old, e = p.flat[k], 1e-5
            p.flat[k] = old + e
            up = loss()
            p.flat[k] = old - e
            down = loss()
            p.flat[k] = old
            assert (up - down) / (2 * e) == pytest.approx(g.flat[k], rel=2e-2, abs=2e-5)


def measures(spark, made, label, parts, held):
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet").select("doc_id", label)
    rows = made.join(labels, "doc_id").collect()
    assert all(r.held_out == (remainder_of(r.doc_id, parts) == held) and r.predicted == int(r.score >= 0.3) for r in rows)
    out = [r for r in rows if r.held_out]
    return held_out_measures([r.score for r in out], [r[label] for r in out])


@pytest.mark.parametrize(("op", "label", "parts", "held", "least"), [(Q.quality, "quality", 5, 0, 0.95), (X.toxicity, "toxic", 4, 2, 0.95)])
def test_held_out(spark, op, label, parts, held, least):
    d = "/root/testdata/sf0.1"
    got = measures(spark, op(spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")), label, parts, held)
    print(label, got)
    assert got["accuracy"] >= least and got["auc"] >= 0.95


@pytest.mark.parametrize("op", [Q.quality, X.toxicity])
def test_odd_tables(spark, odd_docs, no_docs, op):
    labels = spark.createDataFrame([(2, 1, 0, 3), (4, 0, 1, 3), (4, 0, 1, 3), (5, 1, None, 3), (6, None, 0, 3), (None, 1, 1, 3)], "doc_id long, quality int, toxic int, source int")
    rows = op(odd_docs, labels).collect()
    assert len(rows) == 8 and all(0 <= r.score <= 1 for r in rows) and op(no_docs, labels).count() == 0
    assert len(op(odd_docs, labels.filter("false")).collect()) == 8
    assert len({r.score for r in rows if r.doc_id == 4}) == 1


def test_offending_sentence_is_found():
    rng = np.random.default_rng(1)
    words = [f"word{i}" for i in range(80)]
    texts, y = [], []
    for i in range(400):
        sentences = [" ".join(rng.choice(words, 7)) for _ in range(5)]
        bad = i % 3 == 0
        if bad:
            sentences[int(rng.integers(5))] += " vileterm" + "abc"[i % 2]
        texts.append(". ".join(sentences).encode())
        y.append(int(bad))
    model = X.fit(texts, np.array(y))
    text = "word1 word2 word3. word4 viletermb word5. word6 word7"
    (found,) = X.offending(model, text)
    assert "viletermb" in text[found[0] : found[1]] and "word1" not in text[found[0] : found[1]]
    assert X.offending(model, "") == []


def test_long_clean_texts_stay_clean_and_long_labelled_texts_are_learnt_from(spark, monkeypatch):
    rng = np.random.default_rng(2)
    words = [f"word{i}" for i in range(200)]

    def text(sentences, bad=False):
        out = [" ".join(rng.choice(words, 7)) for _ in range(sentences)]
        if bad:
            out[sentences // 2] += " vileterm"
        return ". ".join(out)

    # one toxic label in ten has no toxic word: noise that the bias must bear
    rows = [(i, text(400 if i % 10 == 1 else 12, i % 3 == 0 and i % 30 > 0), int(i % 3 == 0)) for i in range(600)]
    assert max(len(t) for _, t, _ in rows) > 16_384
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    seen = []
    plain = X.fit
    monkeypatch.setattr(X, "fit", lambda texts, y: seen.append(texts) or plain(texts, y))
    model = X.fitted(docs, labels)
    assert max(len(t) for t in seen[0]) > 16_384
    clean = text(60_000)
    assert len(clean) > 3_000_000
    cuts = [clean[:n].encode() for n in (100_000, 500_000, 1_000_000, len(clean))]
    assert (model.documents(X.bags(cuts)) < 0.3).all()
    assert (model.documents(X.bags([c + b". word1 vileterm word2" for c in cuts])) >= 0.3).all()
    monkeypatch.setattr(X, "TRAIN_TOTAL", {0: 1, 1: 5_000})
    X.fitted(docs, labels)
    assert sum(len(t) for t in seen[1]) < 100_000 and len(seen[1]) > 2


def plain_quality(net, text):
    """One text's score, window by window."""
    size = len(text)
    pooled = []
    for s in range(0, max(1, size - 64), 192):
        chunk = text[s : s + 256].ljust(256, b"\0")
        places = [np.concatenate([net.embed[x] for x in chunk[p : p + 8]]).astype(float) for p in range(0, 249, 2)]
        pooled.append((np.array(places) @ net.filters).max(0))
    r = np.tanh(np.array(pooled) + net.shift)
    hidden = np.tanh(np.concatenate([r.max(0), r.mean(0), r.min(0)]) @ net.inner + net.inner_shift)
    return 1 / (1 + np.exp(-(hidden @ net.outer + net.outer_shift[0])))


def test_quality_against_a_plain_forward_pass(spark, sf):
    from pyspark.sql import functions as F

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    # a fit by the same bounded sample, of few steps' worth: scores come from the net alone
    net = Q.fitted(docs, labels)
    rows = Q.quality(docs, labels).join(docs.select("doc_id", "text"), "doc_id").filter(F.length("text") < 3000).orderBy("doc_id").limit(25).collect()
    assert len(rows) == 25
    for r in rows:
        assert r.score == pytest.approx(plain_quality(net, r.text.encode()), abs=2e-4)
    long = b"".join(r.text.encode() for r in rows)
    assert Q.score_texts(net, [long, b""])[0] == pytest.approx(plain_quality(net, long), abs=2e-4)


def plain_toxicity(model, text):
    """One text's score, sentence by sentence and word by word."""
    strong = weak = 0.0
    for sentence in re.split(rb"[.!?\n\r]", text):
        words = re.findall(rb"[0-9A-Za-z\x80-\xff]+", sentence)
        if not words:
            continue
        z = model.bias
        for w in words:
            for part, salt in ((w, 0), (w[:4], 4), (w[:6], 6)):
                h = X.run_hashes(np.frombuffer(part, np.uint8), np.array([0]), np.array([len(part)]))
                z += model.weight[int((X.mix(h + np.uint64(salt)) >> np.uint64(64 - X.BITS))[0])]
        p = min(1 / (1 + np.exp(-z)), 1 - 1e-9)
        if p < X.WEAK:
            weak -= np.log1p(-p)
        else:
            strong -= np.log1p(-p)
    return 1 - np.exp(-(X.LEAK * (1 - np.exp(-weak / X.LEAK)) + strong))


def test_toxicity_against_a_plain_noisy_or(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = X.fitted(docs, labels)
    rows = X.toxicity(docs, labels).join(docs.select("doc_id", "text"), "doc_id").collect()
    assert len(rows) == 200
    for r in rows:
        assert r.score == pytest.approx(plain_toxicity(model, r.text.encode()), abs=1e-6)
