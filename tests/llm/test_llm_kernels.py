"""Kernels of the training-data operators against brute force."""

import random

import numpy as np
import pytest

from upaths.llm import audio_kernels, hnsw_kernels, html_kernels, sentencepiece_kernels, simhash_kernels, suffix_kernels, toxicity_kernels

MODEL = "/opt/tokenizers/piece_bpe_32k.model"


def test_all_maximal_segments():
    def brute(v):
        out = []

        def rec(lo, hi):
            best = None
            for i in range(lo, hi):
                total = 0.0
                for j in range(i, hi):
                    total += v[j]
                    if total > 1e-12 and (best is None or total > best[2] + 1e-12):
                        best = (i, j + 1, total)
            if best:
                rec(lo, best[0])
                out.append(best[:2])
                rec(best[1], hi)

        rec(0, len(v))
        return out

    r = random.Random(1)
    for _ in range(300):
        v = [r.choice([-3, -2, -1, 1, 2, 3]) + r.random() * 1e-3 for _ in range(r.randint(0, 14))]
        assert [s[:2] for s in toxicity_kernels.segments(np.array(v, float))] == brute(v)


def test_segments_take_linear_time():
    import time

    drifting = np.tile([1.0, 0.5, -0.2, 0.3], 25_000) + np.arange(100_000) * 1e-9
    falling = np.tile([-1.0, -0.4, -0.7, 1.0], 25_000)
    for v in (drifting, falling, -falling, np.ones(100_000)):
        began = time.perf_counter()
        found = toxicity_kernels.segments(v)
        assert time.perf_counter() - began < 3 and found and all(a < b for a, b, _ in found)


def test_extreme_value_constant_is_recovered():
    r = np.random.default_rng(1)
    n = r.integers(50, 5000, 20_000)
    best = (np.log(0.2 * n) + r.gumbel(size=20_000)) / 0.7
    assert toxicity_kernels.fit_extremes(best, n, 0.7) == pytest.approx(0.2, rel=0.05)


def test_close_pairs_are_all_pairs_within_the_radius():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    fps = np.unique(np.concatenate([base ^ (np.uint64(1) << np.uint64(rng.integers(0, 64))) for _ in range(5)] + [base]))
    got = {tuple(sorted(p)) for i, j in simhash_kernels.close_pairs(fps, 2, simhash_kernels.splitmix(16, 9)) for p in zip(i.tolist(), j.tolist())}
    want = {(i, j) for i in range(len(fps)) for j in range(i + 1, len(fps)) if bin(int(fps[i] ^ fps[j])).count("1") <= 2}
    assert got == want


def test_n_best_is_exact_and_decoding_returns_the_text():
    v = sentencepiece_kernels.Vocabulary(open(MODEL, "rb").read())

    def brute(t):
        out = []

        def rec(i, s):
            if i == len(t):
                out.append(s)
                return
            for j in range(i + 1, min(len(t), i + v.longest) + 1):
                hit = v.pieces.get(t[i:j])
                if hit:
                    rec(j, s + hit[1])
                elif j == i + 1:
                    rec(j, s + v.unknown)

        rec(0, 0)
        return sorted(out, reverse=True)

    r = random.Random(5)
    enc = sentencepiece_kernels.Encoder(v, 4)
    for _ in range(60):
        text = " ".join("".join(r.choice("theanrioßé☃") for _ in range(r.randint(1, 3))) for _ in range(r.randint(1, 4)))
        chunks = sentencepiece_kernels.chunks_of(v, text)
        enc.learn(set(chunks))
        ids, more = enc.encode(chunks)
        want = brute("".join(chunks))
        assert [m[0] for m in more] == [want[0] - s for s in want[1:4]]
        assert sentencepiece_kernels.decode(v, np.frombuffer(ids, np.int32)) == text
    for text in ("a▁b  c\n\n d\te ", "▁", " ", "\U0010ffff", "日本\x00", "x" * 5000):
        chunks = sentencepiece_kernels.chunks_of(v, text)
        enc.learn(set(chunks))
        assert sentencepiece_kernels.decode(v, np.frombuffer(enc.encode(chunks)[0], np.int32)) == text
    assert sentencepiece_kernels.chunks_of(v, "") == sentencepiece_kernels.chunks_of(v, None) == []


def _scalar_adpcm(coded):
    out, size = [], audio_kernels.CODED
    for at in range(0, len(coded), size):
        raw = coded[at : at + size]
        value, index = int.from_bytes(raw[:2], "little", signed=True), min(88, raw[2])
        out.append(value)
        for byte in raw[4:]:
            for code in (byte & 15, byte >> 4):
                step = int(audio_kernels.STEPS[index])
                move = step >> 3
                move += step * bool(code & 4) + (step >> 1) * bool(code & 2) + (step >> 2) * bool(code & 1)
                value = max(-32768, min(32767, value - move if code & 8 else value + move))
                index = max(0, min(88, index + int(audio_kernels.INDEX_MOVES[code & 7])))
                out.append(value)
    return out


def test_adpcm_blocks_equal_a_scalar_decoder():
    coded = bytes(np.random.default_rng(2).integers(0, 256, audio_kernels.CODED * 3, dtype=np.uint8))
    assert audio_kernels.decode_adpcm(coded).tolist() == _scalar_adpcm(coded)


@pytest.mark.parametrize("codec", ["mulaw", "alaw", "ima_adpcm"])
def test_wav_round_trip(codec):
    data = bytes(range(192)) * 3
    coded = audio_kernels.wrap(codec, data)
    assert audio_kernels.unwrap(codec, coded) == data
    assert audio_kernels.from_wav(audio_kernels.to_wav(codec, coded)) == (codec, 8000, coded)
    assert audio_kernels.encode_mulaw(audio_kernels.MULAW)[0:1] == b"\x00"


@pytest.mark.parametrize("to", [8000, 16000, 11025, 4000])
def test_many_sounds_expand_like_each_alone(to):
    r = random.Random(5)
    wavs, plain = [], []
    for k in range(12):
        codec = ("mulaw", "alaw", "ima_adpcm")[k % 3]
        data = bytes(r.randrange(256) for _ in range(192 * r.randint(1, 4)))
        coded = audio_kernels.wrap(codec, data)
        wavs.append(audio_kernels.to_wav(codec, coded))
        x = _scalar_adpcm(coded) if codec == "ima_adpcm" else [int((audio_kernels.MULAW if codec == "mulaw" else audio_kernels.ALAW)[b]) for b in data]
        y = []
        for at in range(len(x) * to // 8000):
            i, part = divmod(at * 8000, to)
            y.append(x[i] + (x[min(i + 1, len(x) - 1)] - x[i]) * part // to)
        plain.append(y)
    got = audio_kernels.expand_many(wavs, to)
    sounds = [np.frombuffer(audio_kernels.from_wav(w)[2], "<i2").tolist() for w in got]
    assert sounds == plain
    said = audio_kernels.describe(np.concatenate([np.array(s, np.int16) for s in plain]), [len(s) for s in plain])
    for text, y in zip(said, plain):
        crossings = sum((a >= 0) != (b >= 0) for a, b in zip(y, y[1:]))
        assert text == f"samples={len(y)};peak={max(map(abs, y))};rms={int((sum(v * v for v in y) / len(y)) ** 0.5)};crossings={crossings}"


def test_radix_groups_are_the_repeated_windows():
    r = random.Random(4)
    for letters in ("ab", "abcdefgh"):
        seed = bytes(ord(r.choice(letters)) for _ in range(400))
        raw = np.frombuffer(b"".join(seed[k : k + r.randint(100, 180)] for k in (r.randint(0, 200) for _ in range(30))) + b"a" * 250, np.uint8)
        at = np.arange(len(raw) - 99)
        part = at % 2
        idx, group = suffix_kernels.radix_groups(raw, at, part)
        got = {}
        for i, g in zip(idx.tolist(), group.tolist()):
            got.setdefault(g, set()).add(i)
        want = {}
        for i in at.tolist():
            want.setdefault((i % 2, raw[i : i + 100].tobytes()), set()).add(i)
        assert sorted(map(sorted, got.values())) == sorted(sorted(v) for v in want.values() if len(v) > 1)


def test_html_keeps_the_article_only():
    page = """<html><head><title>x</title></head><body><div id="cookie-banner">We use cookies</div><header><a href=/>Site</a></header>
    <nav><ul><li>a<li>b</ul></nav><div class="layout with-sidebar"><div class="post"><h1>Title &eacute; &amp; more</h1>
    <p>First paragraph with a good deal of text, and more of it so that it is long enough.<p>Second  paragraph
    that goes on for a while, in order to be content.</p></div><div class="sidebar"><p>Related links and so on that are rather long text.</p></div>
    <div id="comments"><p>I am a reader with a long comment which says many words to look like text.</p></div></div><footer>(c)</footer></body></html>"""
    assert html_kernels.extract(page) == (
        "Title é & more\n\nFirst paragraph with a good deal of text, and more of it so that it is long enough.\n\n"
        "Second paragraph that goes on for a while, in order to be content."
    )
    assert html_kernels.extract(None) == html_kernels.extract("") == html_kernels.extract("<script>x</script>") == ""


def test_html_without_marks_keeps_short_paragraphs():
    long = "A sentence with enough words to count as running text, and then some more of them to be sure. " * 3
    page = f"""<body><nav><a href=/>Home</a> <a href=/x>More</a></nav><form id=all><div class="content-with-sidebar"><h1>Title</h1><p>{long}</p><p>Short.</p>
    <ul><li>one<li>two</ul><p>{long}</p></div></form><footer>(c) us</footer></body>"""
    text = html_kernels.extract(page).split("\n\n")
    assert text[-4:] == ["Short.", "one", "two", long.strip()] and long.strip() in text[:2] and "(c) us" not in text and not any("Home" in t for t in text)


def test_html_nesting_and_length_take_linear_time():
    import time

    for page in ("<div><p>" * 40_000 + "text", "<p>" * 60_000 + "a", "<b><i>x" * 40_000, "<article><p>" + "word &amp; " * 200_000 + "</article>", "</div>" * 50_000 + "<p>x"):
        began = time.perf_counter()
        html_kernels.extract(page)
        assert time.perf_counter() - began < 10


def test_graph_index_finds_nearly_all_links():
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(60, 64))
    x = np.concatenate([c + 0.1 * rng.normal(size=(20, 64)) for c in centres])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    got = set()
    for i, j in hnsw_kernels.found_pairs(hnsw_kernels.Graph(x), x, x, 0.95):
        got |= set(zip(i.tolist(), j.tolist()))
    want = set(zip(*(a.tolist() for a in np.nonzero(x @ x.T >= 0.95))))
    assert got <= want and len(got) >= 0.99 * len(want)


def test_links_are_found_where_the_graph_does_not_lead_or_audits_fail():
    draw = np.random.default_rng(4)
    x = hnsw_kernels.unit(np.repeat(draw.normal(size=(300, 24)), 4, axis=0) + 0.02 * draw.normal(size=(1200, 24)))
    want = set(zip(*(a.tolist() for a in np.nonzero(x @ x.T >= 0.95))))

    def pairs(graph):
        out = [p for i, j in hnsw_kernels.found_pairs(graph, x, x, 0.95) for p in zip(i.tolist(), j.tolist())]
        assert len(out) == len(set(out))
        return set(out)

    cut = hnsw_kernels.Graph(x)
    for layer in cut.links:
        layer[layer >= 1000] = -1
    assert pairs(cut) == want
    blind = hnsw_kernels.Graph(x)
    blind.search = lambda q, ef: (np.full((len(q), ef), -1, np.int32), np.full((len(q), ef), -2, np.float32))
    assert pairs(blind) == want


def test_every_string_has_one_sample_at_the_same_offset():
    r = np.random.default_rng(1)
    core = bytes(r.integers(97, 101, 300, dtype=np.uint8))
    a, b = b"x" * 50 + core + b"tail" * 20, b"other start " * 9 + core
    doc, place, digit, span, left, right = suffix_kernels.anchors([a, b])
    cover = [set(), set()]
    for d, p, lo, hi in zip(doc, place, left, right):
        cover[d] |= set(range(p - lo, p + hi - 99))
    assert cover[0] == set(range(len(a) - 99)) and cover[1] == set(range(len(b) - 99))
    assert len(set(digit[doc == 0]) & set(digit[doc == 1])) >= 3


def test_pivot_counts_discard_no_similar_pair():
    import pyarrow as pa

    draw = np.random.default_rng(5)
    rows, similar = [], []
    for n in (1, 5, 50, 400, 30_000):
        for share in (0.0, 0.05, 0.105, 0.11, 0.12, 0.5):
            a = np.unique(draw.integers(0, 2**63, n, dtype=np.uint64))
            b = np.unique(np.concatenate([a[int(share * len(a)) :], draw.integers(0, 2**63, int(share * len(a)), dtype=np.uint64)]))
            both = len(np.intersect1d(a, b))
            similar.append(both >= 0.8 * (len(a) + len(b) - both))
            rows.append({"a": len(rows), "b": 0, "na": len(a), "nb": len(b), "ca": simhash_kernels.pivot_counts(a, 64).tobytes(), "cb": simhash_kernels.pivot_counts(b, 64).tobytes()})
    (kept,) = simhash_kernels.discard(0.8)([pa.RecordBatch.from_pylist(rows)])
    assert set(np.flatnonzero(similar)) <= set(kept.column("a").to_pylist()) and kept.num_rows < len(rows)


def test_chunks_in_use_are_not_searched_again_when_the_memory_is_full(monkeypatch):
    r = random.Random(7)
    v = sentencepiece_kernels.Vocabulary(open(MODEL, "rb").read())
    made = sorted({"".join(r.choice("theanrioßé☃日") for _ in range(r.randint(1, 48))) for _ in range(400)})[:120]
    asked, many = [], sentencepiece_kernels.scan_many
    monkeypatch.setattr(sentencepiece_kernels, "CACHE", 100)
    monkeypatch.setattr(sentencepiece_kernels, "BLOCK", 300)
    monkeypatch.setattr(sentencepiece_kernels, "scan_many", lambda v, chunks: asked.extend(chunks) or many(v, chunks))
    enc = sentencepiece_kernels.Encoder(v, 3)
    for part in (made[:40], made[40:80], made[80:], made[:40], made[20:40] + ["a" * 60]):
        enc.learn(part)
        for chunk in part:
            ids, gap = sentencepiece_kernels.scan(v, chunk)
            found, others = enc.encode([chunk])
            assert np.frombuffer(found, np.int32).tolist() == ids
            assert [loss for loss, _ in others[:1]] == ([gap] if gap < sentencepiece_kernels.NONE else [])
    assert len(asked) == len(set(asked)) == 120
