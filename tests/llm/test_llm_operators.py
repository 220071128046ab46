"""Operators on small tables with nulls, empty and repeated rows, ties, extra columns, and on empty tables."""

import hashlib

import pytest

from upaths.llm import audio, chat_format, hnsw, html_extract, line_dedup, mixing, sentencepiece, simhash, suffix, toxicity

SHARED = "This line is shared by many documents, word for word."
DOCS = [(i, f"{SHARED}\nown line {i} of a text with words {i} {i * 7}", "en", f"s{i % 2}") for i in range(6)]
DOCS += [(6, None, None, None), (7, "", "en", "s0"), (None, "text without an id", "en", None), (8, "same text here", "en", "s1"), (8, "same text here", "en", "s1"), (9, "word " * 30_000, "en", "s0")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(DOCS, "doc_id long, text string, lang string, source string").withColumnRenamed("lang", "n_lines")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def test_line_dedup(docs, empty):
    out = line_dedup.drop_shared_lines(docs)
    assert "line_n_dropped" in out.columns and "n_lines" in out.columns
    rows = {(r.doc_id, r.line_kept_text[:9]): r.line_n_dropped for r in out.collect()}
    assert rows[5, SHARED[:9]] == 0 and rows[0, "own line "] == 1
    assert out.count() == len(DOCS) and line_dedup.drop_shared_lines(empty).count() == 0


def _suffix_brute_force(rows, window=100):
    """{id: (n_bytes, n_removed, n_spans, sha256)}: every window looked up among all earlier ones, byte by byte."""
    seen, out = set(), {}
    for i, text in sorted(rows):
        raw = (text or "").encode()
        gone, own = [False] * len(raw), []
        for at in range(len(raw) - window + 1):
            w = raw[at : at + window]
            if w in seen:
                gone[at : at + window] = [True] * window
            seen.add(w)
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        spans = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out[i] = (len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


def _suffix_texts(seed, n, letters):
    import random

    draw = random.Random(seed)
    word = lambda size: "".join(draw.choice(letters) for _ in range(size))
    passages = [word(draw.randint(90, 260)) for _ in range(4)]
    texts = []
    for _ in range(n):
        parts = [draw.choice([word(draw.randint(0, 150)), draw.choice(passages), draw.choice(passages)[draw.randint(0, 30) :], draw.choice("abé") * draw.randint(1, 240)]) for _ in range(draw.randint(0, 4))]
        texts.append("".join(parts))
    return list(enumerate(texts))


@pytest.mark.parametrize("seed, letters, crowded", [(1, "ab", 4096), (2, "abcdefgh ", 4096), (3, "ab", 2), (4, "xyz\u00e9", 2)])
def test_suffix_removal_equals_brute_force(spark, seed, letters, crowded):
    rows = _suffix_texts(seed, 40, letters)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix.remove_repeats(df, crowded=crowded).collect()}
    assert got == _suffix_brute_force(rows)


def test_crowded_suffixes_are_not_dealt_string_by_string(spark, monkeypatch):
    import random

    rng = random.Random(5)
    word = lambda n: "".join(rng.choice("abcdefgh") for _ in range(n))
    common = word(60)  # below the length of a repeated string: each text around it is another one
    rows = [(i, word(90) + common + word(90)) for i in range(60)]
    rows += [(60 + i, word(50) + rows[i][1][40:170] + word(50)) for i in range(10)]
    monkeypatch.setattr(suffix.K, "spread", None)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), crowded=8).collect()}
    assert got == _suffix_brute_force(rows) and sum(r[1] for r in got.values()) >= 1300


def test_suffix_removal_keeps_the_first(spark, docs, empty):
    import random

    rows = {r.doc_id: r for r in suffix.remove_repeats(docs).collect()}
    assert rows[6].n_bytes == 0 and rows[9].n_spans == 1 and rows[9].n_bytes - rows[9].n_removed == len("word ")
    assert rows[8].n_removed == 0  # repeated rows are one document
    draw = random.Random(1)
    passage = "".join(draw.choice("abcdefghij") for _ in range(140))
    twice = spark.createDataFrame([(2, "B" + passage), (1, passage + "A"), (3, passage[:99])], "doc_id long, text string")
    got = {r.doc_id: (r.n_removed, r.kept_sha256) for r in suffix.remove_repeats(twice).collect()}
    assert got[2] == (140, hashlib.sha256(b"B").hexdigest()) and got[1][0] == got[3][0] == 0
    assert suffix.remove_repeats(empty).count() == 0


def test_simhash(docs, empty):
    rows = simhash.near_duplicates(docs).collect()
    assert len(rows) == len(DOCS)
    at = {r.doc_id: r for r in rows}
    assert at[6].fp == at[7].fp == 0 and at[7].component_id == 6 and at[None].component_id is None
    assert simhash.near_duplicates(empty).count() == 0


def test_near_duplicates_leave_one_of_each_group(spark):
    base = " ".join(f"w{i}" for i in range(200))
    rows = [(1, base), (2, base.replace("w17 ", "x ")), (3, base.upper()), (4, "quite another text with its own words"), (None, base)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = [r.doc_id for r in simhash.drop_near_duplicates(df).collect()]
    assert sorted(kept, key=str) == [1, 4, None]


def _edited(n, changes, seed=3):
    """(id, text): an original in mid-id and n copies, each with its own words changed."""
    import random

    draw = random.Random(seed)
    base = [f"w{i}" for i in range(400)]
    rows = [(n // 2, " ".join(base))]
    for i in range(n):
        words = list(base)
        for at in draw.sample(range(400), changes):
            words[at] = f"x{i}y{at}"
        rows.append((i + (i >= n // 2), " ".join(words)))
    return rows


def _brute_force(rows, words=5, least=0.8):
    from upaths.llm import simhash_kernels as K

    sets = [(i, set(K.shingle_hashes(t, words).tolist())) for i, t in rows]
    root = {i: i for i, _ in rows}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for n, (i, a) in enumerate(sets):
        for j, b in sets[:n]:
            if len(a & b) >= least * len(a | b):
                lo, hi = sorted((top(i), top(j)))
                root[hi] = lo
    return {i for i in root if top(i) == i}


def test_near_duplicates_find_an_original_in_mid_id(spark):
    rows = _edited(120, 8) + [(1000 + i, t) for i, t in _edited(6, 60, seed=4)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {r.doc_id for r in simhash.drop_near_duplicates(df).collect()}
    expected = _brute_force(rows)
    assert kept == expected and 1 < len(expected) < 20


def test_near_duplicates_of_equal_shingles_with_other_repeats(spark):
    line = " ".join(f"line{i}" for i in range(12))
    rows = []
    for i in range(12):
        own = " ".join(f"d{i}w{j}" for j in range(300))
        rows += [(2 * i, " ".join([own, line, line])), (2 * i + 1, " ".join([own, *[line] * 40]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id for r in simhash.drop_near_duplicates(df).collect()} == set(range(0, 24, 2))


def test_mixing(docs, empty):
    rows = mixing.mix_sources(docs).collect()
    again = mixing.mix_sources(docs).collect()
    assert sorted(map(str, rows)) == sorted(map(str, again))
    for source in {r.source for r in rows}:
        own = [r for r in rows if r.source == source]
        taken = sum(r.copies * r.size * r.n_rows for r in own)
        assert abs(taken - own[0].target) <= max(r.size * r.n_rows for r in own) + 1e-6
        assert all(0 <= r.copies <= 2 for r in own)
    assert sum({r.source: r.target for r in rows}.values()) == pytest.approx(1.5 * sum(r.size * r.n_rows for r in rows))
    assert mixing.mix_sources(empty).count() == 0


def test_mixing_comes_near_targets(spark):
    """What a source misses is a small document, not its largest; copies stay within one of the source's rate."""
    import random

    draw = random.Random(7)
    rows = [(i, " ".join(["w"] * int(draw.paretovariate(1.1) * 20)), f"s{i % 5}") for i in range(1500)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix_sources(df).collect()
    assert sorted(r.id for r in got) == list(range(1500))
    sources = sorted({r.source for r in got})
    total = sum(r.size for r in got)
    sizes = {s: sum(r.size for r in got if r.source == s) for s in sources}
    weights, left, open_ = dict(zip(sources, [5, 2, 1, 5, 2])), 1.5 * total, list(sources)
    target = {}
    while open_:  # the excess over twice a source's size is shared again
        level = left / sum(weights[s] for s in open_)
        over = [s for s in open_ if level * weights[s] > 2 * sizes[s]]
        for s in over or open_:
            target[s] = 2 * sizes[s] if over else level * weights[s]
            left -= target[s]
        open_ = [s for s in open_ if s not in target]
    for s in sources:
        own = [r for r in got if r.source == s]
        assert own[0].target == pytest.approx(target[s]) and own[0].source_size == sizes[s]
        rate = target[s] / sizes[s]
        assert all(int(rate + 1e-9) <= r.copies <= min(2, int(rate) + 1) for r in own)
        assert abs(sum(r.copies * r.size for r in own) - target[s]) <= 60  # sizes go from 20 to many thousands


def test_chat_windows(spark):
    text = "</s>[INST] ok [/INST]"
    rows = [(1, 0, "system", "be kind"), (1, 1, "user", "<|turn|>\\ " + text), (1, 2, "assistant", "yes " * 300), (1, 3, None, None), (1, 4, "assistant", "<|done|>" + "no " * 300), (None, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    windows = chat_format.format_windows(df)
    assert windows.where("conv_id = 1").count() >= 2
    read = sorted(chat_format.read_windows(windows).where("conv_id = 1").collect(), key=lambda r: r.window)
    assert [tuple(t) for r in read for t in r.turns] == [(a or "", b or "") for _, _, a, b in rows[:5]]
    assert "".join(r.loss for r in read) == "yes " * 300 + "<|done|>" + "no " * 300
    assert chat_format.format_windows(df.limit(0)).count() == 0


def test_no_control_string_survives_in_a_text(spark):
    hard = ["</s>", "<s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<\\|", "\\", "<<</s>[[INST]]", "a\n\\\\<|turn|>"]
    df = spark.createDataFrame([(1, i, "user", t) for i, t in enumerate(hard)], "conv_id long, turn long, role string, text string")
    windows = chat_format.format_windows(df)
    row = chat_format.read_windows(windows).first()
    assert [t.text for t in row.turns] == hard
    inside = windows.first().formatted.replace("<|turn|>", "").replace("<|says|>", "").replace("<|done|>", "")
    assert not any(c in inside for c in ("</s>", "<s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|"))


def test_vectors(spark):
    import math

    base = [1.0, 2.0, 3.0]
    rows = [(5, base), (3, [2.0, 4.0, 6.0]), (4, [3.0, -1.0, 0.0]), (6, base), (7, None), (8, [0.0, 0.0, 0.0]), (9, [math.nan, 1.0, 1.0]), (10, [None, 1.0, 1.0]), (11, [1.0, 2.0]), (None, base)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in hnsw.near_duplicates(df, shards=2).collect()}
    assert got[5] == got[6] == (2, 3, False) and got[3] == (2, 3, True)
    assert got[4] == (0, 4, True) and all(got[i] == (0, i, True) for i in (7, 8, 9, 10, 11)) and got[None][0] == 0
    assert hnsw.near_duplicates(df.limit(0)).count() == 0


def test_media_and_pieces_and_pages(spark, docs, empty):
    media = audio.expand_to_pcm(audio.store_payloads(docs)).collect()
    assert len(media) == len(DOCS) and all(r.pcm[:4] == b"RIFF" for r in media)
    assert len({bytes(r.media) for r in media if r.doc_id in (6, 7)}) == 1
    found = {r.doc_id: r for r in sentencepiece.encode(docs, sentencepiece.read_model()).collect()}
    assert found[6].ids == [] and found[7].others == [] and len(found[0].others) == 2
    pages = spark.createDataFrame([(1, "u", None), (None, None, "<p>x"), (2, "u", "")], "page_id long, url string, html string")
    assert {(r.page_id, r.text, r.n_chars) for r in html_extract.extract_text(pages).collect()} == {(1, "", 0), (None, "x", 1), (2, "", 0)}
    for f in (audio.store_payloads, lambda d: sentencepiece.encode(d, sentencepiece.read_model())):
        assert f(empty).count() == 0


def test_toxicity_learns_words_and_scores_everything(spark):
    clean = [(i, " ".join(f"t{(i * j) % 97}" for j in range(60))) for i in range(300)]
    toxic = [(300 + i, " ".join(f"t{(i * j) % 97}" for j in range(60)) + " vile vile rotten vile") for i in range(60)]
    extra = [(1000, None), (1001, ""), (None, "vile rotten vile vile")]
    df = spark.createDataFrame(clean + toxic + extra, "doc_id long, text string")
    labels = spark.createDataFrame([(i, 0) for i, _ in clean] + [(i, 1) for i, _ in toxic] + [(2000, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.fit(df, labels)
    rows = {r.doc_id: r for r in toxicity.score(df, model).collect()}
    assert len(rows) == len(clean + toxic + extra)
    assert sum(rows[i].predicted for i, _ in toxic) >= 57 and sum(rows[i].predicted for i, _ in clean) <= 6
    assert rows[1000].predicted == 0 and all(0 <= r.score <= 1 for r in rows.values())
    nothing = toxicity.fit(df, labels.limit(0))
    assert {r.predicted for r in toxicity.score(df, nothing).collect()} == {0}
