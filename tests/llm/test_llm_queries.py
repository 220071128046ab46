"""The registered queries and the pipeline on small tables, against plain Python versions of what they promise."""

import hashlib
import random
import re
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
import xxhash

import corpus_pipeline
from upaths.llm import audio_kernels, mixing, registry, sentencepiece, sentencepiece_kernels, toxicity, toxicity_kernels

SPACES = " \t\n\x0b\x0c\r"
PASSAGE = "every good story has a line that many other documents repeat word for word and never change at all"


def _documents():
    draw = random.Random(11)
    vocabulary = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(160):
        words = [draw.choice(vocabulary) for _ in range(draw.randint(3, 120))]
        if i % 8 == 3:
            words += "vile rotten hate vile filth rotten hate".split()
        text = " ".join(words)
        if i % 5 == 0:
            text += f"\n  {PASSAGE.upper() if i % 10 else PASSAGE}\t\nend {i}"
        rows.append((i, text, "en", f"s{i % 3}"))
    long = " ".join(draw.choice(vocabulary) for _ in range(30_000))
    base = " ".join(vocabulary[:200])
    rows += [(200, None, None, None), (201, "", "en", "s0"), (202, " \n\x0b ", "en", None), (203, long, "en", "s1"), (204, "one", "en", "s1"), (205, "ÉTÉ été   x", "fr", "s2")]
    rows += [(300 + i, base.replace("w17 ", f"x{i} "), "en", "s0") for i in range(4)] + [(310, base, "en", "s2"), (311, base, "en", "s1")]
    return rows


@pytest.fixture(scope="module")
def sf_dir(tmp_path_factory):
    out = tmp_path_factory.mktemp("tables")
    docs = pd.DataFrame(_documents(), columns=["doc_id", "text", "lang", "source"])
    docs["n_chars"] = docs["text"].map(lambda t: len(t) if t is not None else 0)
    pq.write_table(pa.Table.from_pandas(docs, preserve_index=False), out / "documents.parquet")
    labels = pd.DataFrame({"doc_id": range(160), "quality": 1, "toxic": [int(i % 8 == 3) for i in range(160)]})
    pq.write_table(pa.Table.from_pandas(labels, preserve_index=False), out / "labels.parquet")
    return str(out)


def test_op1_scores_every_row_and_learns_from_its_fold_only(spark, sf_dir, tmp_path):
    got = {r.doc_id: r for r in registry.QUERIES["op1_toxicity"](spark, sf_dir).collect()}
    rows = _documents()
    assert sorted(got) == sorted(r[0] for r in rows)
    assert all(got[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) and 0 <= got[i].score <= 1 and got[i].predicted == (got[i].score >= 0.7) for i in got)
    toxic = [i for i in range(160) if i % 8 == 3]
    assert sum(got[i].predicted for i in toxic) >= 0.8 * len(toxic) and sum(got[i].predicted for i in range(160) if i % 8 != 3) <= 3
    # labels of held-out rows turned round change nothing
    labels = pq.read_table(f"{sf_dir}/labels.parquet").to_pandas()
    held = labels["doc_id"].map(lambda i: zlib.crc32(str(i).encode()) % 3 == 1)
    labels.loc[held, "toxic"] = 1 - labels.loc[held, "toxic"]
    pq.write_table(pa.Table.from_pandas(labels, preserve_index=False), tmp_path / "labels.parquet")
    pq.write_table(pq.read_table(f"{sf_dir}/documents.parquet"), tmp_path / "documents.parquet")
    again = {r.doc_id: r.score for r in registry.QUERIES["op1_toxicity"](spark, str(tmp_path)).collect()}
    assert again == {i: r.score for i, r in got.items()}
    assert len({got[i].score for i in (310, 311)}) == 1  # equal texts


def test_op2_equals_brute_force(spark, sf_dir):
    from test_llm_operators import _suffix_brute_force

    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in registry.QUERIES["op2_suffix_dedup"](spark, sf_dir).collect()}
    assert got == _suffix_brute_force([r[:2] for r in _documents()])


def test_op4_decodes_every_text(spark, sf_dir):
    got = {r.doc_id: r for r in registry.QUERIES["op4_sentencepiece"](spark, sf_dir).collect()}
    assert {i: r.decoded_sha256 for i, r in got.items()} == {i: hashlib.sha256((t or "").encode()).hexdigest() for i, t, *_ in _documents()}


def test_op8_stores_every_payload(spark, sf_dir):
    got = {r.doc_id: r for r in registry.QUERIES["op8_media"](spark, sf_dir).collect()}
    for i, text, *_ in _documents():
        raw = (text or "").encode()
        data = raw + b" " * ((-len(raw)) % 192 if raw else 192)
        codec = audio_kernels.pick_codec(data)
        wav = audio_kernels.to_wav(codec, audio_kernels.wrap(codec, data))
        pcm = audio_kernels.expand_many([wav], 16000)[0]
        r = got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256) == (len(raw), len(data), hashlib.sha256(data).hexdigest())
        assert (r.tail_crc32, r.media_bytes, r.media_sha256) == (zlib.crc32(data[-16:]), len(wav), hashlib.sha256(wav).hexdigest())
        assert (r.pcm_bytes, r.pcm_sha256) == (len(pcm), hashlib.sha256(pcm).hexdigest()) and r.feature.startswith(f"codec={codec};rate=16000;samples=")
    assert len(got) == len(_documents()) and got[310][1:] == got[311][1:]


def _words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))


def _simhash(text):
    words = _words(text)
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    votes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in votes) > len(votes))


def _components(ids, linked):
    root = {i: i for i in ids}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for n, i in enumerate(ids):
        for j in ids[:n]:
            if linked(i, j):
                a, b = sorted((top(i), top(j)))
                root[b] = a
    return {i: top(i) for i in ids}


def test_op9_equals_brute_force(spark, sf_dir):
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in registry.QUERIES["op9_simhash"](spark, sf_dir).collect()}
    fps = {i: _simhash(t) for i, t, *_ in _documents()}
    near = _components(sorted(fps), lambda i, j: (fps[i] ^ fps[j]).bit_count() <= 2)
    assert got == {i: (f"{fps[i]:016x}", near[i]) for i in fps}


# ---- the pipeline --------------------------------------------------------------------------------------------------------

EXTRA = "doc_id long, text string, lang string, source string, n_chars long, n_lines string, kept_text string, copies int, gone long, component_id long, size string"


@pytest.fixture(scope="module")
def wide(spark):
    """Documents with nulls in every column, repeated rows, and columns that bear the operators' own names."""
    rows = [(*r, len(r[1] or ""), f"n{r[0]}", "mine", 3, 4, 5, "big") for r in _documents()]
    rows += [rows[5], rows[5], (None, rows[7][1], None, None, None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, EXTRA)


def _key(row):
    return tuple((v is None, str(v)) for v in row)


def _rows(df):
    return sorted(map(tuple, df.collect()), key=_key)


def test_stage_toxicity(spark, sf_dir, wide):
    model = toxicity.fit(wide, spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic"))
    scores = toxicity_kernels.Scores(model["scores"], model["default"], model["shift"])

    def score(text):
        f = toxicity_kernels.features(text, model, scores)
        return np.interp(toxicity_kernels.design(np.array([f[0]]), np.array([f[1]], float)) @ np.array(model["beta"]), *model["knots"])[0]

    out = corpus_pipeline.filter_toxic(spark, wide, sf_dir)
    assert out.columns == wide.columns
    assert _rows(out) == sorted((tuple(r) for r in wide.collect() if score(r.text) < 0.7), key=_key)
    assert corpus_pipeline.filter_toxic(spark, wide.limit(0), sf_dir).count() == 0


def test_stage_line_dedup(spark, sf_dir, wide):
    rows = [tuple(r) for r in wide.collect()]
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    key = lambda line: line.strip(SPACES).translate(lower)
    holders = {}
    for r in rows:
        for line in (r[1] or "").split("\n"):
            if len(key(line)) >= 40:
                holders.setdefault(key(line), set()).add(-(2**63) if r[0] is None else r[0])
    want = []
    for r in rows:
        own = -(2**63) if r[0] is None else r[0]
        kept = [x for x in (r[1] or "").split("\n") if not (len(holders.get(key(x), ())) >= 5 and own != max(holders[key(x)]))]
        text = "\n".join(kept)
        want.append((r[0], text, r[2], r[3], len(text), *r[5:]))
    out = corpus_pipeline.dedup_lines(spark, wide, sf_dir)
    assert out.columns == wide.columns and _rows(out) == sorted(want, key=_key) and want != rows
    assert corpus_pipeline.dedup_lines(spark, wide.limit(0), sf_dir).count() == 0


def _shingles(text, k=5):
    words = _words(text)
    return {" ".join(words[i : i + k]) for i in range(len(words) - k + 1)} or ({" ".join(words)} if words else set())


def test_stage_near_duplicates(spark, sf_dir, wide):
    rows = [tuple(r) for r in wide.collect()]
    sets = {r[0]: _shingles(r[1]) for r in rows if r[0] is not None}
    same = lambda a, b: not (a or b) or len(a & b) >= 0.8 * len(a | b)
    near = _components(sorted(sets), lambda i, j: same(sets[i], sets[j]))
    out = corpus_pipeline.dedup_documents(spark, wide, sf_dir)
    assert out.columns == wide.columns
    assert _rows(out) == sorted((r for r in rows if r[0] is None or near[r[0]] == r[0]), key=_key)
    assert corpus_pipeline.dedup_documents(spark, wide.limit(0), sf_dir).count() == 0


def test_stage_mixing(spark, sf_dir, wide):
    from collections import Counter

    taken = {(r.id, r.source, r.size): r.copies for r in mixing.mix_sources(wide).collect()}
    out = corpus_pipeline.mix(spark, wide, sf_dir)
    assert out.columns == wide.columns
    want = Counter()
    for r in wide.collect():
        n = taken[r.doc_id, r.source, len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))]
        if n:
            want[tuple(r)] += n
    assert Counter(map(tuple, out.collect())) == want
    assert corpus_pipeline.mix(spark, wide.limit(0), sf_dir).count() == 0


def test_stage_encoding(spark, sf_dir, wide):
    vocabulary = sentencepiece_kernels.Vocabulary(sentencepiece.read_model())
    out = corpus_pipeline.encode(spark, wide, sf_dir).collect()
    assert len(out) == wide.count() and all(r.n_pieces == len(r.ids) for r in out)
    texts = {r.doc_id: r.text for r in wide.collect()}
    assert all(sentencepiece_kernels.decode(vocabulary, np.array(r.ids, np.int32)) == (texts[r.doc_id] or "") for r in out if r.doc_id is not None)
    assert corpus_pipeline.encode(spark, wide.limit(0), sf_dir).count() == 0


def test_pipeline_is_its_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    got = corpus_pipeline.run(spark, sf_dir)
    flat = lambda df: sorted((r.doc_id, tuple(r.ids), tuple(r.losses)) for r in df.collect())
    assert flat(got) == flat(corpus_pipeline.encode(spark, docs, sf_dir))
    ids = {r[0] for r in flat(got)}
    toxic = {i for i in range(160) if i % 8 == 3}
    assert len(ids & toxic) <= 0.2 * len(toxic) and len(ids & {300, 301, 302, 303, 310, 311}) <= 1
