"""The near-dedup stage goes through SimHash first, and encoding keeps its working memory small."""

from upaths.llm import simhash
from upaths.llm import simhash_kernels as K


def test_the_stage_links_fingerprints(spark, monkeypatch):
    base = [f"w{i}" for i in range(300)]
    texts = [" ".join(base), " ".join([*base[:-1], "x"]), " ".join(f"q{i}" for i in range(300)), "", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    seen, link = [], simhash.link_fingerprints

    def kept(nodes, *more):
        seen.append({(r.node, r.fp) for r in nodes.collect()})
        return link(nodes, *more)

    monkeypatch.setattr(simhash, "link_fingerprints", kept)
    assert {r.doc_id for r in simhash.drop_near_duplicates(df).collect()} == {0, 2, 3}
    fps = {}
    for i, t in enumerate(texts):
        h = sorted(set(K.shingle_hashes(t, simhash.WORDS).tolist()))
        fps.setdefault(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)), i)
    signed = lambda f: f - 2**64 if f >> 63 else f
    assert seen == [{(i, signed(f)) for f, i in fps.items()}]


def test_texts_are_taken_in_slices():
    import random
    import tracemalloc

    import pyarrow as pa

    from upaths.llm import sentencepiece as S
    from upaths.llm import sentencepiece_kernels as SK

    r = random.Random(1)
    words = ["".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 12))) for _ in range(40_000)]
    batch = pa.record_batch({"doc_id": list(range(300)), "text": [" ".join(r.choice(words) for _ in range(700)) for _ in range(300)]})
    run = SK.encoded(S.read_model(), 3)
    list(run(iter([batch.slice(0, 1)])))
    tracemalloc.start()
    rows = sum(b.num_rows for b in run(iter([batch])))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == 300 and peak < 55e6  # 43 MB, 70 MB with slices and blocks of twice the size


def _near_texts(n=24):
    import random

    r = random.Random(3)
    base = [f"w{i}" for i in range(200)]
    texts = [" ".join("x" + str(r.random()) if r.random() < 0.012 else w for w in base) for _ in range(n)]
    return texts + [" ".join(f"q{i}-{k}" for i in range(150)) for k in range(8)] + [texts[0], "", None]


def test_a_few_texts_are_picked_without_a_shuffle_of_all(spark, monkeypatch):
    df = spark.createDataFrame(list(enumerate(_near_texts())), "doc_id long, text string")
    plans, keep = [], simhash.materialize

    def kept(frame, tag):
        if tag == "asked":
            plans.append(frame._jdf.queryExecution().sparkPlan().toString())
        return keep(frame, tag)

    monkeypatch.setattr(simhash, "materialize", kept)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # the ids are many
    try:
        simhash.similar_texts(df).collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert plans and all("SortMergeJoin" not in p and "BroadcastHashJoin" in p for p in plans)


def test_crowded_keys_and_many_ids_give_the_same_groups(spark, monkeypatch):
    df = spark.createDataFrame(list(enumerate(_near_texts())), "doc_id long, text string")
    want = sorted(map(tuple, simhash.similar_texts(df).collect()))
    sets = [set(K.shingle_hashes(t, simhash.WORDS).tolist()) for t in _near_texts()]
    top = list(range(len(sets)))
    for _ in sets:  # the smallest id that links of that similarity reach
        for i, a in enumerate(sets):
            top[i] = min(top[j] for j, b in enumerate(sets) if len(a & b) >= simhash.SIMILARITY * len(a | b))
    assert want == [(i, t) for i, t in enumerate(top) if top.count(t) > 1]
    monkeypatch.setattr(simhash, "CROWDED", 2)
    monkeypatch.setattr(simhash, "SENT_IDS", 0)
    assert sorted(map(tuple, simhash.similar_texts(df).collect())) == want
