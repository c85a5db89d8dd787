import random

import numpy as np

from edgeveil.llm import decontam

RNG = random.Random(3)
VOCABULARY = [f"w{i}" for i in range(600)]


def draw(n):
    return [VOCABULARY[min(int(RNG.paretovariate(0.6)), 599)] for _ in range(n)]


def altered(item, share):
    return ["other%d" % RNG.randrange(99) if RNG.random() < share else w for w in item]


def test_index_leaves_out_nothing_the_word_check_accepts():
    items = [draw(n) for n in (8, 15, 30, 33, 50, 64) for _ in range(12)]
    rng = np.random.default_rng(1)
    index, accepted = decontam.Index(items, {w: rng.random() for item in items for w in item}), 0
    for k, item in enumerate(items * 2):
        text = draw(RNG.randrange(90)) + altered(item, 0.1 * (k % 6)) + draw(RNG.choice((0, 5, 70, 150)))
        found = index.candidates(text)
        for a in decontam.windows(len(text)):
            for i, other in enumerate(items):
                if decontam.verdict(other, text[a : a + decontam.WINDOW])[1] or decontam.verdict(other, decontam.widened(text, a, len(other)))[1]:
                    accepted += 1
                    assert (a, i) in found
    assert accepted > 100


def test_more_items_than_the_rank(spark):
    items = [["i%d" % RNG.randrange(3000) for _ in range(24)] for _ in range(500)]
    docs = [(i, " ".join(draw(40) + item + draw(20))) for i, item in enumerate(items)]
    docs = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs, bench).collect()}
    assert {(i, i) for i in range(500)} <= got


def test_paraphrase_is_found_wherever_it_stands(spark):
    item = [f"i{n}" for n in range(64)]
    body = [f"z{n}" if n % 10 in (1, 4, 8) else w for n, w in enumerate(item)]  # 70% of the words stay
    docs = [(at, " ".join([f"a{n}" for n in range(at)] + body + [f"b{n}" for n in range(100)])) for at in range(0, 64, 8)]
    docs = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    assert {r["doc_id"] for r in decontam.contaminated(docs, bench).collect()} == set(range(0, 64, 8))


def test_fit_passages_come_from_anywhere_in_a_document(spark):
    words = [f"p{n}" for n in range(640)]
    docs = spark.createDataFrame([(i, " ".join(words)) for i in range(20)] + [(None, None), (99, " ")], "doc_id long, text string")
    v = decontam.Vocabulary(decontam.hashes_of(words))
    name = dict(zip(np.searchsorted(v.hashes, decontam.hashes_of(words)).tolist(), words))
    seen = decontam.survey(docs, v, 30)
    got = [[name[w] for w in r["words"]] for r in seen.where("hash is not null").orderBy("hash").limit(30).collect()]
    assert len(got) == 30 and all(len(w) == decontam.WINDOW for w in got)
    assert len({w[0] for w in got}) > 5 and any(w[0] != "p0" for w in got)
    counts = {r["term"]: r["n"] for r in seen.where("term is not null").groupBy("term").sum("n").withColumnRenamed("sum(n)", "n").collect()}
    assert counts.pop(-1) == 22 and set(counts.values()) == {20} and len(counts) == 640


def test_words_by_hash(monkeypatch):
    monkeypatch.setattr(decontam, "PIECE", 40)
    decontam._tables.cache_clear()
    texts = [None, "", "Été à la_plage, x2 ", "one two three " * 30, "ß" * 500, "a\u00a0b-c", "tail"]
    got = [(f, len(h), c.tolist()) for f, h, c in decontam.token_hashes(texts)]
    assert [c for _, _, cs in got for c in cs] == [len(decontam.tokens(t)) if t != "ß" * 500 else 7 for t in texts]
    h = np.concatenate([h for _, h, _ in decontam.token_hashes(texts)])
    assert h[5:8].tolist() == decontam.hashes_of(["one", "two", "three"]).tolist()
    decontam._tables.cache_clear()


def test_singular_vectors(spark):
    rng = np.random.default_rng(4)
    rows = [rng.integers(0, 40, rng.integers(3, 12)).tolist() for _ in range(60)]
    idf, lat = (rng.random(40) + 0.5).astype(np.float32), np.arange(40)
    a = np.zeros((60, 40))
    for x, words in zip(a, rows):
        np.add.at(x, words, idf[words])
        x /= np.linalg.norm(x)
    basis, values = decontam.fit_basis(spark.createDataFrame([(r,) for r in rows], "words array<int>").repartition(3), lat, idf, 40, rank=40)
    assert np.allclose(values, np.linalg.svd(a)[1], atol=1e-6) and np.allclose(basis.T @ basis, np.eye(40), atol=1e-6)


def test_recall_against_every_pair(spark):
    """Items planted with words replaced, in whole documents: what the word check accepts of all pairs is found, in one part or several."""
    items = [["j%d" % RNG.randrange(900) for _ in range(RNG.randrange(8, 60))] for _ in range(60)]
    texts = [draw(RNG.randrange(80)) + altered(x, 0.1 * (k % 5)) + draw(RNG.randrange(90)) for k, x in enumerate(items)] + [draw(200) for _ in range(20)]
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string")
    want = {(d, i) for d, w in enumerate(texts) for i, x in enumerate(items) for a in decontam.windows(len(w)) if decontam.verdict(x, w[a : a + decontam.WINDOW])[1] or decontam.verdict(x, decontam.widened(w, a, len(x)))[1]}
    for most in (decontam.MOST_ITEM_BYTES, 2000):
        rows = decontam.contaminated(docs, bench, most_item_bytes=most).collect()
        assert {(r["doc_id"], r["item_id"]) for r in rows} == want and len(want) > 40
    assert sum(r["cosine"] > 0 for r in rows) >= 0.9 * len(want)  # the latent search alone


def test_nothing_to_search(spark):
    docs, none = spark.createDataFrame([(1, "a b")], "doc_id long, text string"), spark.createDataFrame([], "item_id long, text string")
    assert decontam.contaminated(docs, none).count() == 0
    items = spark.createDataFrame([(1, None), (2, "too few words"), (None, " ".join(f"w{i}" for i in range(20)))], "item_id long, text string")
    assert decontam.contaminated(docs.limit(0), items).count() == 0
    held = spark.createDataFrame([(None, None), (None, " ".join(f"w{i}" for i in range(20)))], "doc_id long, text string")
    assert [(r["doc_id"], r["item_id"]) for r in decontam.contaminated(held, items).collect()] == [(None, None)]


def test_the_space_is_fitted_on_all_passages(spark, monkeypatch):
    """Of short and long texts, also those cut into several rows: its singular values are those of all passages, one by one."""
    monkeypatch.setattr(decontam, "RUN", 3)
    monkeypatch.setattr(decontam, "SLAB_WORDS", 50)
    texts = [draw(n) for n in (3, 31, 32, 33, 64, 65, 96, 97, 130, 500, 1000) for _ in range(4)]
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)] + [(None, None), (99, " ")], "doc_id long, text string").repartition(2)
    some = sorted({w for x in texts for w in x})[::3]
    v = decontam.Vocabulary(decontam.hashes_of(some))
    number = {w: int(np.searchsorted(v.hashes, decontam.hashes_of([w]))[0]) for w in some}
    rng = np.random.default_rng(4)
    idf, lat = (rng.random(len(some)) + 0.5).astype(np.float32), np.arange(len(some))
    passages = [[number[x] for x in w[a : a + decontam.WINDOW] if x in number] for w in texts for a in decontam.windows(len(w))]
    a = np.zeros((len(passages), len(some)))
    for x, words in zip(a, passages):
        np.add.at(x, words, idf[words])
        x /= max(1e-300, np.linalg.norm(x))
    seen = decontam.survey(docs, v)
    basis, values = decontam.fit_basis(seen.where("sizes is not null"), lat, idf, len(some), rank=len(some))
    want = np.linalg.svd(a)[1]
    assert np.allclose(values, want[: len(values)], atol=1e-6) and (want[len(values) :] < 1e-3).all() and len(values) > 50
    counts = {r["term"]: r["n"] for r in seen.where("term is not null").groupBy("term").sum("n").withColumnRenamed("sum(n)", "n").collect()}
    assert counts[-1] == len(texts) + 2 and all(counts[number[w]] == sum(w in x for x in texts) for w in some)
