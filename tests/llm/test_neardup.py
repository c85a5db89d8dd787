import random

import pytest

from edgeveil.llm import neardup


def sets_of(texts):
    words = [(t or "").lower().split() for t in texts]
    return [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in words]


def alike(a, b):
    return a == b or 10 * len(a & b) >= 8 * len(a | b)


def test_components_equal_all_pairs_at_similarity(spark):
    rng = random.Random(7)
    draw = lambda n: [f"w{rng.randrange(4000)}" for _ in range(n)]
    base = [draw(n) for n in (12, 40, 120, 400)]
    texts = [None, "", "one two", "One  TWO"]
    for b in base:
        texts.append(" ".join(b))
        for share in (0.005, 0.01, 0.02, 0.03, 0.05):
            for _ in range(4):
                texts.append(" ".join("x%d" % rng.randrange(9999) if rng.random() < share else w for w in b))
    chain = draw(200)  # each like the one before, the ends not alike
    for i in range(12):
        texts.append(" ".join(chain))
        chain = chain[6:] + draw(6)
    rng.shuffle(texts)
    sets = sets_of(texts)
    want = list(range(len(texts)))
    while True:
        new = [min(want[j] for j in range(len(texts)) if alike(sets[i], sets[j])) for i in range(len(texts))]
        if new == want:
            break
        want = new
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(docs).collect()}
    assert got == dict(enumerate(want))


def components_of(texts):
    sets, want = sets_of(texts), list(range(len(texts)))
    while True:
        new = [min(want[j] for j in range(len(texts)) if alike(sets[i], sets[j])) for i in range(len(texts))]
        if new == want:
            return want
        want = new


@pytest.mark.parametrize("most", [1, 16])
def test_texts_that_share_a_passage(spark, most):
    """Keys with many texts that are not alike, among them some that are."""
    rng = random.Random(9)
    draw = lambda n: [f"w{rng.randrange(9000)}" for _ in range(n)]
    passage = draw(60)
    texts = []
    for _ in range(40):
        own = draw(rng.choice((10, 20, 40)))
        texts.append(" ".join(passage + own))
        if rng.random() < 0.4:
            own[-1] = "changed"
            texts.append(" ".join(passage + own + draw(rng.randrange(3))))
    texts += [" ".join(passage)] * 2 + [None]
    rng.shuffle(texts)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(docs, most).collect()}
    assert got == dict(enumerate(components_of(texts)))


def test_empty(spark):
    assert neardup.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_pipeline_drops_a_near_copy(spark, tmp_path):
    import corpus_pipeline

    rng = random.Random(8)
    words = [f"w{rng.randrange(4000)}" for _ in range(60)]
    near = [*words[:30], "other", *words[31:]]
    rows = [(1, " ".join(words)), (2, " ".join(near)), (3, " ".join(words[::-1]))]
    path = str(tmp_path / "docs")
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(path)
    out = corpus_pipeline.near_duplicates(spark, spark.read.parquet(path), "").collect()
    assert sorted(r["doc_id"] for r in out) == [1, 3]


def test_meeting_at_a_frequent_shingle_needs_enough_behind_it(spark):
    """Texts of passages that many others hold too: few pairs are candidates, and all that are alike are among them."""
    rng = random.Random(3)
    passages = [[f"p{k}w{i}" for i in range(60)] for k in range(24)]
    texts = [" ".join(w for k in rng.sample(range(24), 12) for w in passages[k]) for _ in range(60)]
    texts += [t.rsplit(" ", 30)[0] for t in texts[:10]]  # alike
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    shared = neardup.shared_shingles(docs, docs)
    held = {r["doc_id"]: r["n"] for r in shared.groupBy("doc_id").agg({"h": "count"}).toDF("doc_id", "n").collect()}
    n = [neardup.shingles(t).size for t in texts]
    members = spark.createDataFrame([(i, i, n[i], n[i] - held.get(i, 0), n[i]) for i in range(len(texts))], "doc_id long, root long, n long, own long, seldom long")
    pairs = [(r["a"], r["b"]) for r in neardup._apart(neardup.prefix_rows(members, shared), "h", own=True).collect()]
    sets = sets_of(texts)
    want = {(i, j) for i in range(len(texts)) for j in range(i + 1, len(texts)) if alike(sets[i], sets[j])}
    assert len(want) >= 10 and want <= set(pairs)
    assert len(pairs) < 30_000  # 70,465 where only what few texts hold counts as not shared
