"""The pipeline's stages against plain versions, with nulls, ties, repeated rows, clashing columns and empty tables."""

import random
from collections import Counter

import pytest

import corpus_pipeline
from edgeveil.llm import decontam, langid, mixing

EN = "the of and to in that is was for it with as his on be at by had not are but from or have an they which one you were".split()
FR = "le de la et les des en un du une que est pour qui dans au par plus pas ce sur se ne il sont aux avec mais comme".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, lang_pred string, shard int, slot string, __ev_rid long, rec string, rid long"


def text(rng, words, n):
    return " ".join(rng.choice(words) + rng.choice(["", "", rng.choice(words)]) for _ in range(n))


def rows_of(n=60):
    rng = random.Random(11)
    item = text(rng, EN, 20)
    out = []
    for i in range(n):
        words, lang = (EN, "en") if i % 2 else (FR, "fr")
        out.append([i if i % 7 else None, text(rng, words, rng.randrange(8, 120)), lang, ("a", "b", None)[i % 3]])
    out[3][1] += " " + item
    out[8][1] = item
    out += [[100, out[5][1], "en", "a"], [100, out[5][1], "en", "a"], [101, None, "en", "b"], [102, "", None, "b"], [103, " \n", "fr", "a"], [104, "12 34", None, "c"]]
    out += [[105, " ".join("".join(rng.choices("bcdfghjklmnpqrstvwxz", k=9)) for _ in range(40)), None, "a"]]  # of no language
    near = out[7][1].split() + [f"q{i}" for i in range(200)]
    out += [[106, " ".join(near), "en", "a"], [107, " ".join([*near[:50], "other", *near[51:]]), "en", "a"]]
    return [(*r, 9, 0.5, "x", 3, "s", 7, "r", 4) for r in out], item


@pytest.fixture
def made(spark, tmp_path):
    rows, item = rows_of()
    frame = spark.createDataFrame(rows, SCHEMA)
    frame.coalesce(3).write.parquet(f"{tmp_path}/documents.parquet")
    bench = spark.createDataFrame([(1, item), (2, None), (3, "too short")], "item_id long, text string")
    bench.write.parquet(f"{tmp_path}/benchmark.parquet")
    frame.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    bench.limit(0).write.parquet(f"{tmp_path}/none/benchmark.parquet")
    return str(tmp_path), [tuple(r) for r in spark.read.parquet(f"{tmp_path}/documents.parquet").collect()], item


def test_stages_against_plain_versions(spark, made):
    sf, rows, item = made
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kinds = docs.columns
    model = langid.learn(docs.select("doc_id", "text", "lang"))
    judged = [model.judge(r[1]) for r in rows]
    rows = [r for r, (name, score, known) in zip(rows, judged) if name != "und" and score >= corpus_pipeline.LEAST_SCORE and known >= corpus_pipeline.LEAST_KNOWN]
    step = corpus_pipeline.language(spark, docs, sf)
    assert step.columns == kinds and Counter(map(tuple, step.collect())) == Counter(rows)
    assert not {101, 102, 103, 104, 105} & {r[0] for r in rows} and len(rows) > 60

    def write(frame, name):
        frame.coalesce(2).write.parquet(f"{sf}/{name}")
        return spark.read.parquet(f"{sf}/{name}")

    docs = write(step, "one")
    rows = [tuple(r) for r in docs.collect()]
    shingles = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in (r[1].lower().split() for r in rows)]
    kept: list[int] = []
    groups = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if shingles[i] == shingles[j] or 10 * len(shingles[i] & shingles[j]) >= 8 * len(shingles[i] | shingles[j]):
                a, b = groups[i], groups[j]
                groups = [min(a, b) if g in (a, b) else g for g in groups]
    kept = [i for i, g in enumerate(groups) if g == i]
    step = corpus_pipeline.near_duplicates(spark, docs, sf)
    found = Counter(map(tuple, step.collect()))
    assert step.columns == kinds and found == Counter(rows[i] for i in kept) and len(kept) < len(rows)

    docs = write(step, "two")
    rows = [tuple(r) for r in docs.collect()]
    want = decontam.tokens(item)
    held = lambda w: any(decontam.verdict(want, x)[1] for a in decontam.windows(len(w)) for x in (w[a : a + decontam.WINDOW], decontam.widened(w, a, len(want))))
    step = corpus_pipeline.decontaminate(spark, docs, sf)
    clean = Counter(r for r in rows if not held(decontam.tokens(r[1])))
    assert step.columns == kinds and Counter(map(tuple, step.collect())) == clean and sum(clean.values()) == len(rows) - 2

    docs = write(step, "three")
    counts = {r["rid"]: r["copies"] for r in mixing.expected_copies(docs).collect()}
    step = corpus_pipeline.mixture(spark, docs, sf)
    out = Counter(map(tuple, step.collect()))
    assert step.columns == kinds and sum(out.values()) == sum(counts.values()) and set(out) <= set(map(tuple, docs.collect()))

    docs = write(step, "four")
    step = corpus_pipeline.shards(spark, docs, sf)
    assert step.columns == [*[c for c in kinds if c not in ("shard", "slot")], "shard", "slot"]
    got = step.collect()
    assert Counter((r["doc_id"], r["text"]) for r in got) == Counter((r["doc_id"], r["text"]) for r in docs.collect())
    slots = [sorted(r["slot"] for r in got if r["shard"] == k) for k in range(16)]
    assert all(s == list(range(len(s))) for s in slots)


def test_whole_run_and_empty_tables(spark, made):
    sf, rows, _ = made
    assert 0 < corpus_pipeline.run(spark, sf).count() <= 2 * len(rows)
    assert corpus_pipeline.run(spark, f"{sf}/none").count() == 0


def test_more_languages_than_a_word_has_bits(spark):
    rng = random.Random(3)
    alphabets = [chr(0x4E00 + 40 * i) + "".join(chr(0x4E00 + 40 * i + j) for j in range(1, 20)) for i in range(70)]
    rows = [(i * 10 + k, " ".join("".join(rng.choices(a, k=5)) for _ in range(60)), f"l{i:02d}") for i, a in enumerate(alphabets) for k in range(3)]
    model = langid.learn(spark.createDataFrame(rows, "doc_id long, text string, lang string"), least_seen=1)
    assert len(model.names) == 70 and len(model.planes) == 2
    assert all(model.predict(" ".join("".join(rng.choices(a, k=5)) for _ in range(40)))[0] == f"l{i:02d}" for i, a in enumerate(alphabets))


def test_filter_against_sets(spark):
    """Every n-gram that a language holds is found in it, and others about as seldom as the filter says."""
    import numpy as np

    rng = np.random.default_rng(1)
    grams = [rng.integers(0, 1 << 63, 20_000).astype(np.uint64) for _ in range(3)]
    f = langid.Filter(["a", "b", "c"], np.repeat(np.arange(3, dtype=np.uint64), 20_000), np.concatenate(grams))
    for i, g in enumerate(grams):
        assert ((f.languages(g)[0] >> np.uint64(i)) & np.uint64(1)).all()
        false = ((f.languages(rng.integers(0, 1 << 63, 200_000).astype(np.uint64))[0] >> np.uint64(i)) & np.uint64(1)).mean()
        assert abs(false - f.chance[i]) < 5e-4


def test_pieces_of_a_long_text_give_the_same_grams(monkeypatch):
    rng = random.Random(4)
    long = " ".join("".join(rng.choices("abcé1", k=rng.randrange(1, 9))) for _ in range(2000))
    whole = sorted(langid.grams(long).tolist())
    monkeypatch.setattr(langid, "PIECE", 50)
    assert sorted(langid.grams(long).tolist()) == whole


def test_the_benchmark_stage_is_fitted_on_all_passages(spark, made, monkeypatch):
    sf, _, _ = made
    given, real = [], decontam.survey
    monkeypatch.setattr(decontam, "survey", lambda docs, vocabulary, most=None: given.append(most) or real(docs, vocabulary, most))
    corpus_pipeline.decontaminate(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf).count()
    assert given == [None]
