import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest

from edgeveil.llm import decontam, htmltext, langid, simhash, suffixes

EMPTY = "doc_id long, text string"


def test_near_duplicates_against_all_pairs(spark):
    rng = random.Random(1)
    words = [f"w{i}" for i in range(50)]
    base = [" ".join(rng.choices(words, k=300)) for _ in range(5)]
    texts = [None, "", " \n", "one two", "One TWO", *base, *base]
    for _ in range(60):
        w = base[0].split()
        w[rng.randrange(300)] = "x"
        texts.append(" ".join(w))
    fp = [simhash.fingerprint(t) for t in texts]
    root = list(range(len(texts)))
    for _ in range(len(texts)):
        for i in root.copy():
            for j in range(len(texts)):
                if (fp[i] ^ fp[j]).bit_count() <= 2:
                    root[i] = root[j] = min(root[i], root[j])
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(spark.createDataFrame(list(enumerate(texts)), EMPTY)).collect()}
    want = list(range(len(texts)))
    while True:
        new = [min(want[j] for j in range(len(texts)) if (fp[i] ^ fp[j]).bit_count() <= 2) for i in range(len(texts))]
        if new == want:
            break
        want = new
    assert got == dict(enumerate(want))
    # the linear way for large keys links the same
    rows = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in set(fp)], "fp long")
    from edgeveil.llm.components import components
    few, many = (sorted(map(tuple, components(simhash.links(rows, n)).collect())) for n in (2, 1000))
    assert few == many


def test_repeats_against_every_string(spark):
    rng = random.Random(2)
    part = "".join(rng.choices("abcdé ", k=400))
    texts = [None, "", "x" * 500, part, "ab" + part[:230] + "cd", part[100:320] + "zz" + part, part, "".join(rng.choices("ab", k=900))]
    data = [(t or "").encode() for t in texts]
    seen: dict = {}
    for b in data:
        for i in range(len(b) - 199):
            seen[b[i : i + 200]] = seen.get(b[i : i + 200], 0) + 1
    want = {}
    for i, b in enumerate(data):
        gone = bytearray(len(b))
        for j in range(len(b) - 199):
            if seen[b[j : j + 200]] > 1:
                gone[j : j + 200] = b"\1" * 200
        want[i] = (len(b), sum(gone), hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest())
    out = suffixes.remove_repeats(spark.createDataFrame(list(enumerate(texts)), EMPTY)).collect()
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], hashlib.sha256(r["kept"]).hexdigest()) for r in out} == want


def test_language(spark):
    rows = [(i, t and t * 5, x) for i, (t, x) in enumerate([("the cat and the dog ", "en"), ("le chat et le chien ", "fr"), (None, "en"), ("the", None)] * 3)]
    model = langid.learn(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.predict("the dog")[0] == "en" and model.predict("le chien")[0] == "fr"
    assert model.predict(None) == model.predict("12 ..") == ("und", 0.0)
    assert langid.learn(spark.createDataFrame([], "doc_id long, text string, lang string")).predict("a") == ("und", 0.0)


def test_main_text():
    page = "<html><head><title>t</title></head><body><nav><a href=x>menu</a></nav><article><h1>A &amp; B</h1><p>one<br>two<p>x <b>y</b></article><div class='ad'>buy</div><footer>f</footer>"
    assert htmltext.main_blocks(page) == ["A & B", "one two", "x y"]
    assert htmltext.main_blocks(None) == htmltext.main_blocks("") == []


def test_benchmark_passages(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choices("abcdefghij", k=5))
    items = [" ".join(word() for _ in range(30)) for _ in range(3)]
    other = lambda n: " ".join(word() for _ in range(n))
    altered = " ".join(w for i, w in enumerate(items[1].split()) if i % 6)
    texts = [None, "", items[0], other(100) + " " + items[2] + " " + other(100), other(40) + " " + altered, other(200), items[0].split()[0]]
    docs = spark.createDataFrame(list(enumerate(texts)), EMPTY)
    bench = spark.createDataFrame([*enumerate(items), (9, None)], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs, bench).collect()}
    assert got == {(2, 0), (3, 2), (4, 1)}


def test_suffix_order_against_sorting():
    rng = np.random.default_rng(2)
    for letters, n in ((2, 400), (3, 900), (1, 160)):
        data = rng.integers(97, 97 + letters, n + 20, dtype=np.uint8)
        data[100:140] = data[10:50]
        at, held = rng.permutation(n), data.tobytes()
        order, common = suffixes.sorted_suffixes(data, suffixes.Prefixes(data), at, 20)
        strings = [held[i : i + 20] for i in at[order]]
        assert strings == sorted(strings)
        want = [next((k for k in range(20) if x[k] != y[k]), 20) for x, y in zip(strings, strings[1:])]
        assert common[1:].tolist() == want


@pytest.mark.parametrize("most,chunk,piece", [(20_000, 2_000, 1 << 20), (2, 1, 300)])
def test_repeats_of_grams_dealt_over_tasks(spark, monkeypatch, most, chunk, piece):
    """Passages that many texts share, with edges of their own, texts longer than a piece, copies, and a periodic text."""
    monkeypatch.setattr(suffixes, "PIECE", piece)
    rng = random.Random(5)
    text = lambda n: "".join(rng.choices("abcdefgh é", k=n))
    shared, own = text(260), text(700)
    texts = [text(rng.randrange(150)) + shared + text(rng.randrange(150)) for _ in range(12)]
    texts += [own, own, own + "x", "ab" * 300, text(199), own[:230] + text(90), None, "", text(400) + own[100:400]]
    data = [(t or "").encode() for t in texts]
    seen = Counter(d[i : i + 200] for d in data for i in range(len(d) - 199))
    want = {}
    for n, d in enumerate(data):
        gone = bytearray(len(d))
        for i in range(len(d) - 199):
            if seen[d[i : i + 200]] > 1:
                gone[i : i + 200] = b"\x01" * 200
        kept = bytes(x for x, g in zip(d, gone) if not g)
        want[n] = (len(d), sum(gone), len(re.findall(b"\x01+", bytes(gone))), kept)
    out = suffixes.remove_repeats(spark.createDataFrame(list(enumerate(texts)), EMPTY), most=most, chunk=chunk).collect()
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in out} == want


LONG = "This is the long text of the article, and it is about all that the page has to say to those who read it."


@pytest.mark.parametrize(
    "html,want",
    [
        (f'<div class="content no-sidebar"><p>{LONG}</p></div>', [LONG]),
        (f'<div class="page with-header"><p>{LONG}</p></div>', [LONG]),
        (f'<div class="related-work"><p>{LONG}</p></div>', [LONG]),
        (f'<div class="sidebar"><p>{LONG}</p></div>', [LONG]),
        (f'<article><h1 class="post-header">Title</h1><p>{LONG}</p></article>', ["Title", LONG]),
        (f"<p class=ad>buy<div><p>{LONG}</div>", [LONG]),
        (f"<div>We use cookies on this site, and you may accept them.</div><article><p>{LONG}</p></article>", [LONG]),
        (f"<article><p>{LONG}</p></article><div class='responses'><p>{LONG}</p></div>", [LONG]),
        ("<ul><li><a href=x>one</a><li><a href=y>two</a></ul><p>这是一个很长的句子，它说明了这一页的内容，并且没有空格。这是第二句。</p>", ["这是一个很长的句子，它说明了这一页的内容，并且没有空格。这是第二句。"]),
        ("<ul><li><a href=x>one</a><li><a href=y>two</a></ul><p>Short text.</p>", ["Short text."]),
        (f"<form><div><p>{LONG}</p></div></form>", [LONG]),
        (f"<article><p>{LONG}</p><div class=ad>{LONG} Buy.</div><p>End.</p></article>", [LONG, "End."]),
        (f"<article><p>a &amp; b<br>c &#233; {LONG}<p>next</article><footer>foot</footer>", [f"a & b c é {LONG}", "next"]),
        (f"<b><div>{LONG}</b> more</div>", [f"{LONG} more"]),
        ("", []), (None, []), ("<p> </p>", []), ("plain words", ["plain words"]),
    ],
)
def test_main_text_of_a_page(html, want):
    assert htmltext.main_blocks(html) == want


def test_nested_page_in_linear_time():
    import time

    start = time.time()
    assert htmltext.main_blocks("<div><b>" * 20_000 + "x" + "</b></div>" * 20_000) == ["x"]
    assert time.time() - start < 5


def test_pages_table(spark):
    rows = [(1, "u", f"<article><p>{LONG}</article>"), (None, None, None), (1, "u", f"<article><p>{LONG}</article>")]
    got = [tuple(r) for r in htmltext.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()]
    assert sorted(got, key=str) == sorted([(1, "u", LONG, len(LONG))] * 2 + [(None, None, "", 0)], key=str)
    assert htmltext.extract(spark.createDataFrame([], "page_id long, url string, html string, text string")).count() == 0
