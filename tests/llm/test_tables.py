import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import pandas as pd
import pytest

from edgeveil.llm import licenses, mixing, quality, registry, sharding, warc

NOTICE = next(t for label, t in licenses.TEMPLATES if label == "bsd")
TEXTS = [
    None, "", "\n \t", "word", "All  Rights, reserved!", "cc by cc-by CC BY", "under the GENERAL public license. " * 3,
    "Before it stands this. " + NOTICE + " After it stands this.", "one two three. " * 40, "Line one is here.\nLine one is here.\nHome | About | Contact\nno end",
    " ".join(f"w{i}." for i in range(80)), "é ü # $ | <b> " * 10, "x" * 5000, "same text.", "same text.", "a" + "\x0b" + "b",
]


@pytest.fixture
def docs(spark, tmp_path):
    ids = [*range(len(TEXTS) - 1), None]
    rows = [(i, t, "en" if n % 3 else None, ("a", "b", None)[n % 3], n, n) for n, (i, t) in enumerate(zip(ids, TEXTS))]
    # extra columns whose names the operators use inside
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, words long")
    frame.coalesce(2).write.parquet(f"{tmp_path}/documents.parquet")
    frame.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("name", ["op6_quality", "op7_mixing"])
def test_against_sql(spark, docs, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{docs}/documents.parquet/*.parquet'")
    got, want = registry.QUERIES[name](spark, docs).toPandas(), con.execute(registry.SQL[name]).df()
    by = sorted(want.columns)
    order = lambda d: d[by].astype(str).replace({"<NA>": "nan", "None": "nan"}).sort_values(by).reset_index(drop=True)
    for d in (got, want):
        d["doc_id"] = d["doc_id"].astype("Int64")
    pd.testing.assert_frame_equal(order(got), order(want))


def test_shards(spark, docs):
    rows = sharding.op2_sharding(spark, docs).collect()
    sizes = lambda t: (len((t or "").encode()) + 1, zlib.crc32((t or "").encode()))
    assert Counter((r["size"], r["text_crc32"]) for r in rows) == Counter(map(sizes, TEXTS))
    held = [sorted(r["slot"] for r in rows if r["shard"] == k) for k in range(16)]
    assert all(s == list(range(len(s))) for s in held) and max(map(len, held)) - min(map(len, held)) <= 1
    again = sharding.op2_sharding(spark, docs).collect()
    assert sorted(map(str, again)) == sorted(map(str, rows))


def test_many_buckets_hold_every_record_once(spark, docs):
    table = spark.read.parquet(f"{docs}/documents.parquet")
    rows = sharding.shard(table, shards=3, bucket_bytes=500).collect()
    assert sorted(r["shard"] + 3 * r["slot"] for r in rows) == list(range(len(TEXTS)))
    assert Counter(r["rec"]["n_chars"] for r in rows) == Counter(range(len(TEXTS)))


def test_phrases_against_every_place(spark, docs):
    got = {(r["doc_id"]): r for r in licenses.op8_licenses(spark, docs).collect()}
    for i, t in enumerate(TEXTS[:-1]):
        low = "".join(c.lower() if c.isascii() else c for c in t or "")
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
        at = [(n, label) for p, label in licenses.PHRASES.items() for n in range(len(words)) if words[n : n + len(p.split())] == p.split()]
        starts = [n for n, _ in at]
        r = got[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (len(words), len(at), min(starts, default=None), max(starts, default=None))
        assert r["base_labels"] == ",".join(sorted({x for _, x in at}))
        assert set(filter(None, r["base_labels"].split(","))) <= set(filter(None, r["labels"].split(","))) and 0 <= r["score"] <= 1
    assert got[7]["labels"] == "bsd" and got[10]["labels"] == ""


def _bits_lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        row, old = [0], row
        for j, y in enumerate(b):
            row.append(old[j] + 1 if x == y else max(row[-1], old[j + 1]))
    return row[-1]


def test_notices_against_every_span(spark):
    """A text has a label exactly if some part of a template has enough of its words, in order, in a stretch of the text."""
    rng = random.Random(3)
    mit = licenses.TEMPLATES[0][1].split()
    half = len(mit) // 2
    noise = lambda n: [f"n{rng.randrange(900)}" for _ in range(n)]
    texts = {
        "whole": noise(30) + mit + noise(30), "inserted": noise(9) + mit[:half] + noise(12) + mit[half:], "dropped": [w for w in mit if rng.random() > 0.06],
        "shuffled": rng.sample(mit, len(mit)), "few": mit[:15], "twice": mit + noise(200) + mit, "none": noise(300),
    }
    rows = [(i, " ".join(w)) for i, w in enumerate(texts.values())]
    got = {r["doc_id"]: r["labels"] for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [bool(got[i]) for i in range(len(texts))] == [True, True, True, False, False, True, False]
    assert {x for x in got.values() if x} == {"mit"}
    words = licenses.words_table(spark.createDataFrame(rows, "doc_id long, text string"))
    shares = {}
    for r in licenses.template_spans(words, licenses.TEMPLATES[:1], least=0.0).collect():
        shares.setdefault(r["rid"], []).append(r)
    parts = [mit[: len(mit) // 2], mit[len(mit) // 2 :]]
    texts_of = list(texts.values())
    place = {r["rid"]: r["doc_id"] for r in words.select("rid", "doc_id").collect()}
    for rid, spans in shares.items():
        for s in spans:
            inside = texts_of[place[rid]][s["first"] : s["last"] + 1]
            assert any(abs(s["share"] - _bits_lcs(p, inside) / len(p)) < 1e-9 for p in parts)


def test_mix_takes_what_is_counted(spark, docs):
    table = spark.read.parquet(f"{docs}/documents.parquet")
    counts = {r["rid"]: r["copies"] for r in mixing.expected_copies(table).collect()}
    out = mixing.mix(table)
    assert out.columns == table.columns and out.count() == sum(counts.values())


def test_empty_tables(spark, docs):
    none = f"{docs}/none"
    for name in ("op2_sharding", "op4_simhash", "op6_quality", "op7_mixing", "op8_licenses", "op9_suffixes", "op1_langid"):
        assert registry.QUERIES[name](spark, none).count() == 0, name


@pytest.mark.parametrize("split,compression", [(200, "none"), (5000, "none"), (1 << 20, "none"), (300, "gzip")])
def test_archives_reject_magic_inside_payloads(spark, tmp_path, split, compression):
    """Whatever the ranges of an archive that tasks read."""
    inner = "WARC/1.0\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n"
    pages = [(1, "u", inner * 50), (2, None, inner * 50), (3, "v", None), (4, "w", "é" + inner), (5, "x", ""), (None, "y", "z" * 2000), (6, "WARC/1.1 WARC/1.", "WARC/1.WARC/1.\r\n\r\n")]
    pages += [(i, f"p{i}", f"<p>{i} é" + "q" * (i * 7 % 300)) for i in range(10, 60)]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    warc.write_archives(spark.read.parquet(f"{tmp_path}/pages.parquet"), f"{tmp_path}/warc", archive_bytes=7000, compression=compression)
    spark.conf.set("spark.sql.files.maxPartitionBytes", split)
    spark.conf.set("spark.sql.files.openCostInBytes", 0)
    try:
        rows = {r["page_id"]: r for r in warc.read_archives(spark, f"{tmp_path}/warc").collect()}
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
        spark.conf.unset("spark.sql.files.openCostInBytes")
    assert len(rows) == len(pages) and rows[1]["record_type"] == "revisit" and rows[1]["refers_to"] == 2 and rows[2]["record_type"] == "response"
    assert {i: r["payload"] for i, r in rows.items() if i != 1} == {i: h or "" for i, _, h in pages if i != 1}
    assert {i: (r["payload_bytes"], r["payload_digest"], r["url"]) for i, r in rows.items()} == {i: (len((h or "").encode()), hashlib.sha1((h or "").encode()).hexdigest(), u) for i, u, h in pages}


def test_broken_chains_and_empty_archives(spark, tmp_path):
    record = "WARC/1.1\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:page:7>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    for name, data, n in (("good", record * 3, 3), ("none", "", 0), ("cut", record[:-4], None), ("tail", record + "rest", None), ("front", "x" + record, None)):
        (tmp_path / name).mkdir()
        (tmp_path / name / "a.warc").write_bytes(data.encode())
        if n is None:
            with pytest.raises(ValueError, match="broken"):
                warc.read_archives(spark, str(tmp_path / name)).collect()
        else:
            rows = warc.read_archives(spark, str(tmp_path / name)).collect()
            assert [r["payload"] for r in rows] == ["hello"] * n


def test_pages_against_sql(spark, tmp_path):
    rows = [(1, "u", "a" * 1500), (2, "u", "a" * 1500), (3, None, "é" * 800), (3, "w", "é" * 800), (None, "x", "a" * 1500), (5, "y", None), (6, "z", "short"), (7, "z", "short")]
    for name, data in (("some", rows), ("none", [])):
        spark.createDataFrame(data, "page_id long, url string, html string").coalesce(1).write.parquet(f"{tmp_path}/{name}/pages.parquet")
        con = duckdb.connect()
        con.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/{name}/pages.parquet/*.parquet'")
        want = con.execute(warc.SQL).fetchall()
        got = [tuple(r) for r in warc.op10_warc(spark, f"{tmp_path}/{name}").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect()]
        assert sorted(map(str, got)) == sorted(map(str, want)), name


def test_lines(spark):
    lines = ["This is text.", "Home | About | Contact", "no end", "Read more.", 'He said "yes."']
    got = quality.judge(spark.createDataFrame([(1, "\n".join(lines))], "doc_id long, text string")).first()
    assert got["cleaned"].split("\n") == ["This is text.", 'He said "yes."']
