"""Near-duplicates by the Jaccard similarity of word shingles, for the corpus pipeline.

A text is the set of its shingles of `SHINGLE` words. Texts with equal sets are one class, and
a pair of classes is a link only if the exact similarity of its two sets is at least
LEAST_SIMILARITY. Candidates come from the SimHash operator first: fingerprints of the sets
within two bits, by deletion-variant signatures. Most pairs at 0.8 lie further apart than that, so
each class also has BANDS keys of ROWS minimum hashes; classes with a key in common are
candidates. A pair at exactly 0.8 shares no key with probability
(1 - 0.8 ** ROWS) ** BANDS, which is under 1e-9, and a more similar pair with less.

Candidates are checked in steps, so that a large group of near copies costs no square
of its size: first every class against the smallest one of each key, then, in the keys that
still hold more than one component, what lies in different components (a pair inside
a component cannot change it). Keys of up to MOST_PAIRED classes are paired as they are. Large
keys hold texts that share a passage but little else; their classes are joined by an exact
prefix filter instead. With shingles in order of their frequency among these classes, two sets of similarity s
share one of the first n - ceil(s n) + 1 of each, and shingles of one class alone, which come
first, can be none of them; so a class with that many of its own has no partner. No pair is left
out whatever the size of a key.

Defined results: null or blank text is the empty set, equal to itself only; texts of fewer
words than a shingle are one shingle; an empty table gives an empty table.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgeveil.llm import simhash
from edgeveil.llm.common import remove, settle, written
from edgeveil.llm.components import components

SHINGLE, LEAST_SIMILARITY, BANDS, ROWS, SEED, MOST_PAIRED = 5, 0.8, 40, 4, 17, 16
_PART = 1 << 7
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


class _Hashes(dict):
    """Hash of a word, kept as met (at most 200,000 of them)."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, SEED)
        return h


_known = _Hashes()


def shingles(text: str | None, k: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # of bytes: ASCII case and blanks, as in op4
    if not words:
        return np.zeros(0, np.uint64)
    one = np.array([_known[w] for w in words], np.uint64)
    n = max(1, len(words) - k + 1)
    h = np.full(n, min(k, len(words)), np.uint64)
    for i in range(min(k, len(words))):
        h = (h ^ (h >> np.uint64(32))) * _MIX + one[i : i + n]
    h = np.sort(_mixed(h))
    return h[np.diff(h, prepend=~h[:1]) != 0]


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = np.intersect1d(a, b, assume_unique=True).size
    return both / (a.size + b.size - both) if a.size + b.size else 1.0


_FACTORS = np.random.default_rng(SEED).integers(0, 1 << 32, BANDS * ROWS, np.uint32) | np.uint32(1)


def band_keys(found: np.ndarray) -> np.ndarray:
    """One key per band of a set of shingle hashes; the band's number is part of the key."""
    low = np.full(BANDS * ROWS, np.iinfo(np.uint32).max)
    h = (found >> np.uint64(32)).astype(np.uint32)
    for a in range(0, h.size, _PART):
        np.minimum(low, (h[a : a + _PART, None] * _FACTORS).min(axis=0), out=low)
    low, key = low.astype(np.uint64).reshape(BANDS, ROWS), np.arange(BANDS, dtype=np.uint64)
    for i in range(ROWS):
        key = _mixed(key * _MIX + low[:, i])
    return key


def fingerprint(found: np.ndarray) -> int:
    """Bits set in over half of the hashes, as a signed long."""
    ones = np.zeros(64, np.int64)
    for a in range(0, found.size, 1 << 15):
        ones += np.unpackbits(found[a : a + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > found.size, bitorder="little").tobytes(), "little", signed=True)


def _prints(batches):
    for b in batches:
        sets, keys, sizes, bits = [], [], [], []
        for t in b.column(1).to_pylist():
            s = shingles(t)
            sets.append(xxhash.xxh3_128_digest(s.tobytes()))
            sizes.append(s.size)
            keys.append(band_keys(s).view(np.int64))
            bits.append(fingerprint(s))
        flat = np.concatenate(keys) if keys else np.zeros(0, np.int64)
        lists = pa.ListArray.from_arrays(np.arange(len(keys) + 1, dtype=np.int32) * BANDS, pa.array(flat))
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.binary()), pa.array(sizes, pa.int64()), pa.array(bits, pa.int64()), lists], names=["doc_id", "set", "n", "fp", "keys"])


def _shingle_rows(batches):
    for batch in batches:
        ids, found = batch.column(0).to_pylist(), [shingles(t) for t in batch.column(1).to_pylist()]
        owner = np.repeat(np.array(ids, np.int64), [f.size for f in found]) if ids else np.zeros(0, np.int64)
        flat = np.concatenate(found) if found else np.zeros(0, np.uint64)
        yield pa.RecordBatch.from_arrays([pa.array(owner), pa.array(flat.view(np.int64))], names=["doc_id", "h"])


def _similar(batches):
    """(a, b, text_a, text_b) -> the pairs that are links."""
    for batch in batches:
        keep, last, held = [], None, None
        for a, ta, tb in zip(*(batch.column(c).to_pylist() for c in (0, 2, 3))):
            if last != a:
                last, held = a, shingles(ta)
            keep.append(similarity(held, shingles(tb)) >= LEAST_SIMILARITY)
        yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))


def _verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """pairs(a, b) -> those whose sets are similar enough; the texts are read again only for them."""
    text = docs.select(F.col("doc_id").alias("id"), "text")
    both = pairs.join(text.select(F.col("id").alias("b"), F.col("text").alias("text_b")), "b")
    both = both.join(text.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    return both.select("a", "b", "text_a", "text_b").mapInArrow(_similar, "a long, b long")


def _apart(rows: DataFrame, key: str, own: bool = False) -> DataFrame:
    """rows(key, doc_id, root, n[, own]) -> (a, b): pairs with the same key in different components whose sizes allow the similarity."""
    more = ["own"] if own else []
    left = rows.select(key, F.col("root").alias("ra"), F.col("doc_id").alias("a"), F.col("n").alias("na"), *[F.col(c).alias("owna") for c in more])
    right = rows.select(key, F.col("root").alias("rb"), F.col("doc_id").alias("b"), F.col("n").alias("nb"), *[F.col(c).alias("ownb") for c in more])
    fit = _fits(F.col("na"), F.col("nb"), *([F.col("owna"), F.col("ownb")] if own else []))
    return left.join(right, key).where((F.col("ra") < F.col("rb")) & fit).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def _fits(x, y, own_x=None, own_y=None):
    """Whether sets of these sizes can be similar enough, own of whose shingles are in no other set."""
    own_x, own_y = (F.lit(0) if c is None else c for c in (own_x, own_y))
    return F.least(x - own_x, y - own_y) >= LEAST_SIMILARITY * (own_x + own_y + F.greatest(x - own_x, y - own_y)) - 1e-9


def shared_shingles(members: DataFrame, docs: DataFrame) -> DataFrame:
    """members(doc_id) -> (doc_id, h, f): their shingles that f > 1 of them have."""
    texts = docs.join(members.select("doc_id"), "doc_id", "left_semi").select("doc_id", "text")
    rows = written(texts.mapInArrow(_shingle_rows, "doc_id long, h long"), "neardup-shingles")
    out = written(rows.join(rows.groupBy("h").agg(F.count("*").alias("f")).where("f > 1"), "h").select("doc_id", "h", "f"), "neardup-shared")
    remove(docs.sparkSession, rows)
    return out


def prefix_rows(members: DataFrame, shared: DataFrame) -> DataFrame:
    """members(doc_id, root, n, own) -> (h, doc_id, root, n, own): the shared shingles by which partners among the members must meet; own: how many of the set come before it, none of them shared by two that meet here first."""
    # how many shared shingles are left for the prefix behind those of the class alone
    left = F.col("n") - F.ceil(F.lit(LEAST_SIMILARITY) * F.col("n") - 1e-9) + 1 - F.col("own")
    some = members.withColumn("left", left).where("left > 0")
    nth = F.row_number().over(Window.partitionBy("doc_id").orderBy("f", "h"))
    out = shared.join(some, "doc_id").withColumn("nth", nth).where(F.col("nth") <= F.col("left"))
    return written(out.select("h", "doc_id", "root", "n", (F.col("own") + F.col("nth") - 1).alias("own")), "neardup-prefix")


def _with_roots(rows: DataFrame, comp: DataFrame) -> DataFrame:
    root = comp.select(F.col("a").alias("doc_id"), F.col("b").alias("root"))
    return rows.join(root, "doc_id", "left").withColumn("root", F.coalesce("root", "doc_id"))


def _joined(comp: DataFrame, more: DataFrame) -> DataFrame:
    """Components with further links; those known are stars already, so few rounds are left."""
    if more.isEmpty():
        return comp
    out = components(comp.unionByName(more))
    remove(comp.sparkSession, comp)
    return out


def near_duplicates(docs: DataFrame, most_paired: int = MOST_PAIRED) -> DataFrame:
    """docs(doc_id, text), doc_id unique and not null -> (doc_id, component_id), one row per row."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    prints = written(docs.mapInArrow(_prints, "doc_id long, set binary, n long, fp long, keys array<long>"), "neardup-prints")
    classes = written(prints.groupBy("set").agg(F.min("doc_id").alias("low"), F.first("fp").alias("fp"), F.first("n").alias("n")), "neardup-classes")
    v = prints.join(classes.select(F.col("low").alias("doc_id")), "doc_id", "left_semi").select("doc_id", "n", F.explode("keys").alias("key"))
    seen = v.groupBy("key").agg(F.count("*").alias("c"), F.min("doc_id").alias("lo")).where("c > 1")
    many = written(v.join(seen, "key").select("key", "c", "lo", "doc_id", "n"), "neardup-members")
    settle(spark)
    # fingerprints within two bits: the smallest class of each, and equal ones
    one = written(classes.groupBy("fp").agg(F.min("low").alias("first")), "neardup-fp")
    near = simhash.links(one.select("fp")).join(one.select(F.col("fp").alias("a"), F.col("first").alias("x")), "a").join(one.select(F.col("fp").alias("b"), F.col("first").alias("y")), "b")
    same = classes.join(one, "fp").where("low <> first").select(F.col("first").alias("a"), F.col("low").alias("b"))
    close = near.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).unionByName(same)
    stars = many.where("doc_id <> lo").select(F.col("lo").alias("a"), F.col("doc_id").alias("b")).unionByName(close).distinct()
    sizes = classes.select(F.col("low").alias("id"), "n")
    for side in ("a", "b"):
        stars = stars.join(sizes.select(F.col("id").alias(side), F.col("n").alias(f"n{side}")), side)
    links = written(_verified(stars.where(_fits(F.col("na"), F.col("nb"))).select("a", "b"), docs), "neardup-links")
    settle(spark)
    comp = components(links)
    # what is left: pairs between components that share a key
    of = _with_roots(many.where("c > 2"), comp)
    mixed = of.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 < r1").select("key")
    of = written(of.join(mixed, "key"), "neardup-mixed")
    remove(spark, many)
    few = written(_verified(_apart(of.where((F.col("c") <= most_paired) & (F.col("doc_id") != F.col("lo"))), "key").distinct(), docs), "neardup-few")
    large = written(of.where(F.col("c") > most_paired).select("key", "doc_id", "n"), "neardup-large")
    remove(spark, of)
    members = large.select("doc_id", "n").distinct()
    shared = shared_shingles(members, docs)
    held = shared.groupBy("doc_id").agg(F.count("*").alias("held"))
    members = members.join(held, "doc_id", "left").fillna(0, ["held"])
    members = written(members.select("doc_id", "n", (F.col("n") - F.col("held")).alias("own")), "neardup-own")
    # in a large key the class with the least of its own is the likeliest partner of the others
    known = large.join(members.select("doc_id", "own"), "doc_id")
    best = known.groupBy("key").agg(F.min(F.struct((F.col("own") / F.greatest("n", F.lit(1))).alias("x"), F.col("doc_id").alias("a"), F.col("n").alias("na"), F.col("own").alias("owna"))).alias("m")).select("key", "m.*")
    stars = known.join(best, "key").where((F.col("a") != F.col("doc_id")) & _fits(F.col("na"), F.col("n"), F.col("owna"), F.col("own")))
    stars = written(_verified(stars.select(F.least("a", "doc_id").alias("a"), F.greatest("a", "doc_id").alias("b")).distinct(), docs), "neardup-stars")
    comp = _joined(comp, few.unionByName(stars))
    prefix = prefix_rows(_with_roots(members, comp), shared)
    remove(spark, large, shared, members)
    rest = written(_verified(_apart(prefix, "h", own=True).distinct(), docs), "neardup-rest")
    remove(spark, prefix)
    settle(spark)
    comp = _joined(comp, rest)
    of_class = classes.join(comp.select(F.col("a").alias("low"), F.col("b").alias("root")), "low", "left").select("set", F.coalesce("root", "low").alias("component_id"))
    out = written(prints.select("doc_id", "set").join(of_class, "set").select("doc_id", "component_id"), "neardup-out")
    remove(spark, prints, classes, one, links, few, stars, rest, comp)
    return out
