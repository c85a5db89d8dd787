"""SimHash near-duplicates, found by deletion-variant signatures.

Two 64-bit fingerprints that differ in at most two bits agree on one of their two halves
but for one bit at most. Every fingerprint is indexed by both halves as they are and by
its lower half with one bit wiped out; equal keys make candidates, which are verified. Wiping
the upper half as well would only find again what is found: with no bit or both bits in
one half, the other is equal, and with a bit in each, the lower half differs by one.

Only different fingerprints are indexed. A key with two fingerprints is itself the pair.
A wildcard key matters only if both values of its bit occur in it. In keys with up to
`MOST_PAIRED` fingerprints all are compared. In larger ones members meet halfway: where the
halves are equal, each takes the other half as it is and with every bit flipped, and two
within two bits share one of these; where a bit is wiped, the rarer value's side takes the
flips and the other side stays as it is. All that share such a value are within two bits,
so a link to the smallest is enough: the work is linear in the members, with no link lost
from any component.

Defined results: null or blank text has fingerprint zero and links like any other; texts of
fewer words than a shingle are one shingle; null ids are rows but never name a component
(null where a component has none else); an empty table gives an empty table; other columns
are not read.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import table, written
from edgeveil.llm.components import components

SHINGLE, SEED, MOST_PAIRED = 3, 42, 16
_WORDS = re.compile(r"[^\x20\x09-\x0D]+")
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
_PART = 1 << 15


def fingerprint(text: str | None, k: int = SHINGLE) -> int:
    words = _WORDS.findall((text or "").lower() if (text or "").isascii() else text.translate(_LOWER))
    if not words:
        return 0
    digest, n = xxhash.xxh64_intdigest, max(1, len(words) - k + 1)
    ones = np.zeros(64, np.int64)
    for a in range(0, n, _PART):
        h = np.array([digest(" ".join(words[i : i + k]), SEED) for i in range(a, min(n, a + _PART))], np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, k: int = SHINGLE) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, fp long, the 64 bits)."""

    def run(batches):
        for b in batches:
            fp = np.array([fingerprint(t, k) for t in b.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp)], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp long")


def _half(fp, s):
    return F.when(s == 0, fp.bitwiseAND(F.lit(0xFFFFFFFF))).otherwise(F.shiftrightunsigned(fp, 32))


def _bit(n):
    return F.expr(f"shiftleft(1L, {n})")


def links(fps: DataFrame, most_paired: int = MOST_PAIRED) -> DataFrame:
    """fps(fp), distinct -> (a, b): links that join exactly the fingerprints of each component."""
    # at = -1: the half as it is; at = 0..31: that bit of it wiped
    v = fps.select("fp", F.explode(F.sequence(F.lit(0), F.lit(1))).alias("s")).select("fp", "s", _half(F.col("fp"), F.col("s")).alias("half"))
    v = v.select("fp", "s", "half", F.explode(F.when(F.col("s") == 0, F.sequence(F.lit(-1), F.lit(31))).otherwise(F.array(F.lit(-1)))).alias("at"))
    v = v.withColumn("bit", F.when(F.col("at") >= 0, F.expr("shiftrightunsigned(half, greatest(at, 0)) & 1L")).otherwise(F.lit(0)))
    key = F.expr("(half - shiftleft(bit, greatest(at, 0))) + shiftleft(cast((at + 1) * 2 + s as bigint), 32)")
    v = v.select("fp", "bit", key.alias("key"))
    seen = v.groupBy("key").agg(F.count("*").alias("n"), F.min("fp").alias("lo"), F.max("fp").alias("hi"), F.sum("bit").alias("ones"))
    exact = F.shiftright("key", 33) == 0
    seen = written(seen.where((F.col("n") > 1) & (exact | F.col("ones").between(1, F.col("n") - 1))).select("key", "n", "ones", "lo", "hi"), "simhash-keys")
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= 2
    twos = seen.where("n = 2").select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    many = written(v.join(seen.where("n > 2").select("key", "n", "ones"), "key"), "simhash-members")
    some = many.where(F.col("n") <= most_paired)
    left, right = some.select("key", F.col("bit").alias("ba"), F.col("fp").alias("a")), some.select("key", F.col("bit").alias("bb"), F.col("fp").alias("b"))
    pairs = left.join(right, "key").where((F.col("a") < F.col("b")) & (exact | (F.col("ba") != F.col("bb")))).select("a", "b")
    # large keys: members meet at other halves one flip away; what is equal then is linked
    rarer = F.col("bit") == (2 * F.col("ones") <= F.col("n")).cast("long")
    flips = F.when(exact, F.sequence(F.lit(-1), F.lit(31))).when(rarer, F.sequence(F.lit(0), F.lit(31))).otherwise(F.array(F.lit(-1)))
    other = _half(F.col("fp"), 1 - F.shiftright("key", 32) % 2)
    big = many.where(F.col("n") > most_paired).withColumn("other", other).withColumn("i", F.explode(flips))
    big = big.select("fp", "key", F.expr("if(i < 0, other, other ^ shiftleft(1L, greatest(i, 0)))").alias("rest"))
    low = big.groupBy("key", "rest").agg(F.min("fp").alias("b"), F.max("fp").alias("top")).where("b < top").drop("top")
    stars = big.join(low, ["key", "rest"]).where("fp <> b").select(F.col("fp").alias("a"), "b").distinct()
    return twos.unionByName(pairs).where(near).unionByName(stars)


def near_duplicates(docs: DataFrame, k: int = SHINGLE) -> DataFrame:
    """docs(doc_id, text) -> doc_id, fp, component_id, one row per row."""
    fps = written(fingerprints(docs, k), "simhash-fp")
    classes = written(fps.groupBy("fp").agg(F.min("doc_id").alias("low")), "simhash-classes")
    comp = components(links(classes.select("fp")))
    root = classes.join(comp.select(F.col("a").alias("fp"), F.col("b").alias("root")), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    root = written(root, "simhash-roots")
    ids = root.groupBy("root").agg(F.min("low").alias("component_id"))
    of = written(root.select("fp", "root").join(ids, "root").select("fp", "component_id"), "simhash-of")
    return fps.join(of, "fp").select("doc_id", "fp", "component_id")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
