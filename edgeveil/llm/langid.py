"""Language identification with language-bitmask n-gram filters.

One Bloom filter serves all languages: a slot holds a bit per language (bit-sliced, 64
languages to a word), and the AND of the slots of an n-gram is the set of languages that contain it. A text looks up
its 3- and 4-grams of letters (word edges count as a blank), sums the bits per language and
takes off the hits that the fill of each language's slice gives by chance; the language
with the most hits left wins.

A language holds an n-gram when it is about as frequent there as where it is most frequent
(`least_share` of that rate) and was seen `least_seen` times for every `per_lang` texts of the
language, at least `least_seen` times in all. The filter is learned from all labelled rows,
none is left out, and has a fixed size of 2 ** `bits` slots (8 bytes for every 64 languages),
which is what is broadcast.

Defined results: null text, and text with no letter, is `und` with score 0; rows with null
lang teach nothing; with nothing to learn from all is `und`; n-grams none of which is known
give the first learned language with score 0; repeated rows are judged alike; an empty table
gives an empty table; other columns are not read. Texts are read whole, in pieces of `PIECE`
cut between words (a word longer than a piece is cut inside).
"""

from __future__ import annotations

import re
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import remove, table, written

PER_LANG, LEAST_SEEN, LEAST_SHARE, BITS, HASHES, SEED = 2000, 3, 0.4, 20, 3, 11
PIECE = 1 << 20
MOST_GRAMS = 1 << 21
_MIX = np.uint64(0x9E3779B97F4A7C15)
_GAP = re.compile(r"[\W\d_]")


@cache
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def _cuts(text: str):
    a = 0
    while len(text) - a > 2 * PIECE:
        gap = _GAP.search(text, a + PIECE, a + 2 * PIECE)
        b = gap.start() if gap else a + 2 * PIECE
        yield text[a:b]
        a = b
    yield text[a:]


def grams(text: str | None) -> np.ndarray | None:
    """Hashes of the n-grams of a text; None if it has no letter."""
    if not text:
        return None
    found = []
    for part in _cuts(text):
        c = np.frombuffer(part.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
        c = np.where(_letters()[c], c, 32).astype(np.uint64)
        if not (c != 32).any():
            continue
        c = np.concatenate([[np.uint64(32)], c, [np.uint64(32)]]).astype(np.uint64)
        c = c[np.concatenate([[True], (c[1:] != 32) | (c[:-1] != 32)])]
        for n in (3, 4):
            if len(c) < n:
                continue
            m = len(c) - n + 1
            g, inner = np.full(m, n, np.uint64), np.ones(m, bool)
            for i in range(n):
                one = c[i : i + m]
                g = g * np.uint64(0x110000) + one
                if 0 < i < n - 1:
                    inner &= one != 32
            found.append(g[inner] * _MIX)
    if not found:
        return None
    h = np.concatenate(found)
    return h ^ (h >> np.uint64(29))


def _slots(h: np.ndarray, bits: int, hashes: int):
    for i in range(hashes):
        yield ((h * np.uint64(2 * (SEED + i * 7919) + 1)) >> np.uint64(64 - bits)).astype(np.int64)


class Filter:
    """The learned filter: slots of language bits, names by bit, and the chance of a false hit by language."""

    def __init__(self, names: list[str], lang: np.ndarray, gram: np.ndarray, bits: int = BITS, hashes: int = HASHES):
        self.names, self.bits, self.hashes = names, bits, hashes
        self.planes = []
        chance = []
        for first in range(0, len(names), 64):
            plane = np.zeros(1 << bits, np.uint64)
            mine = (lang >= first) & (lang < first + 64)
            for s in _slots(gram[mine], bits, hashes):
                np.bitwise_or.at(plane, s, np.uint64(1) << (lang[mine] - np.uint64(first)))
            self.planes.append(plane)
            chance += [float(((plane >> np.uint64(i)) & np.uint64(1)).mean()) ** hashes for i in range(min(64, len(names) - first))]
        self.chance = np.array(chance)

    def languages(self, h: np.ndarray) -> list[np.ndarray]:
        """For each 64 languages the bits of those that hold each n-gram."""
        out = [np.full(len(h), np.uint64(0xFFFFFFFFFFFFFFFF)) for _ in self.planes]
        for s in _slots(h, self.bits, self.hashes):
            for mask, plane in zip(out, self.planes, strict=True):
                mask &= plane[s]
        return out

    def judge(self, text: str | None) -> tuple[str, float, float]:
        """(language, its share of all languages' hits, its share of all n-grams)."""
        h = grams(text)
        if h is None or not self.names:
            return "und", 0.0, 0.0
        masks = self.languages(h)
        hits = np.array([int(((masks[i // 64] >> np.uint64(i % 64)) & np.uint64(1)).sum()) for i in range(len(self.names))], float)
        left = np.maximum(0.0, (hits - len(h) * self.chance) / np.maximum(1e-9, 1 - self.chance))
        best = int(left.argmax())
        return self.names[best], float(left[best] / left.sum()) if left.sum() > 0 else 0.0, float(left[best] / max(1, len(h)))

    def predict(self, text: str | None) -> tuple[str, float]:
        return self.judge(text)[:2]


def _count(batches):
    """lang, gram, n of batches of lang and text, summed over MOST_GRAMS n-grams at a time."""

    def summed(seen: dict[str, list]):
        for lang, parts in seen.items():
            g, n = np.unique(np.concatenate(parts), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g.view(np.int64)), pa.array(n)], names=["lang", "gram", "n"])

    seen: dict[str, list] = {}
    held = 0
    for b in batches:
        for lang, text in zip(b.column(0), b.column(1)):
            h = grams(text.as_py())
            if h is not None:
                seen.setdefault(lang.as_py(), []).append(h)
                held += len(h)
            if held > MOST_GRAMS:
                yield from summed(seen)
                seen, held = {}, 0
    yield from summed(seen)


def learn(labelled: DataFrame, per_lang: int = PER_LANG, least_seen: int = LEAST_SEEN, least_share: float = LEAST_SHARE) -> Filter:
    """labelled(doc_id, text, lang) -> Filter."""
    rows = labelled.where("lang is not null and text is not null").select("lang", "text")
    texts = rows.groupBy("lang").agg(F.count("*").alias("texts"))  # a row per language, as the filter has
    counts = rows.mapInArrow(_count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    counts = written(counts, "langid-grams")
    total = counts.groupBy("lang").agg(F.sum("n").alias("all"))
    counts_ = counts.join(F.broadcast(total), "lang").withColumn("rate", F.col("n") / F.col("all"))
    top = counts_.groupBy("gram").agg(F.max("rate").alias("top"))
    often = least_seen * F.greatest(F.lit(1.0), F.col("texts") / per_lang)
    kept = counts_.join(F.broadcast(texts), "lang").where(F.col("n") >= often).join(top, "gram").where(F.col("rate") >= least_share * F.col("top"))
    rows = kept.select("lang", "gram").toPandas()  # seen so often in per_lang texts: no more as texts grow
    remove(labelled.sparkSession, counts)
    names = sorted(rows["lang"].unique().tolist())
    place = {x: i for i, x in enumerate(names)}
    return Filter(names, rows["lang"].map(place).to_numpy(np.uint64), rows["gram"].to_numpy(np.int64).view(np.uint64))


def identify(docs: DataFrame, model: Filter, text: str = "text") -> DataFrame:
    """docs with lang_pred string, score and known double (its shares of all hits and of all n-grams) behind its columns; `text` is read, all columns stay."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    from pyspark.sql.types import DoubleType, StringType, StructType

    def run(batches):
        for b in batches:
            got = [held.value.judge(t) for t in b.column(b.schema.get_field_index(text)).to_pylist()]
            more = [pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64()), pa.array([g[2] for g in got], pa.float64())]
            yield pa.RecordBatch.from_arrays([*b.columns, *more], names=[*b.schema.names, "lang_pred", "score", "known"])

    return docs.mapInArrow(run, StructType([*docs.schema.fields]).add("lang_pred", StringType()).add("score", DoubleType()).add("known", DoubleType()))


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def op1_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = identify(docs.select("doc_id", "text"), learn(docs.where(~held_out())))
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
