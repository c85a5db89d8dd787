"""Benchmark decontamination by latent semantic retrieval.

Texts are cut into overlapping passages of words. Passages and benchmark items become
TF-IDF vectors over the items' words (other words count for a passage's length alone), with
document frequencies counted over all documents; words of more than `MOST_SHARE` of the
documents are stop words of the vectors. A randomised SVD gives the latent space: a seeded
random block is multiplied by the passage matrix and its transpose, pass by pass, with partial
products summed over the cluster; a last pass sums the small matrix whose eigenvectors turn
the basis into singular vectors, and those without a singular value go. The passes run over
the items and all passages of all documents; `fit_passages` bounds them, if given, to those of
the smallest seeded hash. The op5 query gives FIT_PASSAGES, the pipeline none.

Every passage of every document is then compared with every item. A pair is a
candidate when the cosine of the latent parts, over the whole lengths of the vectors, reaches
`least_cosine`, or by its words (`Index`): a text that holds a share of an item's words in order holds
some of the item's rarest words, as many of them as make the rest too few. The second way
leaves out no pair that the check below accepts, however large the benchmark is beside the
rank of the space. Candidates are checked word by word: the longest common subsequence of item and passage
must hold `least_lcs` of the shorter one's words (an item longer than a passage is held
against the passage, but one of under a stride counts as a stride), in the passage or in the
passage with as many words as the item has from its neighbours on both sides, or the item's answer, its last `answer_words` words, must stand in
the passage along with `answer_lcs` of it.

Every task holds the items of one part of the benchmark, of `MOST_ITEM_BYTES` at most; a
larger one is searched part by part. Defined results: null or blank texts, and items of fewer than
`least_words` words, match nothing; repeated rows are searched alike, repeated items each
give a row; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import numbered, remove, table, written

TERMS, RANK, PASSES, FIT_PASSAGES, MOST_SHARE, SEED = 1 << 16, 256, 2, 2048, 0.05, 5
WINDOW, STRIDE = 64, 32
LEAST_COSINE, LEAST_LCS, ANSWER_LCS, ANSWER_WORDS, LEAST_WORDS = 0.15, 0.6, 0.4, 8, 8
MOST_ITEM_BYTES = 16 << 20
PIECE = 1 << 18
#: Strides of a text that stand in one row, and words of the space that are worked on at once, so that they stay in the cache.
RUN, SLAB_WORDS = 4096, 512
_TOKEN, _GAP = re.compile(r"[^\W_]+"), re.compile(r"[\W_]")
_ODD, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def tokens(text: str | None) -> list[str]:
    return _TOKEN.findall((text or "").lower())


def windows(n: int, window: int = WINDOW, stride: int = STRIDE) -> range:
    return range(0, max(1, n - window + stride), stride)


@cache
def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Which code points are part of words, and powers of the hash's base up and down."""
    n = 4 * PIECE
    up = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(n, _ODD, np.uint64)]))
    down = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(n, pow(int(_ODD), -1, 1 << 64), np.uint64)]))
    return np.fromiter((chr(c).isalnum() for c in range(0x110000)), bool, 0x110000), up, down


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * _MIX
    return h ^ (h >> np.uint64(29))


def _cuts(text: str) -> Iterator[str]:
    """The text in pieces, cut between words (a word longer than a piece is cut inside)."""
    a = 0
    while len(text) - a > 2 * PIECE:
        gap = _GAP.search(text, a + PIECE, a + 2 * PIECE)
        b = gap.start() if gap else a + 2 * PIECE
        yield text[a:b]
        a = b
    yield text[a:]


def token_hashes(texts: list[str | None]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(place of the first text, hashes of all words, words of each text), for a few texts at a time."""
    held: list[str] = []
    owner: list[int] = []
    first = size = 0

    def flush(last: int):
        inside, up, down = _tables()
        hashes, counts, i = [], np.zeros(last - first, np.int64), 0
        while i < len(held):
            j, n = i + 1, len(held[i])
            while j < len(held) and n + len(held[j]) < PIECE:
                n += len(held[j]) + 1
                j += 1
            c = np.frombuffer("\n".join(held[i:j]).encode("utf-32-le", "surrogatepass"), np.uint32)
            edge = np.flatnonzero(np.diff(inside[c].view(np.int8), prepend=0, append=0))
            a, b = edge[0::2], edge[1::2]
            prefix = np.zeros(len(c) + 1, np.uint64)
            np.cumsum(c * up[: len(c)], out=prefix[1:])
            hashes.append(_mixed((prefix[b] - prefix[a]) * down[a]))
            ends = np.searchsorted(a, np.cumsum([len(x) + 1 for x in held[i:j]]))
            np.add.at(counts, np.array(owner[i:j]) - first, np.diff(ends, prepend=0))
            i = j
        return first, np.concatenate(hashes), counts

    for n, t in enumerate(texts):
        for part in _cuts((t or "").lower()):
            held.append(part)
            owner.append(n)
            size += len(part) + 1
        if size >= PIECE:
            yield flush(n + 1)
            held, owner, first, size = [], [], n + 1, 0
    if held:
        yield flush(len(texts))


def hashes_of(words: list[str]) -> np.ndarray:
    """The hash of each word, all of them letters and digits."""
    return np.concatenate([h for _, h, _ in token_hashes([" ".join(words)])]) if words else np.zeros(0, np.uint64)


class Vocabulary:
    """A set of words, found among hashes: a table of a million slots first, then exactly."""

    def __init__(self, hashes: np.ndarray):
        self.hashes = np.unique(hashes)
        self.slots = np.zeros(1 << 20, bool)
        self.slots[self.hashes >> np.uint64(44)] = True

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places in h of words of the set, their numbers)."""
        at = np.flatnonzero(self.slots[h >> np.uint64(44)])
        n = np.searchsorted(self.hashes, h[at])
        ok = self.hashes[np.minimum(n, len(self.hashes) - 1)] == h[at] if len(self.hashes) else np.zeros(len(at), bool)
        return at[ok], n[ok]


def _spread(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """first, first + 1, .. of each, n of them."""
    return np.repeat(first - (np.cumsum(n) - n), n) + np.arange(n.sum())


def _runs(counts: np.ndarray, at: np.ndarray, term: np.ndarray) -> pa.RecordBatch:
    """(sizes, words): the known words of texts by stride, in rows of up to RUN passages; a passage is a stride and the next."""
    strides = -(-counts // STRIDE)
    base, begin = np.cumsum(strides) - strides, np.cumsum(counts) - counts
    doc = np.repeat(np.arange(len(counts)), counts)[at]
    sizes = np.bincount(base[doc] + (at - begin[doc]) // STRIDE, minlength=int(strides.sum()))
    ends = np.concatenate([[0], np.cumsum(sizes)])
    rows = np.maximum(1, -(-(strides - 1) // RUN)) * (strides > 0)
    owner = np.repeat(np.arange(len(counts)), rows)
    first = _spread(np.zeros(len(counts), np.int64), rows) * RUN
    first, n = base[owner] + first, np.minimum(RUN + 1, strides[owner] - first)  # the last stride of a row is the first of the next one
    some = ends[first + n] > ends[first]
    first, n = first[some], n[some]
    words = ends[first + n] - ends[first]
    lists = lambda x, n: pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(x, pa.int32()))
    sizes, words = lists(sizes[_spread(first, n)], n), lists(term[_spread(ends[first], words)], words)
    none = lambda kind: pa.nulls(len(first), kind)
    return pa.RecordBatch.from_arrays([none(pa.int32()), none(pa.int64()), none(pa.int64()), words, sizes], names=["term", "n", "hash", "words", "sizes"])


def survey(docs: DataFrame, vocabulary: Vocabulary, most: int | None = None) -> DataFrame:
    """docs(doc_id, text) -> in one pass: (term, n), documents that hold a word (all documents under -1); and (sizes, words), the known words of all texts by stride, or with `most` (hash, words), per task the passages of the smallest hash."""
    held = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches):
        v = held.value
        df, n_docs = np.zeros(len(v.hashes), np.int64), 0
        kept: list[tuple[int, list[int]]] = []
        worst = None
        for b in batches:
            ids = b.column(0).to_pylist()
            n_docs += len(ids)
            for first, h, counts in token_hashes(b.column(1).to_pylist()):
                owner = np.repeat(np.arange(len(counts)), counts)
                at, term = v.find(h)
                pairs = np.unique(owner[at] * max(1, len(df)) + term)
                df += np.bincount(pairs % max(1, len(df)), minlength=len(df))
                if most is None:
                    yield _runs(counts, at, term)
                    continue
                # passages: hashed by document, place and words at both ends, so that rows of the same id differ
                begin = np.cumsum(counts) - counts
                number = np.where(counts > 0, np.maximum(1, -(-(counts - STRIDE) // STRIDE)), 0)
                doc = np.repeat(np.arange(len(counts)), number)
                a = (np.arange(len(doc)) - np.repeat(np.cumsum(number) - number, number)) * STRIDE
                x, y = begin[doc] + a, begin[doc] + np.minimum(a + WINDOW, counts[doc])
                name = np.array([-1 if i is None else i for i in ids[first : first + len(counts)]], np.int64).view(np.uint64)[doc]
                key = _mixed(_mixed(_mixed(name + np.uint64(SEED)) + a.astype(np.uint64)) + h[x] + _mixed(h[y - 1])) >> np.uint64(1) if len(doc) else np.zeros(0, np.uint64)
                low = np.argsort(key)[:most]
                if worst is not None:
                    low = low[key[low] < worst]
                for i in low.tolist():
                    lo, hi = np.searchsorted(at, (x[i], y[i]))
                    kept.append((int(key[i]), term[lo:hi].tolist()))
                if len(kept) > 4 * most:
                    kept = sorted(kept)[:most]
                    worst = kept[-1][0]
        kept = sorted(kept)[:most]
        n = len(df) + 1
        yield pa.RecordBatch.from_arrays(
            [
                pa.array([*range(-1, len(df)), *[None] * len(kept)], pa.int32()), pa.array([n_docs, *df.tolist(), *[None] * len(kept)], pa.int64()),
                pa.array([*[None] * n, *[k for k, _ in kept]], pa.int64()), pa.array([*[None] * n, *[w for _, w in kept]], pa.list_(pa.int32())),
                pa.nulls(n + len(kept), pa.list_(pa.int32())),
            ],
            names=["term", "n", "hash", "words", "sizes"],
        )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "term int, n long, hash long, words array<int>, sizes array<int>")


def _weights(words: list[int], lat: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Latent terms and weights of a passage given by its words; repeated words add up."""
    n = np.array(words, np.int64)
    n = n[lat[n] >= 0] if len(n) else n
    return lat[n], idf[n]


def _slabs(batch: pa.RecordBatch, lat: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(latent words, the stride of each, strides by row) of some rows (words[, sizes]) at a time; without sizes a row is one stride."""
    words = batch.column("words").fill_null([])
    long = np.diff(words.offsets.to_numpy())
    if "sizes" in batch.schema.names:
        sizes = batch.column("sizes").fill_null([])
        strides, sizes = np.diff(sizes.offsets.to_numpy()), sizes.flatten().to_numpy()
    else:
        strides, sizes = np.ones(len(long), np.int64), long
    words = words.flatten().to_numpy()
    row, ends = np.repeat(np.arange(len(long)), long), np.concatenate([[0], np.cumsum(strides)])
    stride, use = np.repeat(np.arange(len(sizes)), sizes), lat[words] >= 0
    words, stride, row = words[use], stride[use], row[use]
    a = 0
    while a < len(words):  # whole rows
        last = row[min(len(row), a + SLAB_WORDS) - 1]
        b = int(np.searchsorted(row, last, "right"))
        low = row[a]
        yield words[a:b], stride[a:b] - ends[low], strides[low : last + 1]
        a = b


def _passages(words: np.ndarray, stride: np.ndarray, strides: np.ndarray, lat: np.ndarray, idf: np.ndarray, terms: int) -> tuple[np.ndarray, ...]:
    """(strides with a word, latent term and weight of each; where passages begin, which have a second stride, their lengths)."""
    total = int(strides.sum())
    key, place = np.unique(stride * terms + lat[words], return_inverse=True)
    weight = np.bincount(place, idf[words])  # repeated words add up
    at, term = np.divmod(key, terms)
    after = np.minimum(np.searchsorted(key, key + terms), len(key) - 1)
    both = np.where(key[after] == key + terms, weight * weight[after], 0.0)
    square, cross = np.bincount(at, weight**2, total + 1), np.bincount(at, both, total + 1)
    nth, of = _spread(np.zeros(len(strides), np.int64), strides), np.repeat(strides, strides)
    begins = np.flatnonzero((nth == 0) | (nth < of - 1))
    two = (nth[begins] < of[begins] - 1).astype(float)
    length = square[begins] + two * (square[begins + 1] + 2 * cross[begins])
    some = length > 0
    return at, term, weight, begins[some], two[some, None], np.sqrt(length[some])[:, None]


def fit_basis(fit: DataFrame, lat: np.ndarray, idf: np.ndarray, terms: int, rank: int = RANK, passes: int = PASSES) -> tuple[np.ndarray, np.ndarray]:
    """fit(words array<int>[, sizes array<int>]), a passage a row, or with sizes words by stride -> (terms x rank singular vectors, singular values) of the rows of unit length, by randomised SVD."""
    sc = fit.sparkSession.sparkContext
    rank = max(1, min(rank, terms))
    basis = np.linalg.qr(np.random.default_rng(SEED).standard_normal((max(1, terms), rank)))[0]
    slab_rows = 512

    def product(basis: np.ndarray, small: bool) -> np.ndarray:
        """Sum over rows x of x^T (x basis), or of (x basis)^T (x basis)."""
        held = sc.broadcast((lat, idf, basis))

        def partial(batches):
            lat, idf, basis = held.value
            out = np.zeros((basis.shape[1] if small else basis.shape[0], basis.shape[1]))
            for b in batches:
                for slab in _slabs(b, lat):
                    at, term, weight, begins, two, length = _passages(*slab, lat, idf, len(basis))
                    z = np.zeros((int(slab[2].sum()) + 1, basis.shape[1]))
                    head = np.flatnonzero(np.diff(at, prepend=-1))
                    z[at[head]] = np.add.reduceat(weight[:, None] * basis[term], head, axis=0)
                    passage = (z[begins] + two * z[begins + 1]) / length
                    if small:
                        out += passage.T @ passage
                        continue
                    passage /= length
                    z[:] = 0.0
                    z[begins] = passage
                    z[begins + 1] += two * passage
                    order = np.argsort(term, kind="stable")
                    head = np.flatnonzero(np.diff(term[order], prepend=-1))
                    out[term[order[head]]] += np.add.reduceat(weight[order, None] * z[at[order]], head, axis=0)
            cut = range(0, len(out), slab_rows)
            yield pa.RecordBatch.from_arrays([pa.array([a // slab_rows for a in cut], pa.int32()), pa.array([out[a : a + slab_rows].tobytes() for a in cut], pa.binary())], names=["slab", "cells"])

        def added(t: pa.Table) -> pa.Table:
            total = np.sum([np.frombuffer(x.as_buffer(), np.float64) for x in t["cells"]], axis=0)
            return pa.table({"slab": t["slab"][:1], "cells": pa.array([total.tobytes()], pa.binary())})

        sums = fit.select("words", *(["sizes"] if "sizes" in fit.columns else [])).mapInArrow(partial, "slab int, cells binary").groupBy("slab").applyInArrow(added, "slab int, cells binary")
        parts = sorted((r["slab"], r["cells"]) for r in sums.collect())  # terms x rank cells at most
        held.unpersist()
        return np.concatenate([np.frombuffer(c, np.float64) for _, c in parts]).reshape(-1, basis.shape[1]) if parts else np.zeros_like(basis)

    for _ in range(passes):
        basis = np.linalg.qr(product(basis, False))[0]
    value, turn = np.linalg.eigh(product(basis, True)[:rank, :rank])
    keep = np.flatnonzero(value > 1e-9 * max(1e-300, value.max(initial=0.0)))[::-1]
    return basis @ turn[:, keep], np.sqrt(value[keep])


def lcs(a: list, b: list) -> int:
    """Longest common subsequence, one big integer per row."""
    at: dict = {}
    for i, x in enumerate(a):
        at[x] = at.get(x, 0) | 1 << i
    full = row = (1 << len(a)) - 1
    for x in b:
        u = row & at.get(x, 0)
        row = (row + u | row - u) & full
    return len(a) - row.bit_count()


def verdict(item: list[str], passage: list[str], least_lcs: float = LEAST_LCS) -> tuple[float, bool]:
    """Share of the shorter one's words in the longest common subsequence, and whether the item is in the passage."""
    share = lcs(item, passage) / max(1, min(len(item), max(STRIDE, len(passage))))
    if share >= least_lcs:
        return share, True
    answer = " " + " ".join(item[-ANSWER_WORDS:]) + " "
    return share, share >= ANSWER_LCS and answer in " " + " ".join(passage) + " "


def widened(words: list[str], a: int, n: int) -> list[str]:
    """The passage at a and n words on both sides: spans of up to 2 n + STRIDE words lie whole in one of these."""
    return words[max(0, a - n) : a + WINDOW + n]


class Index:
    """Items by their rarest words: every (passage, item) that `verdict` can accept, as it is or widened, is among `candidates`.

    Of an item's n words a passage, as it is or widened, that holds `need` of them in order misses
    at most n - need, so of the n - need + k rarest it holds k. Items longer than a passage have a second entry with
    the words that a short last passage can do with, and the answer's rarest words are a third.
    """

    AT_LEAST = 3

    def __init__(self, items: list[list[str]], idf: dict[str, float], least_lcs: float = LEAST_LCS):
        self.items, self.need, self.counts, self.answers = items, [], [], []
        posts: list[tuple[str, int]] = []
        self.least: list[int] = []
        for i, item in enumerate(items):
            rare = sorted(item, key=lambda w: (-idf.get(w, math.inf), w))
            n = len(item)
            entries = []
            for m in (n, min(n, STRIDE)):
                need = max(1, math.ceil(least_lcs * m - 1e-9))
                k = min(self.AT_LEAST, need)
                entries.append((set(rare[: n - need + k]), k))
            answer = sorted(set(item[-ANSWER_WORDS:]), key=lambda w: (-idf.get(w, math.inf), w))[: self.AT_LEAST]
            entries.append((set(answer), len(answer)))
            for e, (words, k) in enumerate(entries):
                if e != 1 or n > STRIDE:
                    posts += [(w, 3 * i + e) for w in words]
                self.least.append(k)
            self.need.append(max(1, math.ceil(least_lcs * min(n, STRIDE) - 1e-9)))
            self.answers.append(set(item[-ANSWER_WORDS:]))
            self.counts.append(Counter(item))
        self.all = Vocabulary(hashes_of(sorted({w for x in items for w in x})))
        names = sorted({w for w, _ in posts})
        h = hashes_of(names)
        self.words = Vocabulary(h)
        number = dict(zip(names, np.searchsorted(self.words.hashes, h).tolist()))
        by = sorted((number[w], e) for w, e in posts)
        self.ptr = np.searchsorted(np.array([n for n, _ in by], np.int64), np.arange(len(self.words.hashes) + 1))
        self.entry = np.array([e for _, e in by], np.int64)
        # of each item its words as cells, how often it has them, and which are of its answer
        cells = [np.searchsorted(self.all.hashes, hashes_of(x)) for x in items]
        self.times, self.ends = np.zeros((len(items), WINDOW), np.int64), np.zeros((len(items), WINDOW), bool)
        keys, places = [], []
        for i, words in enumerate(cells):
            own, times = np.unique(words, return_counts=True)
            self.times[i, : len(own)] = times
            self.ends[i, np.searchsorted(own, words[-ANSWER_WORDS:])] = True
            keys.append(i * len(self.all.hashes) + own)
            places.append(np.arange(len(own)))
        self.cells, self.cell_place = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (keys, places))
        self.sizes = np.array([len(x) for x in items], np.int64)
        self.need_long = np.array([max(1, math.ceil(least_lcs * len(x) - 1e-9)) for x in items], np.int64)
        self.need = np.array(self.need, np.int64)
        self.enough = np.array(self.least, np.int64)
        self.reach = np.repeat([WINDOW + 2 * len(x) for x in items], 3)

    def texts(self, h: np.ndarray, counts: np.ndarray, known: tuple[np.ndarray, np.ndarray] | None = None) -> Iterator[tuple[int, int, list[int]]]:
        """(text, item, places): where enough rare words begin within a passage's reach, with enough of the item's words about them; of all words of some texts. known: where words of `all` stand in h."""
        at, n = self.words.find(h)
        times = self.ptr[n + 1] - self.ptr[n]
        entry = self.entry[np.repeat(self.ptr[n], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)]
        at = np.repeat(at, times)
        doc = np.repeat(np.arange(len(counts)), counts)[at]
        begin = np.cumsum(counts) - counts
        last = np.maximum(0, -(-(counts - STRIDE) // STRIDE) - 1) * STRIDE
        ok = (entry % 3 != 1) | (at - begin[doc] >= last[doc])
        entry, at = entry[ok], at[ok]
        pair = doc[ok] * max(1, len(self.enough)) + entry
        order = np.argsort(pair, kind="stable")  # the places of a pair stay in order
        pair, entry, at = pair[order], entry[order], at[order]
        ahead = np.arange(len(pair)) + self.enough[entry] - 1
        inside = ahead < len(pair)
        ahead = np.where(inside, ahead, 0)
        ok = inside & (pair[ahead] == pair) & (at[ahead] - at < self.reach[entry])
        n = max(1, len(self.items))
        doc, item = np.divmod(pair[ok] // 3, n)
        # one look at about as many words as the item has, with all that a passage there can reach
        look = np.unique(np.stack([doc, item, (at[ok] - begin[doc]) // self.sizes[item]]), axis=1)
        known, term = self.all.find(h) if known is None else known
        for x in range(0, look.shape[1], 4096):
            doc, item, nth = look[:, x : x + 4096]
            size, count = self.sizes[item], counts[doc]
            reach = WINDOW + 2 * size
            upto = (nth + 1) * size + reach
            lo = np.searchsorted(known, begin[doc] + np.maximum(0, nth * size - reach))
            long = np.searchsorted(known, begin[doc] + np.minimum(count, upto)) - lo
            of = np.repeat(np.arange(len(doc)), long)
            cell = item[of] * len(self.all.hashes) + term[np.repeat(lo, long) + np.arange(len(of)) - np.repeat(np.cumsum(long) - long, long)]
            k = np.minimum(np.searchsorted(self.cells, cell), len(self.cells) - 1)
            own = self.cells[k] == cell
            there = np.bincount(of[own] * WINDOW + self.cell_place[k[own]], minlength=len(doc) * WINDOW).reshape(-1, WINDOW)
            need = np.where(upto > last[doc], self.need[item], self.need_long[item])
            good = (np.minimum(there, self.times[item]).sum(axis=1) >= need) | ((there > 0) | ~self.ends[item]).all(axis=1)
            looks: dict[tuple[int, int], list[int]] = {}
            for d, i, a in zip(doc[good].tolist(), item[good].tolist(), (nth * size)[good].tolist()):
                looks.setdefault((d, i), []).append(a)
            yield from ((d, i, places) for (d, i), places in looks.items())

    def passages(self, words: list[str], i: int, looks: list[int]) -> set[tuple[int, int]]:
        """(start of a passage, item) where the item may stand, given the places of `texts`."""
        out, n, count, answer = set(), len(self.items[i]), self.counts[i], self.answers[i]
        last, reach = windows(len(words))[-1], WINDOW + 2 * n
        for at in looks:
            done = at + n
            # no other word can be in the subsequence of any passage about here
            near = [w for w in words[max(0, at - reach) : done + reach] if w in count]
            need = self.need[i] if done + reach > last else self.need_long[i]
            if lcs(self.items[i], near) >= need or answer.issubset(near):
                low = max(0, -(-(at - WINDOW - n + 1) // STRIDE) * STRIDE)
                out.update((a, i) for a in range(low, min(last, done + n) + 1, STRIDE))
        return out

    def candidates(self, words: list[str]) -> set[tuple[int, int]]:
        """(start of a passage, item) of one text's words."""
        out: set[tuple[int, int]] = set()
        for _, i, looks in self.texts(hashes_of(words), np.array([len(words)])):
            out |= self.passages(words, i, looks)
        return out


class Space:
    """The latent space: weights of an item's words, and the items in it. With fewer items than dimensions the products with all items stand in the place of the basis."""

    def __init__(self, vocabulary: Vocabulary, lat: np.ndarray, idf: np.ndarray, unknown: float, basis: np.ndarray, items: list[np.ndarray]):
        self.vocabulary, self.lat, self.square, self.unknown = vocabulary, lat, idf.astype(float) ** 2, unknown**2
        z = np.zeros((len(items), basis.shape[1]), np.float32)
        for i, words in enumerate(items):
            t, w = _weights(words, lat, idf)
            z[i] = (w @ basis[t]) / max(1e-12, math.sqrt(self.square[words].sum()))
        by_word = np.flatnonzero(lat >= 0)
        held = np.zeros((len(lat), basis.shape[1]), np.float32)
        held[by_word] = basis[lat[by_word]] * idf[by_word, None]
        self.product = z.T if len(items) > basis.shape[1] else None
        self.held = held if self.product is not None else held @ z.T

    def near(self, h: np.ndarray, counts: np.ndarray, known: tuple[np.ndarray, np.ndarray], least: float) -> dict[int, dict[tuple[int, int], float]]:
        """text -> {(start of a passage, item): cosine}, of all words of some texts; known: where words of the vocabulary stand in h."""
        at, n = known
        chunks = -(-counts // STRIDE)
        base = np.cumsum(chunks) - chunks
        doc = np.repeat(np.arange(len(counts)), counts)
        chunk = base[doc] + (np.arange(len(h)) - np.repeat(np.cumsum(counts) - counts, counts)) // STRIDE
        length = np.full(len(h), self.unknown)
        length[at] = self.square[n]
        total = int(chunks.sum())
        length = np.append(np.bincount(chunk, length, total), 0.0)
        use = self.lat[n] >= 0
        at, n = at[use], n[use]
        if not len(at):
            return {}
        here = chunk[at]
        head = np.flatnonzero(np.diff(here, prepend=-1))
        z = np.zeros((total + 1, self.held.shape[1]), np.float32)
        z[here[head]] = np.add.reduceat(self.held[n], head, axis=0)
        of = np.repeat(np.arange(len(counts)), chunks)
        nth = np.arange(total) - base[of]
        begins = np.flatnonzero((nth == 0) | (nth < chunks[of] - 1))
        two = (nth[begins] < chunks[of[begins]] - 1)[:, None]
        some = begins[z[begins].any(axis=1) | (z[begins + 1].any(axis=1) & two[:, 0])]
        two = (nth[some] < chunks[of[some]] - 1)[:, None]
        z, length = z[some] + z[some + 1] * two, np.sqrt(length[some] + length[some + 1] * two[:, 0])
        cosine = (z if self.product is None else z @ self.product) / np.maximum(1e-12, length)[:, None]
        out: dict[int, dict[tuple[int, int], float]] = {}
        for p, i in zip(*(x.tolist() for x in np.nonzero(cosine >= least))):
            out.setdefault(int(of[some[p]]), {})[int(nth[some[p]]) * STRIDE, i] = float(cosine[p, i])
        return out


def _model(docs: DataFrame, ids: list, words: list[list[str]], least_lcs: float, fit_passages: int | None) -> tuple:
    spark = docs.sparkSession
    flat = [hashes_of(w) for w in words]
    vocabulary = Vocabulary(np.concatenate(flat) if flat else np.zeros(0, np.uint64))
    numbers = [np.searchsorted(vocabulary.hashes, h) for h in flat]
    seen = written(survey(docs, vocabulary, fit_passages), "decontam-survey")
    counts = seen.where("term is not null").groupBy("term").agg(F.sum("n").alias("n")).toPandas()  # one row per word of the items
    df = np.zeros(len(vocabulary.hashes) + 1)
    df[counts["term"].to_numpy() + 1] = counts["n"].to_numpy()
    all_docs, df = df[0], df[1:]
    idf = (np.log((1 + all_docs) / (1 + df)) + 0.1).astype(np.float32)
    known = np.flatnonzero(df <= max(100, MOST_SHARE * all_docs))
    lat = np.full(len(df), -1)
    lat[known] = np.arange(len(known)) % TERMS
    if fit_passages is None:
        fit = seen.where("sizes is not null")
    else:
        few = written(seen.where("hash is not null").orderBy("hash", "words").limit(fit_passages).select("words"), "decontam-fit")
        remove(spark, seen)
        seen, fit = few, few.withColumn("sizes", F.array(F.size("words")))
    fit = fit.select("words", "sizes").unionByName(spark.createDataFrame([(n.tolist(), [len(n)]) for n in numbers], "words array<int>, sizes array<int>"))
    basis, _ = fit_basis(fit, lat, idf, min(TERMS, len(known)))
    remove(spark, seen)
    space = Space(vocabulary, lat, idf, math.log(1 + all_docs) + 0.1, basis.astype(np.float32), numbers)
    by_word = {w: float(idf[n]) for item, at in zip(words, numbers) for w, n in zip(item, at.tolist())}
    return ids, words, space, Index(words, by_word, least_lcs)


def _search(docs: DataFrame, model: tuple, least_cosine: float, least_lcs: float) -> DataFrame:
    held = docs.sparkSession.sparkContext.broadcast(model)

    def search(batches):
        ids, items, space, index = held.value
        for b in batches:
            names, rids, texts = (c.to_pylist() for c in b.columns)
            out: dict[tuple, tuple] = {}
            for first, h, counts in token_hashes(texts):
                known = space.vocabulary.find(h)
                near = space.near(h, counts, known, least_cosine)
                by_word: dict[int, list[tuple]] = {}
                for d, i, looks in index.texts(h, counts, known):
                    by_word.setdefault(d, []).append((i, looks))
                for d in near.keys() | by_word.keys():
                    w, cosine = tokens(texts[first + d]), near.get(d, {})
                    pairs = set(cosine)
                    for i, looks in by_word.get(d, ()):
                        pairs |= index.passages(w, i, looks)
                    for a, i in pairs:
                        share, found = verdict(items[i], w[a : a + WINDOW], least_lcs)
                        if not found:
                            share, found = verdict(items[i], widened(w, a, len(items[i])), least_lcs)
                        if found:
                            key = (names[first + d], rids[first + d], ids[i])
                            out[key] = max(out.get(key, (0.0, 0.0)), (share, cosine.get((a, i), 0.0)))
            cols = list(zip(*[(*k, v[1], v[0]) for k, v in out.items()])) or [[]] * 5
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["doc_id", "rid", "item_id", "cosine", "lcs"])

    rows = docs.select(F.col("doc_id").cast("long"), F.monotonically_increasing_id().alias("rid"), "text")
    return rows.mapInArrow(search, FOUND)


FOUND = "doc_id long, rid long, item_id long, cosine double, lcs double"


def contaminated(docs: DataFrame, benchmark: DataFrame, least_cosine: float = LEAST_COSINE, least_lcs: float = LEAST_LCS, fit_passages: int | None = None, most_item_bytes: int = MOST_ITEM_BYTES) -> DataFrame:
    """docs(doc_id, text), benchmark(item_id, text) -> doc_id, rid, item_id, cosine, lcs: items found, best passage each.

    docs must be a plain read of a table: rid is a row's place in the read. cosine is that of the
    passage, 0 if under `least_cosine`.
    """
    spark = docs.sparkSession
    size = benchmark.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts, found = max(1, -(-size // most_item_bytes)), []
    for part in range(parts):
        mine = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part)
        rows = sorted((tuple(r) for r in mine.collect()), key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))  # most_item_bytes of them, about
        ids, words = [], []
        for i, t in rows:
            w = tokens(t)
            if len(w) >= LEAST_WORDS:
                for a in windows(len(w)):
                    if a == 0 or len(w) - a >= LEAST_WORDS:
                        ids.append(i)
                        words.append(w[a : a + WINDOW])
        if not words:
            continue
        one = _search(docs, _model(docs, ids, words, least_lcs, fit_passages), least_cosine, least_lcs)
        found.append(one if parts == 1 else written(one, "decontam-found"))
    if not found:
        return spark.createDataFrame([], FOUND)
    out = found[0]
    for one in found[1:]:
        out = out.unionByName(one)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of docs that hold no item, columns as given."""
    bad = contaminated(docs, benchmark, **options).select("rid").distinct()
    return numbered(docs).join(bad.hint("shuffle_hash"), "rid", "left_anti").select("rec.*")


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = contaminated(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"), fit_passages=FIT_PASSAGES)
    return out.select("doc_id", "item_id", "cosine", "lcs")
