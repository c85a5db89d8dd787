"""Removal of byte strings that occur twice, by a hash-compared suffix sort.

A string of `length` bytes is repeated if the suffix that begins with it has a neighbour in
sorted order with as long a common extension. Common extensions are found by binary search
over prefix polynomial hashes, so two suffixes are compared in a logarithm of steps; what
is equal by hash is then compared byte by byte.

Sorting every suffix of a corpus would move many times its size, so two filters that lose
nothing come first. Every string has an anchor: the byte whose seeded `gram`-byte hash is
the smallest (leftmost of equals) of those in the string. It depends on the string alone, so
equal strings have equal grams at their anchors, and only suffixes around grams that occur
twice matter. Of anchors with the same context (all bytes that strings of this anchor can
cover, as a 128-bit cryptographic digest) all strings are repeated, and one of them stands
for the class. Where a gram has several classes, the contexts of those that stand for one
come together by gram, and their suffixes are sorted.

A gram with more than `most` classes is dealt over several tasks. Each of them sorts its
share and passes on one suffix for each distinct string, under a 128-bit cryptographic
digest, and strings that come from two of the tasks are repeated as well.

Defined results: null text is empty; texts shorter than `length` lose nothing; repeated
rows lose all their strings; lone surrogates cannot occur in UTF-8 input; an empty table
gives an empty table; other columns are not read. A text is read in pieces of `PIECE`.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm.common import remove, settle, table, written

LENGTH, GRAM, SEED, MOST = 200, 40, 17, 20_000
_ODD, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
PIECE, CHUNK = 1 << 20, 2_000
_PLACE = np.uint64((1 << 21) - 1)
_BYTES = np.random.default_rng(SEED).integers(1, 1 << 63, 256, np.uint64)


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up = np.concatenate([[np.uint64(1)], np.full(n, _ODD, np.uint64)])
    down = np.concatenate([[np.uint64(1)], np.full(n, pow(int(_ODD), -1, 1 << 64), np.uint64)])
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


_UP, _DOWN = _powers(PIECE + 4 * LENGTH)


class Prefixes:
    """Prefix polynomial hashes of bytes; `place` numbers the bytes of each text from 0 where several stand one behind the other."""

    def __init__(self, data: np.ndarray, place: np.ndarray | None = None):
        self.place = place
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(_BYTES[data] * (_UP[: len(data)] if place is None else _UP[place]), out=self.sums[1:])

    def span(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Hash of the bytes from a up to b, wherever they stand."""
        h = (self.sums[b] - self.sums[a]) * _DOWN[a if self.place is None else self.place[a]]
        return (h ^ (h >> np.uint64(32))) * _MIX


def _lowest(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w values in a row, by blocks."""
    blocks = np.full(-(-len(h) // w) * w, np.iinfo(np.uint64).max)
    blocks[: len(h)] = h
    blocks = blocks.reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    n = len(h) - w + 1
    return np.minimum(behind[:n], ahead[w - 1 : w - 1 + n])


def anchors(data: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(lo, hi, gram): first and last start of the strings of each anchor and the hash of its gram, over a piece."""
    start = np.arange(len(data) - gram + 1)
    h = Prefixes(data).span(start, start + gram)
    # the place stands in the low bits, so that the minimum is the leftmost of equals
    place = (_lowest((h & ~_PLACE) | np.arange(len(h), dtype=np.uint64), length - gram + 1) & _PLACE).astype(np.int64)
    first = np.flatnonzero(np.diff(place, prepend=-1))
    return first, np.append(first[1:], len(place)) - 1, h[place[first]]


def pieces(data: np.ndarray, length: int):
    """(offset, bytes): pieces that hold each string of `length` bytes once."""
    for a in range(0, max(0, len(data) - length + 1), PIECE):
        yield a, data[a : a + PIECE + length - 1]


def _bytes(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)


def _joined(parts: list[np.ndarray]) -> np.ndarray:
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def _find(batches, length: int, gram: int):
    for b in batches:
        out = {c: [] for c in ("rid", "lo", "n", "gram")}
        digests = []
        for rid, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            whole = _bytes(text)
            held = memoryview(whole)
            for a, data in pieces(whole, length):
                lo, hi, g = anchors(data, length, gram)
                digests += [blake2b(held[x:y], digest_size=16).digest() for x, y in zip((lo + a).tolist(), (hi + a + length).tolist())]
                for c, x in zip(out, (np.full(len(lo), rid), lo + a, hi - lo + 1, g.view(np.int64)), strict=True):
                    out[c].append(x)
        ctx = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
        cols = [_joined(v) for v in out.values()]
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in (*cols, np.ascontiguousarray(ctx[:, 0]), np.ascontiguousarray(ctx[:, 1]))], names=[*out, "c0", "c1"])


def _contexts(batches, length: int):
    """(.., text, parts) -> the bytes of each part."""
    for b in batches:
        rows: list[tuple] = []
        for rid, text, parts in zip(*(b.column(c).to_pylist() for c in ("rid", "text", "parts"))):
            data = text.encode("utf-8", "surrogatepass")
            rows += [(p["gram"], p["sub"], p["subs"], rid, p["lo"], p["n"], p["lone"], data[p["lo"] : p["lo"] + p["n"] + length - 1]) for p in parts]
        kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.binary())
        cols = list(zip(*rows)) or [[]] * 8
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["gram", "sub", "subs", "rid", "lo", "n", "lone", "bytes"])


def extension(prefix: Prefixes, a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
    """Common bytes, `most` at most, of the suffixes at a and b: binary search over hashes of their beginnings."""
    low, high = np.zeros(len(a), np.int64), np.full(len(a), most)
    while len(a) and (open_ := low < high).any():
        mid = (low + high + 1) // 2
        same = prefix.span(a, a + mid) == prefix.span(b, b + mid)
        low, high = np.where(open_ & same, mid, low), np.where(open_ & ~same, mid - 1, high)
    return low


def sorted_suffixes(data: np.ndarray, prefix: Prefixes, at: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, extension): the suffixes at `at` sorted by their first `length` bytes, and the common bytes of each with the one before.

    Suffixes that are equal so far form a group. The common extension of a group is skipped in
    one step, and a stable merge sort by the byte behind it splits the group.
    """
    order, group, depth = np.arange(len(at)), np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    common = np.zeros(len(at), np.int64)
    live = order if len(at) > 1 else order[:0]  # places in `order` of groups that may still split
    padded = np.append(data, np.uint8(0))
    while live.size:
        head = np.flatnonzero(np.diff(group[live], prepend=-1))
        to_head = np.repeat(live[head], np.diff(np.append(head, live.size)))
        s, first = at[order[live]], at[order[to_head]]
        more = extension(prefix, first, s, length)
        least = np.minimum.reduceat(np.where(first == s, length, more), head)
        deep = np.repeat(least, np.diff(np.append(head, live.size)))
        depth[live] = deep
        go = deep < length
        done = live[~go]
        common[done] = np.where(np.isin(done, live[head]), common[done], length)
        live, s, deep = live[go], s[go], deep[go]
        if not live.size:
            break
        byte = padded[s + deep].astype(np.int64)
        resort = np.argsort(group[live] * 256 + byte, kind="stable")
        order[live] = order[live][resort]
        byte, old, deep = byte[resort], group[live], deep
        starts = np.concatenate([[True], (old[1:] != old[:-1]) | (byte[1:] != byte[:-1])])
        inner = starts & np.concatenate([[False], old[1:] == old[:-1]])
        common[live[inner]] = deep[inner]
        group[live] = live[np.maximum.accumulate(np.where(starts, np.arange(live.size), 0))]
        size = np.diff(np.append(np.flatnonzero(starts), live.size))
        live = live[np.repeat(size > 1, size)]
    return order, common


def repeated(data: np.ndarray, at: np.ndarray, length: int, place: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, head, again) of the suffixes at `at` whose hash occurs twice: their sorted order, whether each begins a new string, whether it equals another."""
    prefix = Prefixes(data, place)
    h = prefix.span(at, at + length)
    by_hash = np.argsort(h)
    same = h[by_hash[1:]] == h[by_hash[:-1]]
    twice = np.zeros(len(at), bool)
    twice[by_hash[1:][same]] = True
    twice[by_hash[:-1][same]] = True
    twice = np.flatnonzero(twice)
    order, common = sorted_suffixes(data, prefix, at[twice], length)
    order = twice[order]
    equal = common >= length
    # neighbours that are equal by hash: runs that move along together are compared as one piece
    right = np.flatnonzero(equal)
    s, t = at[order[right - 1]], at[order[right]]
    by_run = np.lexsort((s, t - s))
    s, t, right = s[by_run], t[by_run], right[by_run]
    edge = np.flatnonzero(np.concatenate([[True], (np.diff(t - s) != 0) | (np.diff(s) != 1)])) if len(s) else np.zeros(0, np.int64)
    held = data.tobytes()
    for x, y in zip(edge.tolist(), np.append(edge[1:], len(s)).tolist()):
        if held[s[x] : s[y - 1] + length] != held[t[x] : t[y - 1] + length]:
            for i in range(x, y):
                equal[right[i]] = held[s[i] : s[i] + length] == held[t[i] : t[i] + length]
    again = equal | np.append(equal[1:], False)
    return order, ~equal, again


def _chunk(rows: dict[str, list], length: int) -> pa.RecordBatch:
    """Decided spans (key null), and for grams dealt over tasks a row with its key for each distinct string (b = -1: already decided)."""
    size = np.array([len(x) for x in rows["bytes"]], np.int64)
    data = np.frombuffer(b"".join(rows["bytes"]), np.uint8)
    n, lo = np.array(rows["n"], np.int64), np.array(rows["lo"], np.int64)
    owner = np.repeat(np.arange(len(n)), n)
    inside = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    at = (np.cumsum(size) - size)[owner] + inside
    start, rid, lone = lo[owner] + inside, np.array(rows["rid"], np.int64)[owner], np.array(rows["lone"], bool)[owner]
    order, head, again = repeated(data, at, length, np.arange(len(data)) - np.repeat(np.cumsum(size) - size, size))
    gone = np.zeros(len(at), bool)
    gone[order[again]] = True
    open_ = gone & lone
    x = np.flatnonzero(open_ & ~np.concatenate([[False], open_[:-1] & (owner[1:] == owner[:-1])]))
    y = np.flatnonzero(open_ & ~np.concatenate([open_[1:] & (owner[1:] == owner[:-1]), [False]]))
    cols = [rid[x], start[x], start[y] + length, [None] * len(x)]
    if max(rows["subs"], default=1) > 1:
        dealt = np.array(rows["subs"])[owner] > 1
        second = np.zeros(len(at), bool)
        second[order[~head]] = True
        one = np.flatnonzero(dealt & ~second)
        held = data.tobytes()
        keys = [blake2b(held[i : i + length], digest_size=16).digest() for i in at[one].tolist()]
        decided = gone[one] | ~lone[one]
        for i, c in enumerate((rid[one], start[one], np.where(decided, -1, start[one] + length), keys)):
            cols[i] = [*cols[i], *c] if i == 3 else np.concatenate([cols[i], c])
    return pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.binary())], names=["rid", "a", "b", "key"])


def _sorted(batches, length: int, chunk: int):
    """Rows in order of (gram, sub) -> spans; groups stay whole, and small ones are sorted together."""
    held: dict[str, list] = {}
    for b in batches:
        cols = {c: b.column(c).to_pylist() for c in b.schema.names}
        if not held:
            held = {c: [] for c in cols}
        group = list(zip(cols["gram"], cols["sub"]))
        done = 0
        for i, g in enumerate(group):
            before = group[i - 1] if i else (held["gram"][-1], held["sub"][-1]) if held["gram"] else None
            if before is not None and g != before and len(held["gram"]) + i - done >= chunk:
                for c in held:
                    held[c] += cols[c][done:i]
                yield _chunk(held, length)
                held, done = {c: [] for c in cols}, i
        for c in held:
            held[c] += cols[c][done:]
    if held and held["gram"]:
        yield _chunk(held, length)


def _cut(batches, length: int):
    for b in batches:
        cols = [[] for _ in range(5)]
        for doc, text, spans in zip(*(c.to_pylist() for c in b.columns)):
            data, kept, at, n = (text or "").encode("utf-8", "surrogatepass"), [], 0, 0
            gone = 0
            for s in sorted(spans or [], key=lambda s: s["a"]):
                if s["a"] > at or n == 0:
                    kept.append(data[at : s["a"]])
                    n, gone, at = n + 1, gone + s["b"] - s["a"], s["b"]
                elif s["b"] > at:
                    gone, at = gone + s["b"] - at, s["b"]
            kept.append(data[at:])
            rest = b"".join(kept)
            for c, x in zip(cols, (doc, len(data), gone, n, rest), strict=True):
                c.append(x)
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])


def remove_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, most: int = MOST, chunk: int = CHUNK) -> DataFrame:
    """docs(doc_id, text), a plain read of a table -> doc_id, n_bytes, n_removed, n_spans, kept binary."""
    spark = docs.sparkSession
    rows = docs.select(F.monotonically_increasing_id().alias("rid"), "text", F.col("doc_id").cast("long").alias("doc_id"))
    found = written(rows.select("rid", "text").mapInArrow(lambda x: _find(x, length, gram), "rid long, lo long, n long, gram long, c0 long, c1 long"), "anchors")
    grams = written(found.groupBy("gram").agg(F.count("*").alias("all")).where("all > 1").select("gram"), "grams")
    met = written(found.join(grams, "gram", "left_semi"), "anchors-met")
    remove(spark, found, grams)
    settle(spark)
    ctx = ["gram", "c0", "c1"]
    classes = written(met.groupBy(*ctx).agg(F.count("*").alias("times"), F.min(F.struct("rid", "lo", "n")).alias("one")), "classes")
    several = classes.groupBy("gram").agg(F.count("*").alias("m")).where("m > 1")
    subs = F.ceil(F.col("m") / most).cast("int")
    part = F.struct("gram", F.pmod(F.xxhash64("one.rid", "one.lo"), subs).cast("int").alias("sub"), subs.alias("subs"), F.col("one.lo").alias("lo"), F.col("one.n").alias("n"), (F.col("times") == 1).alias("lone"))
    parts = classes.join(several, "gram").select("one.rid", part.alias("part")).groupBy("rid").agg(F.collect_list("part").alias("parts"))
    parts = written(parts, "parts")
    whole = met.join(classes.where("times > 1").select(*ctx), ctx, "left_semi").select("rid", F.col("lo").alias("a"), (F.col("lo") + F.col("n") - 1 + length).alias("b"))
    whole = written(whole.groupBy("rid").agg(F.collect_list(F.struct("a", "b")).alias("spans")), "spans-whole")
    remove(spark, met, classes)
    settle(spark)
    held = rows.select("rid", "text").join(parts.hint("shuffle_hash"), "rid").mapInArrow(lambda x: _contexts(x, length), "gram long, sub int, subs int, rid long, lo long, n long, lone boolean, bytes binary")
    dealt = held.repartition("gram", "sub").sortWithinPartitions("gram", "sub")
    decided = written(dealt.mapInArrow(lambda x: _sorted(x, length, chunk), "rid long, a long, b long, key binary"), "spans-sorted")
    remove(spark, parts)
    settle(spark)
    across = decided.where("key is not null")
    met_again = across.groupBy("key").agg(F.count("*").alias("c")).where("c > 1").select("key")
    single = decided.where("key is null").select("rid", "a", "b").unionByName(across.where("b >= 0").join(met_again, "key", "left_semi").select("rid", "a", "b"))
    spans = whole.unionByName(single.groupBy("rid").agg(F.collect_list(F.struct("a", "b")).alias("spans"))).groupBy("rid").agg(F.flatten(F.collect_list("spans")).alias("spans"))
    spans = written(spans, "spans")
    remove(spark, whole, decided)
    return rows.join(spans.hint("shuffle_hash"), "rid", "left").select("doc_id", "text", "spans").mapInArrow(lambda x: _cut(x, length), "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")


def op9_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
