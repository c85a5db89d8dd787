"""All pairs of upper vertices by tiles of packed lists: lists move, pairs do not.

A tile is a row: the packed lists of consecutive vertices of a run. Every two tiles meet once,
in a task of their own, where they are worked on part by part: counts of shared cells are matrix
products of their bits, or sums over the cells of the shorter lists, and pairs leave as columns, so
that no pair is shuffled or kept. Disk holds lists times (tiles + 1), so tiles are large and parts
small; what is left to do with a pair (sums, classes, filters) follows in the same task.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from itertools import product
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeveil.sources.graphs import released

#: Vertices and bytes of a tile at most, tasks wanted at least, and words of a list up to which whole lists are held.
TILE, TILE_BYTES, TASKS, MOST_WORDS = 8192, 48 << 20, 32, 4096
#: Vertices of a part of a tile at most.
PART = 2048
#: Pairs and cells of a list that are worked on at once, and bytes of a tile's bits up to which they stay unpacked.
PAIRS, CELLS, UNPACKED = 1 << 20, 4096, 16 << 20
#: Two rows stand in one number of a product, the second TWO times as high: its 24 digits are exact for counts below TWO.
TWO = 1 << 12
#: Steps of a product that a cell of a listed vertex costs, and lists that are added up at once.
LISTED, LISTS = 16, 256
#: Bits of a count of shared cells (of MOST_WORDS words at most), below the 11 of a place in a part.
BITS = 19
#: Pairs that formulas are worked out for at once, so that they stay in the cache.
FORMULA = 1 << 14


def fits(n2: int) -> bool:
    return -(-n2 // 64) <= MOST_WORDS


def tile_of(n1: int, n2: int, columns: int, seeds: int = 1) -> int:
    """Vertices in a tile, by public sizes."""
    return max(64, min(TILE, TILE_BYTES // max(1, -(-n2 // 64) * 8 * columns), ceil(n1 / ceil(sqrt(2 * TASKS / seeds)))))


def moved(n1: int, n2: int, columns: int) -> int:
    """Bytes that a run's lists take when all tiles meet."""
    return n1 * -(-n2 // 64) * 8 * columns * (1 + ceil(n1 / tile_of(n1, n2, columns)))


class Lists:
    """The cells of some vertices, one after the other, and where those of each begin."""

    def __init__(self, places: np.ndarray, starts: np.ndarray, words: int):
        self.places, self.starts, self.words = places, starts, words

    def __len__(self) -> int:
        return len(self.starts) - 1

    def __getitem__(self, rows: slice) -> Lists:
        first, stop, _ = rows.indices(len(self))
        starts = self.starts[first : stop + 1]
        return Lists(self.places[starts[0] : starts[-1]], starts - starts[0], self.words)

    @staticmethod
    def of(packed: np.ndarray) -> Lists:
        u, word = np.nonzero(packed)
        at, bit = np.nonzero(np.unpackbits(packed[u, word].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
        n = np.bitwise_count(packed.view(np.uint64)).sum(axis=1, dtype=np.int64)
        return Lists((word[at] * 64 + bit).astype(np.int32), np.concatenate([[0], np.cumsum(n)]).astype(np.int32), packed.shape[1])

    def packed(self) -> np.ndarray:
        out = np.zeros((len(self), self.words), np.int64)
        owner = np.repeat(np.arange(len(self)), np.diff(self.starts))
        np.bitwise_or.at(out, (owner, self.places // 64), np.int64(1) << (self.places % 64).astype(np.int64))
        return out


def stored(packed: np.ndarray) -> bytes:
    """Words as they are, or as lists where these are shorter."""
    if 4 * (int(np.bitwise_count(packed.view(np.uint64)).sum(dtype=np.int64)) + len(packed) + 1) >= packed.nbytes:
        return packed.tobytes()
    x = Lists.of(packed)
    return x.starts.tobytes() + x.places.tobytes()


def opened(cell: pa.Buffer, n: int, words: int) -> np.ndarray | Lists:
    """What `stored` made, of n vertices."""
    if cell.size == n * words * 8:
        return np.frombuffer(cell, np.int64).reshape(n, words)
    x = np.frombuffer(cell, np.int32)
    return Lists(x[n + 1 :], x[: n + 1], words)


class Tile:
    """Vertices first..first + n - 1 of a run: bits by column, as words or lists, and values by vertex."""

    def __init__(self, first: int, bits: dict[str, np.ndarray | Lists], values: dict[str, np.ndarray]):
        self.first, self.given, self.values = first, bits, values
        one = next(iter(bits.values()))
        self.n, self.width = len(one), one.words if isinstance(one, Lists) else one.shape[1]
        self.ids = np.arange(first, first + self.n)
        self._bits: dict[tuple, np.ndarray] = {}
        self._words: dict[tuple, np.ndarray] = {}
        self._packed: dict[str, np.ndarray] = {}
        self._lists: dict[str, Lists] = {}
        self._across: dict[str, np.ndarray] = {}

    def packed(self, column: str) -> np.ndarray:
        if column not in self._packed:
            x = self.given[column]
            self._packed[column] = x.packed() if isinstance(x, Lists) else x
        return self._packed[column]

    def bits(self, column: Sequence[str], rows: slice, words: np.ndarray) -> np.ndarray:
        """How many of the columns have a cell of these words."""
        if self.n * self.width * 64 * 4 > UNPACKED:  # of whole lists: wide ones are unpacked part by part
            return self._unpacked(column, rows, words)
        key = (tuple(column), words.tobytes())
        if key not in self._bits:
            self._bits[key] = self._unpacked(column, slice(0, self.n), words)
        return self._bits[key][rows]

    def _unpacked(self, column: Sequence[str], rows: slice, words: np.ndarray) -> np.ndarray:
        out = None
        for c in column:
            part = np.ascontiguousarray(self.packed(c)[rows][:, words])
            one = np.unpackbits(part.view(np.uint8), axis=1, bitorder="little").astype(np.float32)
            out = one if out is None else out + one
        return out

    def words(self, column: Sequence[str]) -> np.ndarray:
        """Which words any vertex has a cell of."""
        key = tuple(column)
        if key not in self._words:
            self._words[key] = found = np.zeros(self.width, bool)
            for c in column:
                x = self.given[c]
                if isinstance(x, Lists):
                    found[x.places // 64] = True
                else:
                    found |= x.any(axis=0)
        return self._words[key]

    def degrees(self, column: str) -> np.ndarray:
        x = self.given[column]
        return np.diff(x.starts).astype(np.int64) if isinstance(x, Lists) else np.bitwise_count(x.view(np.uint64)).sum(axis=1, dtype=np.int64)

    def listed(self, column: str) -> Lists:
        if column not in self._lists:
            x = self.given[column]
            self._lists[column] = x if isinstance(x, Lists) else Lists.of(x)
        return self._lists[column]

    def across(self, column: str) -> np.ndarray:
        """A row for every cell: which vertices have it, as words."""
        if column not in self._across:
            self._across[column] = turned(self.packed(column))
        return self._across[column]

    def part(self, start: int, most: int) -> Tile:
        """The vertices from place `start`, with nothing unpacked yet."""
        cut = lambda x: {k: a[start : start + most] for k, a in x.items()}
        return Tile(self.first + start, cut(self.given), cut(self.values))


def turned(packed: np.ndarray) -> np.ndarray:
    """Words over cells, a row for every vertex -> words over vertices, a row for every cell."""
    n, words = packed.shape
    x = np.zeros((-(-n // 64), 64, words), np.uint64)
    x.reshape(-1, words)[:n] = packed.view(np.uint64)
    for half in (32, 16, 8, 4, 2, 1):  # squares of 64 x 64 bits: quarters off the diagonal change places
        pair = x.reshape(len(x), 32 // half, 2, half, words)
        low, high = pair[:, :, 0], pair[:, :, 1]
        moving = low >> np.uint64(half)
        moving ^= high
        moving &= np.uint64(sum(1 << i for i in range(64) if not i & half))
        high ^= moving
        moving <<= np.uint64(half)
        low ^= moving
    return np.ascontiguousarray(x.transpose(2, 1, 0)).reshape(words * 64, -1)


def _added(levels: list[list[np.ndarray]], i: int, word: np.ndarray) -> None:
    """Adds bits of weight 2 ** i; three of a weight become one of it and one of the next."""
    while True:
        if i == len(levels):
            levels.append([])
        levels[i].append(word)
        if len(levels[i]) < 3:
            return
        a, b, c = levels[i]
        either = a ^ b
        levels[i] = [either ^ c]
        either &= c
        word = a & b
        word |= either
        i += 1


def sums_of_cells(lists_: Lists, across: np.ndarray) -> np.ndarray:
    """For each list of cells, how many of them every vertex of `across` has: 64 vertices are counted at once, digit by digit."""
    places, starts, width = lists_.places, lists_.starts, across.shape[1]
    sizes = np.diff(starts)
    out = np.zeros((len(sizes), width * 64), np.int32)
    order = np.argsort(-sizes, kind="stable")
    order = order[: np.count_nonzero(sizes)]
    for a in range(0, len(order), LISTS):
        some = order[a : a + LISTS]
        begin, size, levels = starts[some], sizes[some], []
        some_have = np.searchsorted(-size, -np.arange(size[0]))  # as many as are longer than k
        for k in range(size[0]):
            m = some_have[k]
            word = np.zeros((len(some), width), np.uint64)
            np.take(across, places[begin[:m] + k], axis=0, out=word[:m])
            _added(levels, 0, word)
        i = 0
        while i < len(levels):
            if len(levels[i]) == 2:
                x, y = levels[i]
                levels[i] = [x ^ y]
                _added(levels, i + 1, x & y)
            i += 1
        for low in range(0, len(levels), 8):
            byte = np.zeros((len(some), width * 64), np.uint8)
            for i, held in enumerate(levels[low : low + 8]):
                if held:
                    byte |= np.unpackbits(held[0].view(np.uint8), axis=1, bitorder="little") << np.uint8(i)
            out[some] += byte.astype(np.int32) << low
    return out


def shared(left: Tile, right: Tile, rows: slice, names: list[tuple[Sequence[str], Sequence[str]]]) -> list[np.ndarray]:
    """For columns (c of the left, c of the right) the number of cells set in both, a row per vertex of rows; several columns of a side are added up.

    Where one side's lists are short, the cells of these are looked up in the other's; else products of bits count.
    """
    out, known = [], {}
    n = rows.stop - rows.start
    size = lambda tile, names: sum(int(tile.degrees(c).sum()) for c in names)

    def by_cells(x: str, y: str, by_left: bool) -> np.ndarray:
        if (x, y, by_left) not in known:
            if by_left:
                found = sums_of_cells(left.listed(x)[rows], right.across(y))[:, : right.n]
            else:
                first = rows.start // 64
                found = sums_of_cells(right.listed(y), left.across(x)[:, first : -(-rows.stop // 64)])
                found = found[:, rows.start - first * 64 :][:, :n].T
            known[x, y, by_left] = found
        return known[x, y, by_left]

    for x, y in names:
        met = np.flatnonzero(left.words(x) & right.words(y))
        product_ = n * right.n * met.size * 64
        cost = {True: size(left, x) * n // max(1, left.n) * right.n * len(y), False: size(right, y) * n * len(x)}
        by_left = cost[True] <= cost[False]
        if LISTED * cost[by_left] < product_:
            out.append(sum((by_cells(c, d, by_left) for c in x for d in y), np.zeros((n, right.n), np.int32)))
            continue
        total, half = np.zeros((n, right.n), np.int32), (n + 1) // 2
        step = max(1, min(CELLS, (TWO - 1) // (len(x) * len(y))) // 64)
        for a in range(0, met.size, step):
            words = met[a : a + step]
            bits = left.bits(x, rows, words)
            two = bits[half:] * np.float32(TWO)
            two += bits[: n - half]
            found = np.concatenate([two, bits[n - half : half]]) @ right.bits(y, slice(0, right.n), words).T
            found = found.astype(np.int32)
            total[:half] += found & (TWO - 1)
            found >>= TWO.bit_length() - 1
            total[half:] += found[: n - half]
        out.append(total)
    return out


def tiles_of(narrow: DataFrame, n1: int, n2: int, tile: int, values: DataFrame | None = None, made: Callable[[int, np.ndarray, np.ndarray], dict[str, np.ndarray]] | None = None, names: Sequence[str] = (), seeds: int = 1) -> DataFrame:
    """seed, tile and a binary for every column: narrow rows (seed, u, blk, ..) packed; words that are absent are empty, and those given twice are joined. values(seed, u, ..): doubles by vertex.

    made(seed, ids of a tile, its words t): the columns `names`, in the place of those of narrow.
    """
    words, held = -(-n2 // 64), [c for c in narrow.columns if c not in ("seed", "u", "blk")]
    more = [c for c in values.columns if c not in ("seed", "u")] if values is not None else []
    rows = narrow.select("seed", "u", F.col("blk").cast("long").alias("blk"), *held, *[F.lit(0.0).alias(c) for c in more])
    if more:
        rows = rows.unionByName(values.select("seed", "u", F.lit(-1).cast("long").alias("blk"), *[F.lit(0).cast("long").alias(c) for c in held], *[F.col(c).cast("double").alias(c) for c in more]))

    def pack(key, table):
        seed, t = key[0].as_py(), key[1].as_py()
        u, blk = table["u"].to_numpy() - t * tile, table["blk"].to_numpy()
        n, list_, out = min(tile, n1 - t * tile), blk >= 0, {}
        for c in held:
            bits = np.zeros((n, words), np.int64)
            np.bitwise_or.at(bits, (u[list_], blk[list_]), table[c].to_numpy()[list_])
            out[c] = bits
        if made is not None:
            out = made(seed, np.arange(t * tile, t * tile + n), out["t"])
        out = {c: stored(bits) for c, bits in out.items()}
        for c in more:
            value = np.zeros(n)
            value[u[~list_]] = table[c].to_numpy()[~list_]
            out[c] = value.tobytes()
        return pa.table({"seed": pa.array([seed], pa.int64()), "tile": pa.array([t], pa.int64())} | {c: pa.array([b], pa.binary()) for c, b in out.items()})

    schema = "seed long, tile long, " + ", ".join(f"{c} binary" for c in (*(held if made is None else names), *more))
    rows = rows.withColumn("tile", F.floor(F.col("u") / tile))
    if made is not None:  # few rows, much work
        rows = rows.repartition(min(20_000, 4 * ceil(n1 / tile) * seeds), "seed", "tile")
    return rows.groupBy("seed", "tile").applyInArrow(pack, schema)


def pair_rows(narrow: DataFrame, n1: int, n2: int, work: Callable[[int, Tile, Tile, slice], dict[str, np.ndarray] | None], schema: str, values: DataFrame | None = None, seeds: int = 1, scratch: list[DataFrame] | None = None) -> DataFrame:
    """What work(seed, left, right, rows) returns, as columns, for all vertices `rows` of a part of the left tile against one of the right.

    In a part met with itself a pair shows on both sides: work keeps x1 < x2. Runs without a narrow row give none.
    narrow may also be a table of `tiles_of`, with the values in it.
    The table of tiles, which the returned frame reads, is added to scratch.
    """
    more = [c for c in values.columns if c not in ("seed", "u")] if values is not None else []
    held = [c for c in narrow.columns if c not in ("seed", "u", "blk", "tile", *more)]
    tile, words = tile_of(n1, n2, len(held), seeds), -(-n2 // 64)
    tiles = ceil(n1 / tile)
    t = narrow if "tile" in narrow.columns else released(tiles_of(narrow, n1, n2, tile, values), "tiles")
    if scratch is not None:
        scratch.append(t)
    left = t.select("seed", F.col("tile").alias("a"), F.explode(F.sequence("tile", F.lit(tiles - 1).cast("long"))).alias("b"), F.lit(0).alias("side"), *held, *more)
    right = t.select("seed", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tile"))).alias("a"), F.col("tile").alias("b"), F.lit(1).alias("side"), *held, *more).where("a < b")
    # a task for two tiles, or for several of them where they are small
    tasks = max(1, min(tiles * (tiles + 1) // 2 * seeds, max(TASKS, n1 * n1 // 2 * seeds >> 22, moved(n1, n2, len(held)) * seeds >> 24), 20_000))
    # dealt by number, as there are few and large ones: hashes would put several into one task
    number = F.col("a") * tiles - F.expr("a * (a - 1) div 2") + F.col("b") - F.col("a") + F.pmod(F.xxhash64("seed"), F.lit(tasks))
    met = left.unionByName(right).repartitionById(tasks, F.pmod(number, F.lit(tasks)).cast("int")).sortWithinPartitions("seed", "a", "b", "side")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None
        for batch in batches:
            for i in range(batch.num_rows):
                cell = lambda c, i=i, b=batch: b.column(b.schema.get_field_index(c))[i]
                seed, a, b, side = (cell(c).as_py() for c in ("seed", "a", "b", "side"))
                first = (b if side else a) * tile
                one = Tile(first, {c: opened(cell(c).as_buffer(), min(tile, n1 - first), words) for c in held}, {c: np.frombuffer(cell(c).as_buffer(), float) for c in more})
                if side == 0:
                    before = one
                if (side == 1) == (a < b):
                    for x, y in product(range(0, before.n, PART), range(0, one.n, PART)):
                        if a == b and x > y:
                            continue
                        l, r = before.part(x, PART), one.part(y, PART)  # noqa: E741
                        step = max(1, PAIRS // r.n)
                        for start in range(0, l.n, step):
                            found = work(seed, l, r, slice(start, min(l.n, start + step)))
                            if found:
                                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in found.values()], names=list(found))

    return met.mapInArrow(run, schema)


def kept(left: Tile, right: Tile, rows: slice) -> np.ndarray | None:
    """Which pairs rise, None for all."""
    return None if left.first != right.first else left.ids[rows, None] < right.ids[None, :]


def lists(seed: int, left: Tile, right: Tile, rows: slice, count: np.ndarray, where: np.ndarray | None = None) -> dict[str, np.ndarray | pa.Array]:
    """seed, x1, first and `found`, a row per vertex of rows: for the pairs that rise (and are in `where`) their place in the right part above BITS bits of count. `pairs_of` makes rows of them."""
    rise = kept(left, right, rows)
    keep = rise if where is None else where if rise is None else rise & where
    code = (np.arange(right.n, dtype=np.int32) << BITS)[None, :] | count.astype(np.int32)
    ends = np.arange(len(code) + 1) * right.n if keep is None else np.concatenate([[0], np.cumsum(keep.sum(axis=1))])
    found = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(code.ravel() if keep is None else code[keep]))
    ids = left.ids[rows]
    return {"seed": np.full(len(ids), seed, np.int64), "x1": ids, "first": np.full(len(ids), right.first, np.int64), "found": found}


def pairs_of(found: DataFrame, count: str) -> DataFrame:
    """seed, x1, x2 and the count of the pairs in `lists`."""
    each = found.select("seed", "x1", "first", F.explode("found").alias("code"))
    return each.select("seed", "x1", (F.col("first") + F.shiftright("code", BITS)).alias("x2"), F.col("code").bitwiseAND((1 << BITS) - 1).cast("long").alias(count))
