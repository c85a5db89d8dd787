"""What the vertices do with their own lists: noisy lists, noisy degrees and reports.

This module alone reads the edges on behalf of the private methods. What it returns is
what a vertex sends; words of true bits stay in scratch tables of their own.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from itertools import combinations, product
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeveil.functions import keyed
from edgeveil.functions.channel import Budget, Channel, choose_float, sensitivity
from edgeveil.functions.noise import Noise
from edgeveil.operators import pairs
from edgeveil.operators.blocks import BROADCAST_BYTES, pack, true_words, tuple_sums, widen, words_of
from edgeveil.sources.graphs import BipartiteGraph, dropped, released

STREAMS = ("upper", "lower")
#: Cells that are drawn at once.
DRAWS = 1 << 20


def randomize(g: BipartiteGraph, eps: float, noise: Noise, copies: int = 1) -> DataFrame:
    """(seed, u, blk, a1[, a2]): every cell of a copy is flipped with the channel's rate. a1 is drawn by the upper vertices, a2 by the lower."""
    rate, rest = Channel(eps).flip, g.n2 % 64
    if noise.kind == "md5":
        return _flipped(g, rate, noise, STREAMS[:copies])
    b = pack(g, noise.runs(g.edges.sparkSession))
    mask = F.when(F.col("blk") < g.n2 // 64, F.lit(-1).cast("long")).otherwise(F.lit((1 << rest) - 1).cast("long"))
    for i, stream in enumerate(STREAMS[:copies], 1):
        b = b.withColumn(f"a{i}", F.col("t").bitwiseXOR(noise.flip_word(rate, stream, F.col("u"), F.col("blk"))).bitwiseAND(mask))
    return b.drop("t")


def _flipped(g: BipartiteGraph, rate: float, noise: Noise, streams: Sequence[str]) -> DataFrame:
    """`randomize` with noise drawn for all cells of some vertices at once, then laid over the words with an edge."""
    spark, n2, kind = g.edges.sparkSession, g.n2, noise.kind
    words, names = -(-n2 // 64), [f"a{i}" for i in range(1, len(streams) + 1)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seeds, us = (batch.column(c).to_numpy() for c in ("seed", "u"))
            for seed in np.unique(seeds):
                own = us[seeds == seed]
                rows, cells = max(1, DRAWS // n2), DRAWS // 64 * 64
                for i in range(0, len(own), rows):
                    u = own[i : i + rows]
                    for v in range(0, n2, cells):
                        ids = np.arange(v, min(n2, v + cells))
                        blk = np.arange(v // 64, v // 64 - (-len(ids) // 64))
                        flips = []
                        for stream in streams:
                            bits = np.zeros((len(u), len(blk) * 64), bool)
                            bits[:, : len(ids)] = keyed.uniform(kind, int(seed), stream, u, ids) < rate
                            flips.append(np.packbits(bits, axis=1, bitorder="little").view(np.int64).ravel())
                        head = [np.full(len(flips[0]), seed, np.int64), np.repeat(u, len(blk)), np.tile(blk, len(u))]
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*head, *flips)], names=["seed", "u", "blk", *names])

    # a task for every so many draws
    tasks = max(1, min(20_000, g.n1, g.n1 * words * 64 * len(streams) * len(noise.seeds) >> 22))
    every = spark.range(0, g.n1, 1, tasks).select(F.col("id").alias("u")).crossJoin(F.broadcast(noise.runs(spark)))  # a row per run
    flips = every.mapInArrow(run, ", ".join(f"{c} long" for c in ("seed", "u", "blk", *names)))
    true = true_words(g)
    both = flips.join(true, [c for c in ("seed", "u", "blk") if c in true.columns], "left").fillna(0, ["t"])
    return both.select("seed", "u", "blk", *[F.col(c).bitwiseXOR(F.col("t")).alias(c) for c in names])


def noisy_tiles(g: BipartiteGraph, eps: float, noise: Noise, copies: int = 1, own: DataFrame | None = None) -> DataFrame:
    """The lists of `randomize`, for noise of kind xxhash64, as tiles for `pairs.pair_rows`: (seed, tile, a1[, a2]). own: noisy degrees(seed, u, d), which the vertices keep beside their true lists t."""
    spark, n2, rate, rest = g.edges.sparkSession, g.n2, Channel(eps).flip, g.n2 % 64
    streams, keeps = STREAMS[:copies], own is not None
    names = [*[f"a{i}" for i in range(1, copies + 1)], *(["t"] if keeps else [])]
    tile = pairs.tile_of(g.n1, n2, len(names), len(noise.seeds))
    runs = noise.runs(spark)
    # a word for every edge: those of a list meet in its tile
    true = g.edges.withColumns({"blk": F.floor(F.col("v") / 64), "t": F.expr("shiftleft(1L, cast(v % 64 as int))")})
    true = true.join(F.broadcast(runs), "seed", "left_semi") if "seed" in true.columns else true.crossJoin(F.broadcast(runs))  # a row per run
    every = spark.range(-(-g.n1 // tile)).select((F.col("id") * tile).alias("u"), F.lit(0).cast("long").alias("blk"), F.lit(0).cast("long").alias("t")).crossJoin(F.broadcast(runs))

    def made(seed: int, u: np.ndarray, t: np.ndarray) -> dict[str, np.ndarray]:
        blk, out = np.arange(t.shape[1]), {}
        for i, stream in enumerate(streams, 1):
            out[f"a{i}"] = t ^ keyed.flip_words(rate, seed, stream, u, blk)
            if rest:
                out[f"a{i}"][:, -1] &= (1 << rest) - 1
        return out | ({"t": t} if keeps else {})

    narrow = true.select("seed", "u", "blk", "t").unionByName(every.select("seed", "u", "blk", "t"))
    return released(pairs.tiles_of(narrow, g.n1, n2, tile, own, made, names, len(noise.seeds)), "tiles")


def noisy_degrees(g: BipartiteGraph, eps0: float, noise: Noise) -> DataFrame:
    """(seed, u, d): degree with Laplace noise, vertices without edges too."""
    spark = g.edges.sparkSession
    keys = ["seed", "u"] if "seed" in g.edges.columns else ["u"]
    all_u = spark.range(g.n1).select(F.col("id").alias("u")).crossJoin(F.broadcast(noise.runs(spark)))
    d = all_u.join(g.edges.groupBy(*keys).count(), keys, "left").fillna(0, ["count"])
    return d.select("seed", "u", (F.col("count") + noise.laplace(1 / eps0, "degree", F.col("u"))).alias("d"))


def needed(p: int, method: str, by_degree: bool, full_variance: bool = False) -> tuple[list[int], list[int]]:
    """The centres that report, and the sizes of the sets they report on."""
    centres = [1] if method == "single" and not by_degree else list(range(1, p + 1))
    return centres, sorted({p - 1, *range(1, p - 1), *([0] if by_degree else [])})


def reports(g: BipartiteGraph, noisy: DataFrame, p: int, budget: Budget, noise: Noise, centres: Iterable[int], sizes: Iterable[int], scale_exponent: str = "proper", tuples: DataFrame | None = None) -> DataFrame:
    """seed, x1..xp and r_<c>_<Y>_<copies>: vertex c's report on its common neighbours with the vertices Y, worked out from its own list and the noisy lists sent to it.

    A report that reads both noisy copies averages them; those of the first copy alone are given
    beside it, so that methods on one and on two copies share a pass.
    """
    _, e1, e2 = budget.parts
    gamma = Channel(e1).gamma
    copies = sum(c in noisy.columns for c in ("a1", "a2"))
    places = range(1, p + 1)
    sets = {c: [y for k in sizes for y in combinations([j for j in places if j != c], k)] for c in centres}
    name = lambda c, y, z=(): f"n_{c}_{''.join(map(str, y))}_{''.join(map(str, z))}"
    sums = {}
    for c in sets:
        for y in sets[c]:
            for k in range(len(y) + 1):
                for s in combinations(y, k):
                    for z in product(range(1, copies + 1), repeat=k):
                        sums[name(c, s, z)] = [("t", c), *[(f"a{x}", j) for j, x in zip(s, z, strict=True)]]
    true = true_words(g)
    lists = noisy.join(true, [c for c in ("seed", "u", "blk") if c in true.columns], "left").fillna(0, ["t"])
    bytes_ = g.n1 * (-(-g.n2 // 64) + words_of(p)) * 8 * (1 + copies) * len(noise.seeds)
    lists = released(widen(lists, p), "private-lists")
    t = tuple_sums(lists, p, sums, g.n1, tuples, small=bytes_ <= BROADCAST_BYTES)
    out = []
    for c in sets:
        for y in sets[c]:
            for m in range(1, copies + 1):
                mean = lambda s, c=c, m=m: sum((F.col(name(c, s, z)) for z in product(range(1, m + 1), repeat=len(s))), F.lit(0)) / m ** len(s)
                value = sum(((1 - gamma) ** (len(y) - k) * (2 * gamma - 1) ** k * mean(s) for k in range(len(y) + 1) for s in combinations(y, k)), F.lit(0.0))
                exponent = scale_exponent if len(y) == p - 1 else "proper"
                draw = noise.laplace(sensitivity("report", gamma, len(y) + 1, exponent) / e2, "report", F.col(f"x{c}"), *[F.col(f"x{j}") for j in y])
                out.append((value + draw).alias(f"r_{c}_{''.join(map(str, y))}_{m}"))
    sent = released(t.select("seed", *[f"x{i}" for i in places], *out), "reports")
    dropped(lists)
    return sent


def pair_sums(g: BipartiteGraph, noisy: DataFrame | None, budget: Budget, noise: Noise, centres: Iterable[int], sizes: Iterable[int], copies: Iterable[int], degrees: DataFrame, sums: Callable[[dict[str, np.ndarray]], dict[str, float]], names: Iterable[str], scale_exponent: str = "proper", scratch: list[DataFrame] | None = None) -> DataFrame:
    """seed and columns `names`: sums(reports of pairs) of parts of all pairs, taken as the reports are made.

    sums gets r_<c>_<Y>_<copies> as in `reports`, and the noisy degrees(seed, u, d), released before, as d_1 and d_2, and nothing else.
    noisy: None for lists that are made as tiles at once.
    """
    _, e1, e2 = budget.parts
    gamma, kind, centres, sizes, copies, names = Channel(e1).gamma, noise.kind, list(centres), list(sizes), list(copies), list(names)
    # a centre's report on the other vertex, on its own degree where the noisy degrees choose it
    scale = {1: sensitivity("report", gamma, 2, scale_exponent) / e2, 0: sensitivity("report", gamma, 1) / e2}
    if noisy is None:
        lists = noisy_tiles(g, e1, noise, max(copies), degrees)
    else:
        true = true_words(g)
        lists = noisy.join(true, [c for c in ("seed", "u", "blk") if c in true.columns], "left").fillna(0, ["t"])

    def work(seed: int, left: pairs.Tile, right: pairs.Tile, rows: slice) -> dict:
        ids = {1: left.ids[rows], 2: right.ids}
        # reports on m copies average them: what the true list shares with any of them, over m
        lists_of = lambda m: [f"a{z}" for z in range(1, m + 1)]
        both = {(c, m): (["t"], lists_of(m)) if c == 1 else (lists_of(m), ["t"]) for c in centres for m in copies} if 1 in sizes else {}
        met = dict(zip(both, pairs.shared(left, right, rows, list(both.values())), strict=True))
        own = {1: left.degrees("t")[rows], 2: right.degrees("t")}
        draws = {c: keyed.laplace(kind, scale[1], seed, "report", ids[c], ids[3 - c], across=c == 2) for c in centres} if 1 in sizes else {}
        degree_draws = {c: keyed.laplace(kind, scale[0], seed, "report", ids[c]) for c in centres} if 0 in sizes else {}
        noisy_degree = {1: left.values["d"][rows], 2: right.values["d"]}
        total, rise, step = dict.fromkeys(names, 0.0), pairs.kept(left, right, rows), max(1, pairs.FORMULA // right.n)
        for a in range(0, len(ids[1]), step):
            some = slice(a, a + step)
            along = lambda c, x: x[some, None] if c == 1 else x[None, :]  # noqa: E731,B023
            sent = {}
            for c in centres:
                for m in copies:
                    if 1 in sizes:
                        sent[f"r_{c}_{3 - c}_{m}"] = (1 - gamma) * along(c, own[c]) + (2 * gamma - 1) / m * met[c, m][some] + draws[c][some]
                    if 0 in sizes:
                        sent[f"r_{c}__{m}"] = along(c, own[c] + degree_draws[c])
            sent |= {f"d_{c}": along(c, noisy_degree[c]) for c in (1, 2)}
            if rise is not None:
                shape = rise[some].shape
                sent = {k: np.broadcast_to(x, shape)[rise[some]] for k, x in sent.items()}
            for k, x in sums(sent).items():
                total[k] += x
        return {"seed": np.array([seed], np.int64)} | {k: np.array([x], float) for k, x in total.items()}

    schema = ", ".join(["seed long", *[f"{c} double" for c in names]])
    return pairs.pair_rows(lists, g.n1, g.n2, work, schema, degrees, len(noise.seeds), scratch)


def local_counts(g: BipartiteGraph, q: int, budget: Budget, noise: Noise, most_degree: int) -> DataFrame:
    """(seed, u, f): each vertex's own estimate of the (2, q) subgraphs it is the lowest vertex of, in one report.

    The classic way: an edge moves such a count by up to gamma^q C(most_degree - 1, q - 1) for each
    of the other vertices, so the noise is far larger than that of pair reports. most_degree
    is a public bound on the degrees.
    """
    _, e1, e2 = budget.parts
    gamma = Channel(e1).gamma
    noisy = released(randomize(g, e1, noise), "noisy")
    lists = released(widen(noisy.join(true_words(g), ["u", "blk"], "left").fillna(0, ["t"]), 2), "private-lists")
    t = tuple_sums(lists, 2, {"ones": [("t", 1), ("a1", 2)], "d": [("t", 1)]}, g.n1)
    zeros = F.col("d") - F.col("ones")
    value = sum((choose_float(F.col("ones"), a) * gamma**a * choose_float(zeros, q - a) * (1 - gamma) ** (q - a) for a in range(q + 1)), F.lit(0.0))
    scale = (g.n1 - 1) * gamma**q * comb(max(0, most_degree - 1), q - 1) / e2
    each = t.groupBy("seed", F.col("x1").alias("u")).agg(F.sum(value).alias("own"))
    return each.select("seed", "u", (F.col("own") + noise.laplace(scale, "local", F.col("u"))).alias("f"))
