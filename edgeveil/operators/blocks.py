"""Adjacency as words of bits, and sums of bit counts over tuples of vertices.

A narrow row (seed, u, blk, ..) holds one word of 64 lower vertices in each of its columns;
a wide row holds some words of each, as columns c_w0, c_w1, .., so that the inner loop of a
join is a row of bit counts in generated code.

Tuples meet in equi-joins on the block and the tiles of all their vertices. A tile is a range
of upper vertices, so a join key holds at most TILE[p] vertices in each place however many
there are in all, and the number of keys grows with blocks times tuples of tiles.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgeveil.sources.graphs import BipartiteGraph

#: Words in a wide row and vertices in a tile, by the size of a tuple.
WORDS, TILE = {1: 8, 2: 8, 3: 4}, {1: 1 << 20, 2: 512, 3: 64, 4: 32}
#: Bytes of noisy lists up to which they are sent to every task.
BROADCAST_BYTES = 32 << 20


def words_of(p: int) -> int:
    return WORDS.get(p, 2)


def true_words(g: BipartiteGraph) -> DataFrame:
    """([seed,] u, blk, t): the words with an edge. Edges with a column `seed` are a graph for each run."""
    seed = ["seed"] if "seed" in g.edges.columns else []
    bit = F.expr("shiftleft(1L, cast(v % 64 as int))")
    return g.edges.withColumn("blk", F.floor(F.col("v") / 64)).groupBy(*seed, "u", "blk").agg(F.bit_or(bit).alias("t"))


def pack(g: BipartiteGraph, runs: DataFrame | None = None) -> DataFrame:
    """([seed,] u, blk, t): every word of every upper vertex, empty ones too."""
    spark, blocks, true = g.edges.sparkSession, -(-g.n2 // 64), true_words(g)
    keys = [c for c in ("seed", "u", "blk") if c in true.columns]
    grid = spark.range(g.n1 * blocks).select(F.floor(F.col("id") / blocks).alias("u"), (F.col("id") % blocks).alias("blk"))
    if runs is not None:
        grid = grid.crossJoin(F.broadcast(runs))  # a row per run, given by the caller
    return grid.join(true, keys, "left").fillna(0, ["t"])


def widen(narrow: DataFrame, p: int) -> DataFrame:
    """Narrow rows -> wide ones, blk counting them."""
    n = words_of(p)
    held = [c for c in narrow.columns if c not in ("seed", "u", "blk")]
    word = lambda c, k: F.coalesce(F.max(F.when(F.col("blk") % n == k, F.col(c))), F.expr("0L")).alias(f"{c}_w{k}")
    return narrow.groupBy("seed", "u", F.floor(F.col("blk") / n).alias("wide")).agg(*[word(c, k) for c in held for k in range(n)]).withColumnRenamed("wide", "blk")


def _tiled(rows: DataFrame, i: int, p: int, tile: int, tiles: int) -> DataFrame:
    """rows of vertices in place i, once for every rising tuple of tiles with their own in that place."""
    out = rows.withColumn(f"tile{i}", F.floor(F.col(f"x{i}") / tile).cast("int"))
    for j in range(i - 1, 0, -1):
        out = out.withColumn(f"tile{j}", F.explode(F.sequence(F.lit(0), F.col(f"tile{j + 1}"))))
    for j in range(i + 1, p + 1):
        out = out.withColumn(f"tile{j}", F.explode(F.sequence(F.col(f"tile{j - 1}"), F.lit(tiles - 1))))
    return out


def tuple_sums(wide: DataFrame, p: int, sums: dict[str, list[tuple[str, int]]], n1: int, tuples: DataFrame | None = None, small: bool = False, tile: int | None = None) -> DataFrame:
    """seed, x1 < .. < xp and, summed over words, the bits that all columns of a sum share; (c, i) is column c of vertex i. All tuples, or those given.

    small: the wide rows are known to be few enough to send to every task (given tuples only).
    """
    n, held = words_of(p), [c for c in wide.columns if c not in ("seed", "u", "blk")]
    need = {(c, i) for names in sums.values() for c, i in names}
    place = lambda i: wide.select("seed", "blk", F.col("u").alias(f"x{i}"), *[F.col(c).alias(f"{c}_{i}") for c in held if (c.rsplit("_w", 1)[0], i) in need])
    keys, out = [f"x{i}" for i in range(1, p + 1)], None
    if tuples is not None:
        send = F.broadcast if small else lambda x: x
        for i in range(1, p + 1):
            out = tuples.join(send(place(i)), "x1") if out is None else out.join(send(place(i)), ["seed", f"x{i}", "blk"])
    else:
        tile = tile or TILE.get(p, 16)
        tiles = -(-n1 // tile)
        on = ["seed", "blk"] + ([f"tile{i}" for i in range(1, p + 1)] if tiles > 1 and p > 1 else [])
        for i in range(1, p + 1):
            one = _tiled(place(i), i, p, tile, tiles) if tiles > 1 and p > 1 else place(i)
            out = one if out is None else out.join(one, on).where(F.col(f"x{i - 1}") < F.col(f"x{i}"))

    def total(names: list[tuple[str, int]]) -> Column:
        word = lambda k: reduce(lambda a, b: a.bitwiseAND(b), [F.col(f"{c}_w{k}_{i}") for c, i in names])
        return F.sum(reduce(lambda a, b: a + b, [F.bit_count(word(k)) for k in range(n)]).cast("long"))

    return out.groupBy("seed", *keys).agg(*[total(names).alias(s) for s, names in sums.items()])
