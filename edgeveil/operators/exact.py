"""Exact, non-private counts: the truth that errors are measured against."""

from __future__ import annotations

from itertools import combinations
from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeveil.functions.channel import choose, choose_float
from edgeveil.operators import pairs
from edgeveil.operators.blocks import pack, true_words, tuple_sums, widen
from edgeveil.sources.graphs import BipartiteGraph, released

#: Neighbours of one lower vertex above which its join key is split.
HEAVY = 5_000


def exact_by_tuple(g: BipartiteGraph, p: int, q: int, heavy: int = HEAVY) -> DataFrame:
    """[seed,] x1..xp, w >= q: grown one vertex at a time over shared neighbours, so that tuples below q are dropped early.

    A lower vertex with very many neighbours is split: each row on the left goes to one of its parts,
    and the edges on the right to all of them. Pairs of a graph with more paths between them than pairs
    are counted by tiles instead, so that paths are never rows.
    """
    seed = ["seed"] if "seed" in g.edges.columns else []
    e = g.edges.select(*seed, "u", "v")
    if p == 1:
        return e.groupBy(*seed, F.col("u").alias("x1")).agg(F.count("*").alias("w")).where(F.col("w") >= q)
    if p == 2 and q > 0 and pairs.fits(g.n2):
        runs = e.groupBy(*seed, "v").count().groupBy(*seed).agg(F.sum(choose_float(F.col("count"), 2)).alias("paths")).agg(F.sum("paths"), F.count("*")).first()
        if (runs[0] or 0.0) > runs[1] * comb(g.n1, 2):
            return common_pairs(g, q, runs[1]).select(*seed, "x1", "x2", "w")
    degree = e.groupBy(*seed, "v").agg(F.ceil(F.count("*") / heavy).cast("int").alias("parts"))
    e = released(e.join(degree, [*seed, "v"]), "edges")
    right = e.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    rows = e.select(*seed, F.col("u").alias("x1"), "v", "parts")
    for i in range(2, p + 1):
        keys = [*seed, *[f"x{j}" for j in range(1, i + 1)]]
        left = rows.withColumn("part", F.pmod(F.xxhash64(*keys[:-1]), F.col("parts")).cast("int"))
        rows = left.join(right.select(*seed, F.col("u").alias(f"x{i}"), "v", "part"), [*seed, "v", "part"]).where(F.col(f"x{i - 1}") < F.col(f"x{i}"))
        w = rows.groupBy(*keys).agg(F.count("*").alias("w")).where(F.col("w") >= q)
        rows = rows.join(w.drop("w"), keys) if i < p else w
    return rows


def common_pairs(g: BipartiteGraph, least: int = 0, seeds: int = 1) -> DataFrame:
    """seed, x1, x2, w of all pairs with w >= least, as they are counted: nothing of a pair is moved or kept. They leave Python as lists, a vertex's against a part of a tile."""

    def work(seed: int, left: pairs.Tile, right: pairs.Tile, rows: slice) -> dict:
        w = pairs.shared(left, right, rows, [(("t",), ("t",))])[0]
        return pairs.lists(seed, left, right, rows, w, w >= least if least else None)

    narrow = true_words(g) if "seed" in g.edges.columns else true_words(g).withColumn("seed", F.lit(0).cast("long"))
    if not least:  # vertices without edges are in pairs too
        narrow = narrow.unionByName(_run_rows(g))
    return pairs.pairs_of(pairs.pair_rows(narrow, g.n1, g.n2, work, "seed long, x1 long, first long, found array<int>", seeds=seeds), "w")


def _run_rows(g: BipartiteGraph) -> DataFrame:
    """An empty word of every vertex and run."""
    spark = g.edges.sparkSession
    runs = g.edges.select("seed").distinct() if "seed" in g.edges.columns else spark.range(1).select(F.lit(0).cast("long").alias("seed"))
    all_u = spark.range(g.n1).select(F.col("id").alias("u"), F.lit(0).cast("long").alias("blk"), F.lit(0).cast("long").alias("t"))
    return all_u.crossJoin(F.broadcast(runs))  # a row per run


def common_neighbours(g: BipartiteGraph, p: int, tuples: DataFrame | None = None) -> DataFrame:
    """seed, x1..xp, w: common neighbours of all p-tuples, or those given, zeros too."""
    if p == 2 and tuples is None and pairs.fits(g.n2):
        return common_pairs(g, 0, g.edges.select("seed").distinct().count() if "seed" in g.edges.columns else 1)
    narrow = pack(g, g.edges.select("seed").distinct()) if "seed" in g.edges.columns else pack(g).withColumn("seed", F.lit(0).cast("long"))
    wide = released(widen(narrow, p), "true-wide")
    return tuple_sums(wide, p, {"w": [("t", i) for i in range(1, p + 1)]}, g.n1, tuples)


def side_of(side: str, n1: int, n2: int, p: int, q: int) -> str:
    """`auto` takes the layer with fewer tuples: public sizes only."""
    return ("upper" if comb(n1, p) <= comb(n2, q) else "lower") if side == "auto" else side


def exact(g: BipartiteGraph, p: int, q: int, side: str = "auto") -> DataFrame:
    """[seed,] n: a whole number, or a double where it may have over 37 digits. side `auto` walks the layer with fewer paths between tuples."""
    seed = ["seed"] if "seed" in g.edges.columns else []
    if side == "auto":
        paths = lambda c, k: g.edges.groupBy(*seed, c).count().agg(F.sum(choose_float(F.col("count"), k))).first()[0] or 0
        side = "upper" if paths("v", p) <= paths("u", q) else "lower"
    h, a, b = (g, p, q) if side == "upper" else (g.swapped(), q, p)
    t = exact_by_tuple(h, a, b).groupBy(*seed, "w").count()
    if h.n2**b < 10**31 and comb(g.n1, p) * comb(g.n2, q) < 10**37:
        return t.groupBy(*seed).agg(F.coalesce(F.sum(choose(F.col("w"), b) * F.col("count")), F.lit(0)).cast("decimal(38,0)").alias("n"))
    return t.groupBy(*seed).agg(F.coalesce(F.sum(choose_float(F.col("w"), b) * F.col("count")), F.lit(0.0)).alias("n"))


def top_pairs(g: BipartiteGraph, k: int) -> DataFrame:
    """x1, x2, w: the k pairs of upper vertices with the most common neighbours, ties by id."""
    return exact_by_tuple(g, 2, 1).orderBy(F.desc("w"), "x1", "x2").limit(k)


def brute_force_histogram(edges: set[tuple[int, int]], n1: int, n2: int, p: int, q: int) -> list[int]:
    """Sets of p upper and q lower vertices by number of edges, set by set: for tests of small graphs."""
    out = [0] * (p * q + 1)
    for us in combinations(range(n1), p):
        for vs in combinations(range(n2), q):
            out[sum((u, v) in edges for u in us for v in vs)] += 1
    return out
