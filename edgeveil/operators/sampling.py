"""Uniform samples of p-subsets of the upper vertices, for p where all of them are too many.

Subsets are drawn vertex by vertex with keyed noise, sorted, and those with a vertex twice
go, so every subset is as likely as any other; repeats are dropped and the first `tau` in
draw order stay. Where `tau` is a large part of all subsets they are enumerated instead and
the `tau` with the smallest keyed draw stay. Estimates over a sample are scaled up by
C(n1, p) / used.
"""

from __future__ import annotations

from math import comb, prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.functions.noise import Noise


def _draw(noise: Noise, stream: str, *keys):
    """A sample is one for all runs."""
    return noise.uniform(stream, *keys, seed=F.lit(noise.seeds[0]))


def all_tuples(spark: SparkSession, n1: int, p: int) -> DataFrame:
    """x1 < .. < xp over 0..n1-1."""
    out = spark.range(n1).select(F.col("id").alias("x1"))
    for i in range(2, p + 1):
        # every vertex above the last one, without a join
        out = out.where(F.col(f"x{i - 1}") < n1 - 1).withColumn(f"x{i}", F.explode(F.sequence(F.col(f"x{i - 1}") + 1, F.lit(n1 - 1).cast("long"))))
    return out


def sample_tuples(spark: SparkSession, n1: int, p: int, tau: int, noise: Noise) -> DataFrame:
    """tau distinct p-subsets, or all where there are no more than tau."""
    names, total = [f"x{i}" for i in range(1, p + 1)], comb(n1, p)
    if total <= tau:
        return all_tuples(spark, n1, p)
    if total <= 4 * tau:
        keyed = all_tuples(spark, n1, p).withColumn("k", _draw(noise, "sample", *[F.col(x) for x in names]))
        return keyed.orderBy("k", *names).limit(tau).drop("k")
    kept = prod(1 - i / n1 for i in range(p))
    draws = int(1.2 * tau / kept) + 100
    while True:
        one = lambda i: F.least(F.floor(_draw(noise, "sample", F.col("id"), F.lit(i)) * n1), F.lit(n1 - 1)).cast("long")
        rows = spark.range(draws).select("id", F.array_sort(F.array(*[one(i) for i in range(p)])).alias("x"))
        rows = rows.where(F.size(F.array_distinct("x")) == p).select("id", *[F.get("x", i).alias(n) for i, n in enumerate(names)])
        rows = rows.groupBy(*names).agg(F.min("id").alias("id"))
        if rows.count() >= tau:
            return rows.orderBy("id").limit(tau).select(*names)
        draws *= 2


def sample_vertices(n1: int, keep: int, noise: Noise, spark: SparkSession) -> DataFrame:
    """u: `keep` upper vertices, each subset of that size as likely as any other."""
    return spark.range(n1).select(F.col("id").alias("u")).orderBy(_draw(noise, "vertices", F.col("u")), "u").limit(keep)


def vertex_sample(spark: SparkSession, n1: int, p: int, keep: int, noise: Noise) -> DataFrame:
    """All p-subsets of `keep` sampled vertices; with tau tuples to look at, keep is so small that they are no more."""
    held = sorted(r["u"] for r in sample_vertices(n1, keep, noise, spark).collect())  # of the order of the p-th root of tau
    names = F.array(*[F.lit(u) for u in held])
    return all_tuples(spark, keep, p).select(*[F.element_at(names, (F.col(f"x{i}") + 1).cast("int")).cast("long").alias(f"x{i}") for i in range(1, p + 1)])
