"""How normal the reports are: quantiles, skew and kurtosis of the standardised reports."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def standardised(estimates: DataFrame, truth: DataFrame, p: int) -> DataFrame:
    """estimates(x1..xp, f, s2) and truth(x1..xp, w) -> x1..xp, w, z; tuples whose variance estimate is not positive go."""
    keys = [f"x{i}" for i in range(1, p + 1)]
    return estimates.join(truth, keys).where("s2 > 0").select(*keys, "w", ((F.col("f") - F.col("w")) / F.sqrt("s2")).alias("z"))


def quantiles(z: DataFrame, n: int = 19, accuracy: int = 10_000) -> DataFrame:
    """z(bucket, z) -> bucket, prob, seen, normal: n inner quantiles beside those of the normal distribution."""
    probs = [(i + 1) / (n + 1) for i in range(n)]
    q = z.groupBy("bucket").agg(F.percentile_approx("z", probs, accuracy).alias("q"))
    normal = F.array(*[F.struct(F.lit(x).alias("prob"), F.lit(NormalDist().inv_cdf(x)).alias("normal")) for x in probs])
    return q.select("bucket", F.explode(F.arrays_zip("q", normal.alias("n"))).alias("r")).select("bucket", "r.n.prob", F.col("r.q").alias("seen"), "r.n.normal")


def shape(z: DataFrame) -> DataFrame:
    """z(bucket, z) -> bucket, n, mean, sd, skew, excess (kurtosis less that of the normal distribution)."""
    return z.groupBy("bucket").agg(F.count("*").alias("n"), F.avg("z").alias("mean"), F.stddev("z").alias("sd"), F.skewness("z").alias("skew"), F.kurtosis("z").alias("excess"))
