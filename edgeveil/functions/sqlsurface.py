"""The formulas as SQL functions, an exact aggregate and table functions."""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructType

SCALARS = {
    "rr_flip(eps DOUBLE) RETURNS DOUBLE": "1 / (1 + exp(eps))",
    "rr_gain(eps DOUBLE) RETURNS DOUBLE": "exp(eps) / (exp(eps) - 1)",
    "rr_spread(eps DOUBLE) RETURNS DOUBLE": "exp(eps) / ((exp(eps) - 1) * (exp(eps) - 1))",
    "rr_phi(bit INT, eps DOUBLE) RETURNS DOUBLE": "CASE WHEN bit = 1 THEN exp(eps) / (exp(eps) - 1) ELSE -1 / (exp(eps) - 1) END",
    "choose2(n DOUBLE) RETURNS DOUBLE": "n * (n - 1) / 2",
    "choose3(n DOUBLE) RETURNS DOUBLE": "n * (n - 1) * (n - 2) / 6",
    "hermite_choose2(f DOUBLE, s2 DOUBLE) RETURNS DOUBLE": "(f * f - s2 - f) / 2",
    "hermite_choose3(f DOUBLE, s2 DOUBLE) RETURNS DOUBLE": "(f * f * f - 3 * f * s2 - 3 * (f * f - s2) + 2 * f) / 6",
    "laplace_quantile(u DOUBLE, scale DOUBLE) RETURNS DOUBLE": "-scale * sign(u - 0.5D) * ln(1 - 2 * abs(u - 0.5D))",
}


def register(spark: SparkSession) -> None:
    """Makes the functions known to the session's SQL."""
    for head, body in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udf.register("exact_choose_sum", exact_choose_sum)
    spark.udtf.register("biclique_estimate", BicliqueEstimate)
    spark.udtf.register("noisy_cells", NoisyCells)


@pandas_udf(StringType())
def exact_choose_sum(w: pd.Series, q: pd.Series) -> str:
    """Sum of (w over q), exact whatever its size, as text."""
    return str(sum(comb(int(x), int(k)) for x, k in zip(w, q)))


def normal_quantile(u: Column) -> Column:
    """Quantile of the normal distribution by a rational approximation with an error below 4.5e-4."""
    tail = F.sqrt(-2 * F.log(F.least(u, 1 - u)))
    top, bottom = 2.515517 + 0.802853 * tail + 0.010328 * tail * tail, 1 + 1.432788 * tail + 0.189269 * tail * tail + 0.001308 * tail * tail * tail
    return F.signum(u - 0.5) * (tail - top / bottom)


@udtf(returnType=StructType().add("method", StringType()).add("estimate", DoubleType()))
class BicliqueEstimate:
    """biclique_estimate(TABLE(edges) PARTITION BY .., n1, n2, q, eps, seed): the one-round and the plug-in estimate at p = 2 of a small graph in one partition."""

    def __init__(self):
        self.edges: set[tuple[int, int]] = set()
        self.rest: tuple = ()

    def eval(self, row, n1: int, n2: int, q: int, eps: float, seed: int) -> Iterator[tuple]:
        self.edges.add((row["u"], row["v"]))
        self.rest = (n1, n2, q, eps, seed)
        yield from ()

    def terminate(self) -> Iterator[tuple]:
        import numpy as np

        if not self.rest:
            return
        n1, n2, q, eps, seed = self.rest
        flip = 1 / (1 + np.exp(eps))
        a = np.zeros((n1, n2), bool)
        for u, v in self.edges:
            a[u, v] = True
        noisy = a ^ (np.random.default_rng(seed).random((n1, n2)) < flip)
        weight = np.where(noisy, (1 - flip) / (1 - 2 * flip), -flip / (1 - 2 * flip))
        plug, fair = 0, 0.0
        for i in range(n1):
            for j in range(i + 1, n1):
                plug += comb(int((noisy[i] & noisy[j]).sum()), q)
                sums = np.zeros(q + 1)
                sums[0] = 1
                for x in weight[i] * weight[j]:
                    sums[1:] += sums[:-1] * x
                fair += sums[q]
        yield "noisy_plugin", float(plug)
        yield "one_round_debias", float(fair)


@udtf(returnType=StructType().add("v", LongType()).add("bit", IntegerType()))
class NoisyCells:
    """noisy_cells(list, n2, eps, seed): a vertex's noisy list, cell by cell."""

    def eval(self, held, n2: int, eps: float, seed: int) -> Iterator[tuple]:
        import numpy as np

        flips = np.random.default_rng(seed).random(n2) < 1 / (1 + np.exp(eps))
        own = set(held or [])
        for v in range(n2):
            yield v, int((v in own) ^ bool(flips[v]))
