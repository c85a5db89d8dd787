"""Accuracy, communication, time and privacy measures of the estimators."""

from __future__ import annotations

from math import comb

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.functions.channel import Budget, Channel, edge_bits, normal_variance, reports_of, sensitivity
from edgeveil.functions.noise import Noise
from edgeveil.operators.estimators import METHODS as _METHODS
from edgeveil.operators.exact import exact_by_tuple
from edgeveil.operators.vertex_side import randomize
from edgeveil.sources.graphs import BipartiteGraph, released

METHODS = tuple(_METHODS)
REPORT_BITS = 64


def errors(runs: DataFrame, by: tuple[str, ...] = ("method",)) -> DataFrame:
    """runs(.., method, estimate, truth) -> by method: mean relative error (null where the truth is 0), bias, its standard error, mean squared error."""
    off = F.col("estimate") - F.col("truth")
    relative = F.when(F.col("truth") != 0, F.abs(off) / F.col("truth"))
    return runs.groupBy(*by).agg(F.avg(relative).alias("rel_err"), F.avg(off).alias("bias"), (F.stddev(off) / F.sqrt(F.count("*"))).alias("bias_se"), F.avg(off * off).alias("l2"), F.count("*").alias("runs"))


def report_load(n1: int, p: int, method: str) -> tuple[float, int]:
    """(mean, most) reports of an upper vertex. A single centre reports on its own tuples and on all smaller sets it may need."""
    if method in METHODS[:2]:
        return 0.0, 0
    every = reports_of(n1, p, method)
    if method != "single_centre":
        return float(every), every
    return comb(n1, p) / n1 + every - comb(n1 - 1, p - 1), every


def communication(g: BipartiteGraph, budget: Budget, p: int = 2) -> DataFrame:
    """method, mean_bits and max_bits per upper vertex: its noisy list up, the noisy graph down where a method needs it, 64 bits a report."""
    bits, cells = edge_bits(g.n1, g.n2), float(g.n1 * g.n2)
    degree = g.edges.groupBy("u").count()
    m = degree.agg(F.coalesce(F.sum("count"), F.lit(0)).cast("double").alias("m"), F.coalesce(F.max("count"), F.lit(0)).cast("double").alias("d"))
    cost = []
    for method in METHODS:
        one_round = method in METHODS[:2]
        r, copies = Channel(budget.eps if one_round else budget.parts[1]).flip, 2 if method == METHODS[4] else 1
        whole = (F.col("m") * (1 - r) + (cells - F.col("m")) * r) * bits
        most = (F.col("d") * (1 - r) + (g.n2 - F.col("d")) * r) * bits
        down = whole * (0 if one_round else copies)
        mean, top = (x * REPORT_BITS for x in report_load(g.n1, p, method))
        cost.append(F.struct(F.lit(method).alias("method"), (whole * copies / g.n1 + down + mean).alias("mean_bits"), (most * copies + down + top).alias("max_bits")))
    return m.select(F.explode(F.array(*cost)).alias("c")).select("c.*")


def time_cost(p: int, q: int, n1: int, n2: int, m: int, budget: Budget) -> dict[str, float]:
    """Steps of each method by its model: cells to flip, then tuples to count. The one-round count over classes of pairs needs p = 2; the general one enumerates sets."""
    r, r1 = Channel(budget.eps).flip, Channel(budget.parts[1]).flip
    flips, tuples = n1 * n2 * r, float(min(n1**p, n2**q))
    whole = float(n1**2 * q**2) if p == 2 else float(comb(n1, p) * comb(n2, q) * p * q)
    centre = comb(n1, p) * p * (m / n1)
    return {"noisy_plugin": flips + tuples, "one_round_debias": flips + whole, "single_centre": n1 * n2 * r1 + centre, "all_centre": n1 * n2 * r1 + p * centre, "all_centre_dual": 2 * n1 * n2 * r1 + p * centre}


def ledger(spark: SparkSession, n1: int, p: int, budget: Budget, method: str) -> DataFrame:
    """owner, phase, kind, eps, n_releases, scale, strict_eps of a list of each layer, and totals.

    A phase is charged once; strict_eps charges every report a list is read for. An owner's phases
    add up (`sequential`). Lists of different vertices and layers are disjoint, so all owners
    together cost the most of any (`parallel`); if an edge is one secret that both of its ends
    hold, they add up (`one secret`). What is computed from releases costs nothing (`post`).
    """
    e0, e1, e2 = budget.parts
    rows: list[tuple] = []
    if method in METHODS[:2]:
        rows.append(("upper", "noisy graph", "flip", budget.eps, 1, 0.0, budget.eps))
    else:
        n = reports_of(n1, p, method)
        rows += [(x, "degrees", "laplace", e0, 1, sensitivity("degree", 1.0) / e0, e0) for x in ("upper", "lower")]
        rows += [(x, "noisy graph", "flip", e1, 1, 0.0, e1) for x in (("upper", "lower") if method == METHODS[4] else ("upper",))]
        rows.append(("upper", "reports", "laplace", e2, n, sensitivity("report", Channel(e1).gamma, p) / e2, e2 * n))
    total = {x: (sum((r[3] for r in rows if r[0] == x), 0.0), sum((r[6] for r in rows if r[0] == x), 0.0)) for x in ("upper", "lower")}
    rows.append(("curator", "estimate", "post", 0.0, 1, 0.0, 0.0))
    rows += [(x, "total", "sequential", a, 0, 0.0, b) for x, (a, b) in total.items()]
    rows.append(("all", "total", "parallel", max(a for a, _ in total.values()), 0, 0.0, max(b for _, b in total.values())))
    rows.append(("all", "total", "one secret", sum(a for a, _ in total.values()), 0, 0.0, sum(b for _, b in total.values())))
    return spark.createDataFrame(rows, "owner string, phase string, kind string, eps double, n_releases long, scale double, strict_eps double")


def window_ledger(spark: SparkSession, eps: float, overlap: int) -> DataFrame:
    """kind, eps: what releases per window cost. Tumbling windows hold different edge events, so the most of them counts; an event is in `overlap` sliding windows."""
    return spark.createDataFrame([("tumbling", eps), ("sliding", eps * overlap)], "kind string, eps double")


def least_loss(g: BipartiteGraph, q: int, budget: Budget, copies: int = 1) -> DataFrame:
    """Sum over pairs of the variance of the average estimate, covariances between pairs left out (a claimed lower bound).

    The variance depends on the summed degrees and the common neighbours alone. Pairs with any are
    counted by both; of the others there are as many as pairs of vertices with these degrees, less those.
    """
    _, e1, e2 = budget.parts
    ch, spark = Channel(e1), g.edges.sparkSession
    d = released(spark.range(g.n1).select(F.col("id").alias("u")).join(g.edges.groupBy("u").agg(F.count("*").alias("d")), "u", "left").fillna(0, ["d"]), "degrees")
    w = exact_by_tuple(g, 2, 1)
    for i in (1, 2):
        w = w.join(d.select(F.col("u").alias(f"x{i}"), F.col("d").alias(f"d{i}")), f"x{i}")
    some = released(w.groupBy((F.col("d1") + F.col("d2")).alias("d"), "w").agg(F.count("*").alias("n")), "classes")
    sizes = d.groupBy("d").agg(F.count("*").alias("n"))
    a, b = sizes.select(F.col("d").alias("d1"), F.col("n").alias("n1")), sizes.select(F.col("d").alias("d2"), F.col("n").alias("n2"))
    # a row per degree on both sides
    pairs_of = F.when(F.col("d1") == F.col("d2"), F.expr("n1 * (n1 - 1) div 2")).otherwise(F.col("n1") * F.col("n2"))
    every = a.join(b, F.col("d1") <= F.col("d2")).groupBy((F.col("d1") + F.col("d2")).alias("d")).agg(F.sum(pairs_of).alias("n"))
    none = every.join(some.groupBy("d").agg(F.sum("n").alias("met")), "d", "left").select("d", F.lit(0).cast("long").alias("w"), (F.col("n") - F.coalesce("met", F.lit(0))).alias("n"))
    s2 = ch.theta / copies * F.col("d") / 4 + ch.gamma**2 / e2**2
    return some.unionByName(none).agg(F.sum(F.col("n") * normal_variance(F.col("w").cast("double"), s2, q)).alias("loss"))


def density_ratio(g: BipartiteGraph, eps: float, noise: Noise) -> DataFrame:
    """m, noisy_m, ratio and expected: how much denser the noisy graph is."""
    r = Channel(eps).flip
    noisy = randomize(g, eps, noise).agg(F.sum(F.bit_count("a1")).cast("long").alias("noisy_m"))
    m = g.edges.agg(F.count("*").alias("m"))
    return m.crossJoin(noisy).select("m", "noisy_m", (F.col("noisy_m") / F.col("m")).alias("ratio"), (1 - r + (g.n1 * g.n2 / F.col("m") - 1) * r).alias("expected"))
