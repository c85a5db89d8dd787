"""The five private estimators of complete (p, q) subgraphs, and their options.

A run is a row: noise with several seeds gives an estimate for each of them in one pass, and
so does a list of q. The vertex side makes what is sent, the curator reads only that; noisy lists
and reports are scratch tables that go once the estimates, a row per run, are known.

Options of the multi-round methods: `centre` (lowest_id, min_noisy_degree), `copies`,
`moments` (hermite, printed), `scale_exponent` (proper, printed), `subsets` (proper, full),
`covariance`, `clip_variance`, `cumulant_fix`, `degree_var_fix`, `nonneg`, `side` (upper, lower,
auto by public sizes), `tau` and `sample` (tuples, vertices).
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce
from math import comb

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeveil.functions.channel import Budget, from_moments, last_entry, moment_sums, normal_variance, normal_variances, with_moments
from edgeveil.functions.noise import Noise
from edgeveil.operators import curator, pairs, vertex_side
from edgeveil.operators.curator import noisy_edges
from edgeveil.operators.exact import common_neighbours, exact, exact_by_tuple, side_of
from edgeveil.operators.sampling import sample_tuples, vertex_sample
from edgeveil.operators.vertex_side import noisy_degrees, randomize
from edgeveil.sources.graphs import BipartiteGraph, dropped, moved_once, released

__all__ = ["METHODS", "Method", "all_centre", "all_centre_dual", "common_neighbours", "estimates", "exact", "exact_by_tuple", "noisy_degrees", "noisy_edges", "noisy_plugin", "one_round_debias", "randomize", "single_centre", "tuple_classes"]

#: Tuples that are enough for p > 2: fixed value.
TAU = 1_000_000
#: Bytes of lists that the runs of a pass may move between tasks; more runs are passes of their own.
MOVED = 1 << 30


@dataclass(frozen=True)
class Method:
    """How a multi-round method works a tuple out."""

    kind: str  # single or average
    copies: int = 1
    centre: str | None = None
    covariance: bool = True
    subsets: str = "proper"
    clip_variance: bool = False

    def by_degree(self, p: int) -> bool:
        return self.kind == "single" and p > 1 and (self.centre or curator.default_centre(p)) == "min_noisy_degree"


METHODS = {"noisy_plugin": None, "one_round_debias": None, "single_centre": Method("single"), "all_centre": Method("average"), "all_centre_dual": Method("average", 2)}


def _chosen(g: BipartiteGraph, p: int, tau: int | str | None, sample: str, noise: Noise) -> tuple[DataFrame | None, float]:
    """(tuples to look at, None for all; how many each stands for)."""
    tau = (TAU if p > 2 else None) if tau == "default" else tau
    total, spark = comb(g.n1, p), g.edges.sparkSession
    if tau is None or total <= tau:
        return None, 1.0
    if sample == "tuples":
        return released(sample_tuples(spark, g.n1, p, tau, noise), "tuples"), total / tau
    keep = p
    while comb(keep + 1, p) <= tau:
        keep += 1
    return released(vertex_sample(spark, g.n1, p, keep, noise), "tuples"), total / comb(keep, p)


def _given(q: int | Sequence[int]) -> list[int]:
    qs = [q] if isinstance(q, int) else list(q)
    if min(qs) < 1:
        raise ValueError("q must be positive")
    return qs


def _totals(t: DataFrame, runs: DataFrame, qs: Sequence[int], variance: bool) -> DataFrame:
    """(seed, q, estimate[, var]): sums over tuples; var leaves out what tuples share."""
    sums = [F.sum(f"k{q}").alias(f"k{q}") for q in qs]
    if variance:
        mu, s2 = F.greatest("f", F.lit(0.0)), F.greatest("s2", F.lit(0.0))
        sums += [F.sum(normal_variance(mu, s2, q)).alias(f"v{q}") for q in qs]
    total = runs.join(t.groupBy("seed").agg(*sums), "seed", "left")
    cell = lambda q: F.struct(F.lit(q).alias("q"), F.coalesce(f"k{q}", F.lit(0.0)).alias("estimate"), *([F.coalesce(f"v{q}", F.lit(0.0)).alias("var")] if variance else []))
    return total.select("seed", F.explode(F.array(*[cell(q) for q in qs])).alias("e")).select("seed", "e.*")


def tuple_classes(g: BipartiteGraph, p: int, eps: float, noise: Noise) -> DataFrame:
    """seed, s0..sp, n of the noisy graph."""
    return curator.tuple_classes(released(randomize(g, eps, noise), "noisy"), p, g.n1, g.n2, seeds=len(noise.seeds))


def _pair_totals(g: BipartiteGraph, budget: Budget, noise: Noise, rounds: dict[str, Method], qs: Sequence[int], moments: str, scale_exponent: str, cumulant_fix: bool, degree_var_fix: bool, variance: bool) -> list[tuple]:
    """(method, seed, q, estimate, var) of the multi-round methods over all pairs in one pass: what a pair sends is summed as it comes."""
    e0, e1, _ = budget.parts
    needs = [vertex_side.needed(2, how.kind, how.by_degree(2)) for how in rounds.values()]
    centres, sizes, copies = sorted({c for n in needs for c in n[0]}), sorted({k for n in needs for k in n[1]}), sorted({how.copies for how in rounds.values()})
    degrees = released(noisy_degrees(g, e0, noise), "degrees")
    noisy = released(randomize(g, e1, noise, max(copies)), "noisy") if noise.kind != "xxhash64" else None
    top = max(qs)
    names = [f"m{i}_{c}" for i in range(len(rounds)) for c in [*[f"h{k}" for k in range(top + 1)], *(["cum"] if cumulant_fix else []), *([f"v{q}" for q in qs] if variance else [])]]

    def sums(sent: dict) -> dict[str, float]:
        out: dict[str, float] = {}
        for i, how in enumerate(rounds.values()):
            f, s2 = curator.pair_estimates(sent, budget, how.kind, how.copies, how.centre, how.subsets, how.clip_variance)
            out |= {f"m{i}_h{k}": x for k, x in enumerate(moment_sums(f, s2, top, moments))}
            if cumulant_fix:
                out[f"m{i}_cum"] = float(curator.pair_cumulant(sent, budget, how.kind, how.copies).sum())
            if variance:
                out |= {f"m{i}_v{q}": float(normal_variances(np.maximum(f, 0.0), np.maximum(s2, 0.0), q).sum()) for q in qs}
        return out

    scratch: list[DataFrame] = []
    t = vertex_side.pair_sums(g, noisy, budget, noise, centres, sizes, copies, degrees, sums, names, scale_exponent, scratch)
    found = {r["seed"]: r for r in t.groupBy("seed").agg(*[F.sum(c).alias(c) for c in names]).collect()}  # a row per run
    dropped(*([] if noisy is None else [noisy]), degrees, *scratch)
    rows = []
    for i, (m, how) in enumerate(rounds.items()):
        spread = curator.degree_spread(2, budget, how.kind, how.copies) if degree_var_fix else 0.0
        for seed in noise.seeds:
            value = lambda c, seed=seed, i=i: float(found[seed][f"m{i}_{c}"]) if seed in found else 0.0
            for q, k in zip(qs, from_moments([value(f"h{k}") for k in range(top + 1)], qs, spread), strict=True):
                rows.append((m, seed, q, k - value("cum") / 6 if cumulant_fix else k, value(f"v{q}") if variance else None))
    return rows


def _pair_counts(g: BipartiteGraph, budget: Budget, noise: Noise, methods: Sequence[str], qs: Sequence[int]) -> list[tuple]:
    """(method, seed, q, estimate) of the one-round methods over all pairs: sums of powers stand for the classes of pairs."""
    noisy = vertex_side.noisy_tiles(g, budget.eps, noise) if noise.kind == "xxhash64" else released(randomize(g, budget.eps, noise), "noisy")
    scratch: list[DataFrame] = []
    moments = curator.pair_moments(noisy, g.n1, g.n2, max(qs), "one_round_debias" in methods, len(noise.seeds), scratch)
    dropped(*({id(x): x for x in (noisy, *scratch)}.values()))
    value = {
        "noisy_plugin": lambda seed, q: curator.pair_plugged_in(moments[seed], q),
        "one_round_debias": lambda seed, q: last_entry(curator.pair_histogram(moments[seed], g.n2, q), 2, q, budget.eps),
    }
    return [(m, seed, q, value[m](seed, q) if seed in moments else 0.0) for m in methods for seed in noise.seeds for q in qs]


def estimates(g: BipartiteGraph, p: int, q: int | Sequence[int], budget: Budget, noise: Noise, methods: Sequence[str] | dict[str, Method] = tuple(METHODS), side: str = "upper", tau: int | str | None = "default", sample: str = "tuples", moments: str = "hermite", scale_exponent: str = "proper", cumulant_fix: bool = False, degree_var_fix: bool = False, nonneg: bool = False, variance: bool = False) -> DataFrame:
    """(seed, method, q, estimate[, var]): methods by name, or multi-round ones given in full. One pass over tuples serves the one-round methods, one the others."""
    with moved_once(g.edges.sparkSession):
        return _estimates(g, p, q, budget, noise, methods, side, tau, sample, moments, scale_exponent, cumulant_fix, degree_var_fix, nonneg, variance)


def _estimates(g: BipartiteGraph, p: int, q: int | Sequence[int], budget: Budget, noise: Noise, methods: Sequence[str] | dict[str, Method], side: str, tau: int | str | None, sample: str, moments: str, scale_exponent: str, cumulant_fix: bool, degree_var_fix: bool, nonneg: bool, variance: bool) -> DataFrame:
    qs, spark, runs = _given(q), g.edges.sparkSession, noise.runs(g.edges.sparkSession)
    if p < 1:
        raise ValueError("p must be positive")
    if not isinstance(methods, dict):
        methods = {m: METHODS[m] for m in methods}
    if any(side_of(side, g.n1, g.n2, p, k) == "lower" for k in qs):
        out = None
        for k in qs:
            if side_of(side, g.n1, g.n2, p, k) == "lower":
                one = estimates(g.swapped(), k, p, budget, noise, methods, "upper", tau, sample, moments, scale_exponent, cumulant_fix, degree_var_fix, nonneg, variance).withColumn("q", F.lit(k))
            else:
                one = estimates(g, p, k, budget, noise, methods, "upper", tau, sample, moments, scale_exponent, cumulant_fix, degree_var_fix, nonneg, variance)
            out = one if out is None else out.unionByName(one)
        return out
    if cumulant_fix and (p != 2 or qs != [3] or any(m and m.by_degree(p) for m in methods.values())):
        raise ValueError("the third cumulant is known for p = 2, q = 3 and a centre that the noisy degrees do not choose")
    schema = "seed long, method string, q int, estimate double" + (", var double" if variance else "")
    if p > g.n1:
        return spark.createDataFrame([(s, m, k, 0.0, *([0.0] if variance else [])) for s in noise.seeds for m in methods for k in qs], schema)
    tuples, scale = _chosen(g, p, tau, sample, noise)
    rows: list[tuple] = []
    whole = p == 2 and tuples is None and pairs.fits(g.n2)
    columns = 1 + max(how.copies if how else 0 for how in methods.values())
    if whole and len(noise.seeds) > (most := max(1, MOVED // pairs.moved(g.n1, g.n2, columns))):
        parts = [Noise(noise.seeds[i : i + most], noise.kind) for i in range(0, len(noise.seeds), most)]
        return reduce(DataFrame.unionByName, [estimates(g, p, q, budget, x, methods, "upper", tau, sample, moments, scale_exponent, cumulant_fix, degree_var_fix, nonneg, variance) for x in parts])

    def take(found: DataFrame, method: str, scale: float = 1.0):
        for r in found.collect():  # a row per run and q
            value = r["estimate"] * scale
            rows.append((r["seed"], method, r["q"], max(0.0, value) if nonneg else value, *([float(r["var"]) if "var" in found.columns else None] if variance else [])))

    one_round = [m for m, how in methods.items() if how is None]
    if one_round and whole:
        for m, seed, k, value in _pair_counts(g, budget, noise, one_round, qs):
            rows.append((seed, m, k, max(0.0, value) if nonneg else value, *([None] if variance else [])))
    elif one_round:
        noisy = released(randomize(g, budget.eps, noise), "noisy")
        scratch: list[DataFrame] = []
        classes = released(curator.tuple_classes(noisy, p, g.n1, g.n2, tuples, len(noise.seeds), scratch), "classes")
        dropped(*scratch)
        for m in one_round:
            take(curator.plugged_in(classes, runs, p, qs) if m == "noisy_plugin" else curator.debiased(classes, runs, p, qs, budget.eps), m, scale)
        dropped(noisy, classes)
    rounds = {m: how for m, how in methods.items() if how is not None}
    if rounds and whole:
        for m, seed, k, value, var in _pair_totals(g, budget, noise, rounds, qs, moments, scale_exponent, cumulant_fix, degree_var_fix, variance):
            rows.append((seed, m, k, max(0.0, value) if nonneg else value, *([var] if variance else [])))
    elif rounds:
        e0, e1, _ = budget.parts
        degrees = released(noisy_degrees(g, e0, noise), "degrees")
        noisy = released(randomize(g, e1, noise, max(how.copies for how in rounds.values())), "noisy")
        needs = [vertex_side.needed(p, how.kind, how.by_degree(p)) for how in rounds.values()]
        centres, sizes = sorted({c for n in needs for c in n[0]}), sorted({k for n in needs for k in n[1]})
        sent = vertex_side.reports(g, noisy, p, budget, noise, centres, sizes, scale_exponent, tuples)
        for m, how in rounds.items():
            t = curator.tuple_estimates(sent, degrees, p, budget, how.kind, how.copies, how.centre, how.covariance, how.subsets, how.clip_variance)
            if cumulant_fix:
                t = t.join(curator.third_cumulant(sent, degrees, budget, how.kind, how.copies), ["seed", "x1", "x2"])
            spread = curator.degree_spread(p, budget, how.kind, how.copies) if degree_var_fix else 0.0
            t = with_moments(t, qs, moments, spread)
            if cumulant_fix:
                t = t.withColumn("k3", F.col("k3") - F.col("cum3") / 6)
            take(_totals(t, runs, qs, variance), m, scale)
        dropped(sent, noisy, degrees)
    if tuples is not None:
        dropped(tuples)
    return spark.createDataFrame(rows, schema)


def _one(name: str, how: Method | None, g: BipartiteGraph, p: int, q: int | Sequence[int], budget: Budget, noise: Noise, **options) -> DataFrame:
    """The estimate alone for one run and one q; with more of either, a row for each."""
    out = estimates(g, p, q, budget, noise, {name: how}, **options).drop("method")
    keys = ([] if isinstance(noise.seed, int) else ["seed"]) + ([] if isinstance(q, int) else ["q"])
    return out.select(*keys, "estimate", *(["var"] if "var" in out.columns else []))


def noisy_plugin(g: BipartiteGraph, p: int, q: int, eps: float, noise: Noise, **options) -> DataFrame:
    """The noisy graph counted as if it were true: biased."""
    return _one("noisy_plugin", None, g, p, q, Budget(eps), noise, **options)


def one_round_debias(g: BipartiteGraph, p: int, q: int, eps: float, noise: Noise, **options) -> DataFrame:
    """Unbiased count from the noisy graph's histogram of sets by edges."""
    return _one("one_round_debias", None, g, p, q, Budget(eps), noise, **options)


def _rounds(kind: str, copies: int):
    def run(g: BipartiteGraph, p: int, q: int, budget: Budget, noise: Noise, centre: str | None = None, copies: int = copies, covariance: bool = True, subsets: str = "proper", clip_variance: bool = False, **options) -> DataFrame:
        return _one("rounds", Method(kind, copies, centre, covariance, subsets, clip_variance), g, p, q, budget, noise, **options)

    return run


#: One vertex of a tuple reports; each does and they are averaged; the same over two noisy graphs.
single_centre, all_centre, all_centre_dual = _rounds("single", 1), _rounds("average", 1), _rounds("average", 2)


def local_count_report(g: BipartiteGraph, q: int, budget: Budget, noise: Noise, most_degree: int) -> DataFrame:
    """(seed, estimate) of the (2, q) count when every vertex reports its own local count: noise by the worst case of a list."""
    found = vertex_side.local_counts(g, q, budget, noise, most_degree)
    return found.groupBy("seed").agg(F.sum("f").alias("estimate"))


def combine_sides(g: BipartiteGraph, p: int, q: int, budget: Budget, noise: Noise, method: str = "all_centre_dual", **options) -> DataFrame:
    """(seed, q, estimate, var): tuples of either layer, each with half of the budget, averaged by inverse variance."""
    half = Budget(budget.eps / 2, budget.shares, budget.reports)
    a, b = (estimates(g, p, q, half, noise, [method], side, variance=True, **options) for side in ("upper", "lower"))
    return curator.combined(a, b)
