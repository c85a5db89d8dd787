"""What the curator does with what the vertices sent: it reads released tables only."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations, product
from math import comb, factorial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgeveil.functions.channel import Budget, Channel, choose_float, last_entry, transition_matrix
from edgeveil.operators import pairs
from edgeveil.operators.blocks import tuple_sums, widen
from edgeveil.sources.graphs import released

LIMB = 10**15


def noisy_edges(noisy: DataFrame, copy: int = 1) -> DataFrame:
    """The noisy cells that are set, as (seed, u, v)."""
    e = noisy.select("seed", "u", "blk", f"a{copy}", F.explode(F.sequence(F.lit(0), F.lit(63))).alias("i"))
    return e.where(F.expr(f"shiftrightunsigned(a{copy}, i) & 1L = 1L")).select("seed", "u", (F.col("blk") * 64 + F.col("i")).alias("v"))


def pair_classes(noisy: DataFrame, n1: int, n2: int, seeds: int = 1, scratch: list[DataFrame] | None = None) -> DataFrame:
    """`tuple_classes` of all pairs, counted where two tiles of lists meet: by the links both have (s2) and those of either (s1 + 2 s2)."""

    def work(seed: int, left: pairs.Tile, right: pairs.Tile, rows: slice) -> dict:
        both = pairs.shared(left, right, rows, [(["a1"], ["a1"])])[0].astype(np.int64)
        links = left.degrees("a1")[rows, None] + right.degrees("a1")[None, :]
        keep = pairs.kept(left, right, rows)
        code = both * (2 * n2 + 1) + links
        found, n = np.unique(code.ravel() if keep is None else code[keep], return_counts=True)
        s2, links = found // (2 * n2 + 1), found % (2 * n2 + 1)
        return {"seed": np.full(len(n), seed, np.int64), "s0": n2 - links + s2, "s1": links - 2 * s2, "s2": s2, "n": n}

    found = pairs.pair_rows(noisy.select("seed", "u", "blk", "a1"), n1, n2, work, "seed long, s0 long, s1 long, s2 long, n long", seeds=seeds, scratch=scratch)
    return found.groupBy("seed", "s0", "s1", "s2").agg(F.sum("n").alias("n"))


def pair_moments(noisy: DataFrame, n1: int, n2: int, top: int, links: bool = True, seeds: int = 1, scratch: list[DataFrame] | None = None) -> dict[int, dict[tuple[int, int], int]]:
    """seed -> (a, b) -> the sum over all pairs of s2^a (s1 + 2 s2)^b, a + b <= top, as whole numbers: all that counts of q <= top need of the classes, which at many cells are about as many as pairs.

    noisy: as in `randomize`, or its tiles. links: False for b = 0 alone.
    """
    powers = [(a, b) for a in range(top + 1) for b in range(top + 1 - a if links else 1)]

    def work(seed: int, left: pairs.Tile, right: pairs.Tile, rows: slice) -> dict | None:
        both = pairs.shared(left, right, rows, [(["a1"], ["a1"])])[0].astype(np.int64)
        each = left.degrees("a1")[rows, None] + right.degrees("a1")[None, :]
        keep = pairs.kept(left, right, rows)
        both, each = (x.ravel() if keep is None else x[keep] for x in (both, each))
        if not len(both):
            return None
        # about a middle, so that powers stay small
        centre, total = (int(both.mean()), int(each.mean())), dict.fromkeys(powers, 0)
        for i in range(0, len(both), pairs.FORMULA):
            for k, m in _power_sums(both[i : i + pairs.FORMULA] - centre[0], each[i : i + pairs.FORMULA] - centre[1], powers).items():
                total[k] += m
        whole = {(a, b): sum(comb(a, i) * comb(b, j) * centre[0] ** (a - i) * centre[1] ** (b - j) * total[i, j] for i in range(a + 1) for j in range(b + 1)) for a, b in powers}
        found = [(seed, a, b, limb, part) for (a, b), m in whole.items() for limb, part in enumerate(_digits(m))]
        return {c: np.array(x, np.int64) for c, x in zip(("seed", "a", "b", "limb", "part"), zip(*found, strict=True), strict=True)}

    found = pairs.pair_rows(noisy.select(*(["seed", "tile"] if "tile" in noisy.columns else ["seed", "u", "blk"]), "a1"), n1, n2, work, "seed long, a long, b long, limb long, part long", seeds=seeds, scratch=scratch)
    out: dict[int, dict[tuple[int, int], int]] = {}
    for r in found.groupBy("seed", "a", "b", "limb").agg(F.sum("part").alias("part")).collect():  # a few rows per run
        one = out.setdefault(r["seed"], dict.fromkeys(powers, 0))
        one[r["a"], r["b"]] += r["part"] * LIMB ** r["limb"]
    return out


def _power_sums(x: np.ndarray, y: np.ndarray, powers: Sequence[tuple[int, int]]) -> dict[tuple[int, int], int]:
    """Sums of x^a y^b, exact whatever their size."""
    most_x, most_y, top = int(np.abs(x).max()), int(np.abs(y).max()), max(a + b for a, b in powers)
    table = [(u := [np.ones_like(x)], [u.append(u[-1] * z) for _ in range(top)])[0] for z in (x, y)]  # these wrap around
    out = {}
    for a, b in powers:
        out[a, b] = int(np.dot(table[0][a], table[1][b]))
        size = most_x**a * most_y**b * len(x)
        if size >= 1 << 62:
            if size < 1 << 96:  # doubles know it to less than a turn
                about = int(np.sum(x.astype(float) ** a * y.astype(float) ** b))
                out[a, b] += round((about - out[a, b]) / (1 << 64)) << 64
            else:
                out[a, b] = sum(i**a * j**b for i, j in zip(x.tolist(), y.tolist(), strict=True))
    return out


def _falling(of: dict[tuple[int, int], int], k: int) -> dict[tuple[int, int], int]:
    """of (of - 1) .. (of - k + 1), for a polynomial given by its coefficients."""
    out = {(0, 0): 1}
    for i in range(k):
        out = _product(out, of | {(0, 0): of.get((0, 0), 0) - i})
    return out


def _product(f: dict[tuple[int, int], int], g: dict[tuple[int, int], int]) -> dict[tuple[int, int], int]:
    out: dict[tuple[int, int], int] = {}
    for (a, b), x in f.items():
        for (c, d), y in g.items():
            out[a + c, b + d] = out.get((a + c, b + d), 0) + x * y
    return out


def pair_histogram(moments: dict[tuple[int, int], int], n2: int, q: int) -> list[int]:
    """Of one run: sets of 2 upper and q lower vertices by number of noisy links, as in `whole_histograms`."""
    out = [0] * (2 * q + 1)
    s0, s1, s2 = {(0, 0): n2, (0, 1): -1, (1, 0): 1}, {(0, 1): 1, (1, 0): -2}, {(1, 0): 1}
    for k1 in range(q + 1):
        for k2 in range(q + 1 - k1):
            k0 = q - k1 - k2
            f = _product(_product(_falling(s0, k0), _falling(s1, k1)), _falling(s2, k2))
            out[k1 + 2 * k2] += sum(x * moments[k] for k, x in f.items()) // (factorial(k0) * factorial(k1) * factorial(k2))
    return out


def pair_plugged_in(moments: dict[tuple[int, int], int], q: int) -> float:
    """Of one run: the noisy graph's (2, q) subgraphs."""
    return float(sum(x * moments[k] for k, x in _falling({(1, 0): 1}, q).items()) // factorial(q))


def tuple_classes(noisy: DataFrame, p: int, n1: int, n2: int, tuples: DataFrame | None = None, seeds: int = 1, scratch: list[DataFrame] | None = None) -> DataFrame:
    """seed, s0..sp, n: lower vertices with k noisy links to a tuple, and how many tuples have these counts."""
    if p == 2 and tuples is None and pairs.fits(n2):
        return pair_classes(noisy, n1, n2, seeds, scratch)
    subsets = [y for k in range(1, p + 1) for y in combinations(range(1, p + 1), k)]
    name = lambda y: "c" + "".join(map(str, y))
    wide = released(widen(noisy.select("seed", "u", "blk", "a1"), p), "noisy-wide")
    t = tuple_sums(wide, p, {name(y): [("a1", i) for i in y] for y in subsets}, n1, tuples)
    by_size = [F.lit(n2)] + [sum((F.col(name(y)) for y in subsets if len(y) == k), F.lit(0)) for k in range(1, p + 1)]
    exactly = [sum((by_size[j] * ((-1) ** (j - k) * comb(j, k)) for j in range(k, p + 1)), F.lit(0)).alias(f"s{k}") for k in range(p + 1)]
    return t.select("seed", *exactly).groupBy("seed", *[f"s{k}" for k in range(p + 1)]).agg(F.count("*").alias("n"))


def motif_histogram(classes: DataFrame, p: int, qs: Sequence[int]) -> DataFrame:
    """(seed, q, i, limb, part): sets of p upper and q lower vertices by their number i of noisy links, exact whatever their size, as digits of base LIMB."""

    def run(batches):
        ways = {q: [(sum(k * x for k, x in enumerate(w)), w) for w in product(range(q + 1), repeat=p + 1) if sum(w) == q] for q in qs}
        total: dict[tuple[int, int, int], int] = {}
        for b in batches:
            for seed, n, *s in zip(*(b.column(c).to_pylist() for c in ("seed", "n", *[f"s{k}" for k in range(p + 1)]))):
                table = [[comb(x, j) for j in range(max(qs) + 1)] for x in s]
                for q in qs:
                    for i, w in ways[q]:
                        m = n
                        for k, x in enumerate(w):
                            m *= table[k][x]
                        if m:
                            total[seed, q, i] = total.get((seed, q, i), 0) + m
        rows = [(*key, limb, part) for key, m in total.items() for limb, part in enumerate(_digits(m))]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (list(zip(*rows)) or [[]] * 5)], names=["seed", "q", "i", "limb", "part"])

    found = classes.mapInArrow(run, "seed long, q long, i long, limb long, part long")
    return found.groupBy("seed", "q", "i", "limb").agg(F.sum("part").alias("part"))


def _digits(m: int) -> list[int]:
    out = []
    while m:
        m, part = divmod(m, LIMB)
        out.append(part)
    return out


def whole_histograms(histogram: DataFrame, p: int) -> dict[tuple[int, int], list[int]]:
    """(seed, q) -> counts by number of links, as whole numbers: pq + 1 of them for each run."""
    out: dict[tuple[int, int], list[int]] = {}
    for r in histogram.collect():
        out.setdefault((r["seed"], r["q"]), [0] * (p * r["q"] + 1))[r["i"]] += r["part"] * LIMB ** r["limb"]
    return out


def debiased(classes: DataFrame, runs: DataFrame, p: int, qs: Sequence[int], eps: float) -> DataFrame:
    """(seed, q, estimate): unbiased counts from the noisy graph's histogram of sets by edges."""
    h = whole_histograms(motif_histogram(classes, p, qs), p)
    rows = [(r["seed"], q, last_entry(h[r["seed"], q], p, q, eps) if (r["seed"], q) in h else 0.0) for r in runs.collect() for q in qs]
    return runs.sparkSession.createDataFrame(rows, "seed long, q int, estimate double")


def plugged_in(classes: DataFrame, runs: DataFrame, p: int, qs: Sequence[int]) -> DataFrame:
    """(seed, q, estimate): the noisy graph counted as if it were true."""
    total = classes.groupBy("seed").agg(*[F.sum(choose_float(F.col(f"s{p}"), q) * F.col("n")).alias(f"k{q}") for q in qs])
    return by_q(runs.join(total, "seed", "left"), qs)


def by_q(wide: DataFrame, qs: Sequence[int], scale: float = 1.0) -> DataFrame:
    """(seed, k<q>..) -> (seed, q, estimate)."""
    each = F.array(*[F.struct(F.lit(q).alias("q"), (F.coalesce(f"k{q}", F.lit(0.0)) * scale).alias("estimate")) for q in qs])
    return wide.select("seed", F.explode(each).alias("e")).select("seed", "e.q", "e.estimate")


def plugin_expectation(histogram: list[int], p: int, q: int, eps: float) -> float:
    """What the plug-in counts on average, from the true histogram."""
    return sum(h * row[-1] for h, row in zip(histogram, transition_matrix(p, q, Channel(eps).flip), strict=True))


def tuple_estimates(r: DataFrame, degrees: DataFrame, p: int, budget: Budget, method: str, copies: int = 1, centre: str | None = None, covariance: bool = True, subsets: str = "proper", clip_variance: bool = False) -> DataFrame:
    """seed, x1..xp, f and s2 from the reports. method `single` or `average`; centre `lowest_id` or `min_noisy_degree`; subsets `full` is the printed variance, too large by the common neighbours."""
    _, e1, e2 = budget.parts
    gamma, theta = Channel(e1).gamma, Channel(e1).theta / copies
    places = list(range(1, p + 1))
    centre = centre or default_centre(p)
    key = lambda y: "".join(map(str, sorted(y)))
    report = lambda c, y: F.col(f"r_{c}_{key(y)}_{copies}")
    others = lambda c: tuple(j for j in places if j != c)
    by_degree = method == "single" and centre == "min_noisy_degree" and p > 1
    centres = [1] if method == "single" and not by_degree else places
    keys = ["seed", *[f"x{c}" for c in places]]
    for c in centres:
        r = r.join(degrees.select("seed", F.col("u").alias(f"x{c}"), F.col("d").alias(f"d_{c}")), ["seed", f"x{c}"])

    def variance(c: int) -> Column:
        # a degree that also chose the centre is too small on average, so a fresh report takes its place
        degree = report(c, ()) if by_degree else F.col(f"d_{c}")
        terms = [theta ** (p - 1 - k) * (degree if k == 0 else report(c, y)) for k in range(p if subsets == "full" and p > 1 else p - 1) for y in combinations(others(c), k)]
        return sum(terms, F.lit(2 * gamma ** (2 * p - 2) / e2**2))

    f, s2 = {c: report(c, others(c)) for c in centres}, {c: variance(c) for c in centres}
    clip = lambda x: F.greatest(x, F.lit(0.0)) if clip_variance else x
    if method == "single":
        if by_degree:
            low = F.least(*[F.struct(F.col(f"d_{c}").alias("d"), F.lit(c).alias("c")) for c in places])["c"]
            pick = lambda m: F.element_at(F.array(*[m[c] for c in places]), low)
        else:
            pick = lambda m: m[1]
        return r.select(*keys, pick(f).alias("f"), clip(pick(s2)).alias("s2"))
    total = sum(s2.values(), F.lit(0.0))
    if covariance:
        for i, j in combinations(places, 2):
            free = [k for k in places if k not in (i, j)]
            for k in range(p - 2):
                for y in combinations(free, k):
                    group = sorted((i, j, *y))
                    common = sum((report(c, [x for x in group if x != c]) for c in group), F.lit(0.0)) / len(group)
                    total = total + 2 * theta ** (p - 2 - k) * common
    return r.select(*keys, (sum(f.values(), F.lit(0.0)) / p).alias("f"), clip(total / p**2).alias("s2"))


def pair_estimates(r: dict[str, np.ndarray], budget: Budget, method: str, copies: int = 1, centre: str | None = None, subsets: str = "proper", clip_variance: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """f and s2 of `tuple_estimates` at p = 2, over arrays of reports and noisy degrees."""
    _, e1, e2 = budget.parts
    gamma, theta = Channel(e1).gamma, Channel(e1).theta / copies
    by_degree = method == "single" and (centre or default_centre(2)) == "min_noisy_degree"

    def variance(c: int) -> np.ndarray:
        out = 2 * gamma**2 / e2**2 + theta * (r[f"r_{c}__{copies}"] if by_degree else r[f"d_{c}"])
        return out + r[f"r_{c}_{3 - c}_{copies}"] if subsets == "full" else out

    f = {c: r[f"r_{c}_{3 - c}_{copies}"] for c in ((1, 2) if method != "single" or by_degree else (1,))}
    if method != "single":
        value, s2 = (f[1] + f[2]) / 2, (variance(1) + variance(2)) / 4
    elif by_degree:
        first = r["d_1"] <= r["d_2"]
        value, s2 = np.where(first, f[1], f[2]), np.where(first, variance(1), variance(2))
    else:
        value, s2 = f[1], variance(1)
    return value, np.maximum(s2, 0.0) if clip_variance else s2


def pair_cumulant(r: dict[str, np.ndarray], budget: Budget, method: str, copies: int = 1) -> np.ndarray:
    """`cumulant` over arrays."""
    theta = Channel(budget.parts[1]).theta / copies**2
    one = lambda c: theta * (r[f"d_{c}"] - 2 * r[f"r_{c}_{3 - c}_{copies}"])
    return one(1) if method == "single" else (one(1) + one(2)) / 8


def default_centre(p: int) -> str:
    return "lowest_id" if p <= 2 else "min_noisy_degree"


def third_cumulant(r: DataFrame, degrees: DataFrame, budget: Budget, method: str, copies: int = 1) -> DataFrame:
    """seed, x1, x2 and cum3, the estimated third cumulant of a pair's f: a cell's skew times (degree - 2 common neighbours)."""
    for c in (1, 2) if method == "average" else (1,):
        r = r.join(degrees.select("seed", F.col("u").alias(f"x{c}"), F.col("d").alias(f"d_{c}")), ["seed", f"x{c}"])
    return r.select("seed", "x1", "x2", cumulant(budget, method, copies).alias("cum3"))


def cumulant(budget: Budget, method: str, copies: int = 1) -> Column:
    """`third_cumulant` of a row with reports and noisy degrees."""
    theta = Channel(budget.parts[1]).theta / copies**2
    one = lambda c, o: theta * (F.col(f"d_{c}") - 2 * F.col(f"r_{c}_{o}_{copies}"))
    return one(1, 2) if method == "single" else (one(1, 2) + one(2, 1)) / 8


def degree_spread(p: int, budget: Budget, method: str, copies: int = 1) -> float:
    """Variance of the estimated variance at p = 2, which the noise of the degrees gives it."""
    if p != 2:
        raise ValueError("known for p = 2 only")
    theta, each = Channel(budget.parts[1]).theta / copies, 2 / budget.parts[0] ** 2
    return theta**2 * each * (1 if method == "single" else 2 / 16)


def combined(upper: DataFrame, lower: DataFrame) -> DataFrame:
    """Estimates (seed, q, estimate, var) of the same count from both sides -> their average by inverse variance."""
    both = upper.select("seed", "q", F.col("estimate").alias("a"), F.col("var").alias("va")).join(lower.select("seed", "q", F.col("estimate").alias("b"), F.col("var").alias("vb")), ["seed", "q"])
    return both.select("seed", "q", ((F.col("a") * F.col("vb") + F.col("b") * F.col("va")) / (F.col("va") + F.col("vb"))).alias("estimate"), (F.col("va") * F.col("vb") / (F.col("va") + F.col("vb"))).alias("var"))
