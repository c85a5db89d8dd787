"""Driver-side algebra of the bit-flip channel: rates, transition matrix, moments, budgets."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace
from fractions import Fraction
from math import comb, exp, factorial, log2

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Channel:
    """Flip rate, debiased value of a noisy one (a noisy zero is 1 - gamma) and the variance of a debiased cell."""

    eps: float

    def __post_init__(self):
        if not self.eps > 0:
            raise ValueError("eps must be positive")

    @property
    def flip(self) -> float:
        return exp(-self.eps) / (1 + exp(-self.eps))

    @property
    def gamma(self) -> float:
        return (1 - self.flip) / (1 - 2 * self.flip)

    @property
    def theta(self) -> float:
        return self.flip * (1 - self.flip) / (1 - 2 * self.flip) ** 2


@dataclass(frozen=True)
class Budget:
    """Total budget and its shares for degrees, noisy graph and reports; the last share is split evenly over `reports` reports of a vertex."""

    eps: float = 1.0
    shares: tuple[float, float, float] = (0.05, 0.60, 0.35)
    reports: int = 1

    def __post_init__(self):
        if not self.eps > 0 or min(self.shares) <= 0 or abs(sum(self.shares) - 1) > 1e-9:
            raise ValueError("eps must be positive and positive shares must add up to 1")

    @property
    def parts(self) -> tuple[float, float, float]:
        degree, graph, report = (self.eps * s for s in self.shares)
        return degree, graph, report / self.reports

    def strict(self, n1: int, p: int, method: str = "single_centre") -> Budget:
        """The budget under which all reports of a vertex together cost the last share."""
        return replace(self, reports=reports_of(n1, p, method))


def reports_of(n1: int, p: int, method: str = "single_centre") -> int:
    """How many reports a vertex may give: on each set of 1 to p - 1 others, and on its degree where the centre is chosen by the noisy degrees."""
    degree = p == 1 or (p > 2 and method == "single_centre")
    return sum(comb(n1 - 1, k) for k in range(0 if degree else 1, p))


def sensitivity(kind: str, gamma: float, p: int = 2, exponent: str = "proper") -> float:
    """How far one bit of a list can move a value: `degree`, or `report` on p - 1 others (the printed exponent is one too high)."""
    if kind == "degree":
        return 1.0
    if kind == "report":
        return gamma ** (p if exponent == "printed" else p - 1)
    raise ValueError(kind)


def likelihood_ratio(mechanism: str, eps: float, points: int = 2001) -> float:
    """Largest ratio of the chances of one output under two lists that differ in a bit: `flip` exactly, `laplace` on a grid of outputs around two values one apart."""
    if mechanism == "flip":
        r = Channel(eps).flip
        return (1 - r) / r
    if mechanism == "laplace":
        grid = [-10 + 20 * i / (points - 1) for i in range(points)]
        return max(exp(eps * (abs(x - 1) - abs(x))) for x in grid)
    raise ValueError(mechanism)


def double_factorial(n: int) -> int:
    return 1 if n <= 1 else n * double_factorial(n - 2)


def transition_matrix(p: int, q: int, flip: float) -> list[list[float]]:
    """Chance that a vertex set with i edges has j after flipping. With -r/(1-2r) for r it is the inverse."""
    n, keep = p * q, 1 - flip
    return [
        [sum(comb(i, d) * comb(n - i, j - i + d) * flip ** (2 * d + j - i) * keep ** (n - 2 * d - j + i) for d in range(max(0, i - j), min(i, n - j) + 1)) for j in range(n + 1)]
        for i in range(n + 1)
    ]


def unflipped_histogram(histogram: list[int], p: int, q: int, eps: float) -> list[float]:
    """Unbiased counts of vertex sets by number of edges, from those of the noisy graph."""
    r = Channel(eps).flip
    inverse = transition_matrix(p, q, -r / (1 - 2 * r))
    return [sum(h * row[j] for h, row in zip(histogram, inverse, strict=True)) for j in range(p * q + 1)]


def last_entry(histogram: list[int], p: int, q: int, eps: float) -> float:
    """The complete sets' entry alone, in exact arithmetic as the terms cancel."""
    mu = Fraction(exp(eps))
    return float(sum(h * (-mu) ** i for i, h in enumerate(histogram)) / (1 - mu) ** (p * q))


def falling_coefficients(q: int) -> list[Fraction]:
    """Coefficients of x(x-1)...(x-q+1)/q!, lowest power first."""
    c = [Fraction(1)]
    for k in range(q):
        c = [a - k * b for a, b in zip([Fraction(0), *c], [*c, Fraction(0)], strict=True)]
    return [x / factorial(q) for x in c]


def choose(n: Column, q: int) -> Column:
    """n over q as a decimal, for whole n >= 0 where n^q has at most 31 digits; `choose_float` goes further."""
    out = F.lit(1).cast("decimal(38,0)")
    for k in range(q):
        out = ((out * (n - k).cast("decimal(18,0)")).cast("decimal(38,0)") / F.lit(k + 1)).cast("decimal(38,0)")
    return F.when(n < q, F.lit(0).cast("decimal(38,0)")).otherwise(out)


def choose_float(n: Column, q: int) -> Column:
    """n over q as a double, for whole n >= 0."""
    out = F.lit(1.0)
    for k in range(q):
        out = out * (n - k).cast("double") / float(k + 1)
    return F.when(n < q, F.lit(0.0)).otherwise(out)


def with_moments(df: DataFrame, qs: Sequence[int], moments: str = "hermite", spread: float = 0.0) -> DataFrame:
    """df(f, s2, ..) -> with k<q>, the estimate of (w over q) for each q, from a report f of w with variance s2.

    `printed` uses raw lower powers (biased from q = 4). spread: the variance of s2 itself,
    whose square is taken out of the fourth and fifth powers.
    """
    top = max(qs)
    if spread and top > 5:
        raise ValueError("the spread of the variance is known up to q = 5")
    df = df.withColumns({"h0": F.lit(1.0), "h1": F.col("f").cast("double")})
    for k in range(1, top):
        f, s2, n = F.col("f"), F.col("s2"), k + 1
        if moments == "hermite":
            # one projection each, so that no power is worked out more than once
            df = df.withColumn(f"h{n}", f * F.col(f"h{k}") - k * s2 * F.col(f"h{k - 1}"))
        elif moments == "printed":
            terms = F.pow(f, F.lit(n))
            for i in range(1, n // 2 + 1):
                terms = terms - comb(n, 2 * i) * double_factorial(2 * i - 1) * F.pow(f, F.lit(n - 2 * i)) * F.pow(s2, F.lit(i))
            df = df.withColumn(f"h{n}", terms)
        else:
            raise ValueError(moments)
    taken = {4: F.lit(3 * spread), 5: 15 * spread * F.col("f")} if spread else {}
    power = lambda k: F.col(f"h{k}") - taken[k] if k in taken else F.col(f"h{k}")
    for q in qs:
        df = df.withColumn(f"k{q}", sum((float(a) * power(k) for k, a in enumerate(falling_coefficients(q)[1:], 1)), F.lit(0.0)))
    return df.drop(*[f"h{k}" for k in range(top + 1)])


def moment_sums(f: np.ndarray, s2: np.ndarray, top: int, moments: str = "hermite") -> list[float]:
    """Sums of the corrected powers 0..top of reports f with variances s2."""
    if moments not in ("hermite", "printed"):
        raise ValueError(moments)
    before, power, out = 1.0, f, [float(f.size), float(f.sum())]
    for n in range(2, top + 1):
        if moments == "hermite":
            before, power = power, f * power - ((n - 1) * s2 if n == 2 else (n - 1) * s2 * before)
        else:
            power = f**n
            for i in range(1, n // 2 + 1):
                power = power - comb(n, 2 * i) * double_factorial(2 * i - 1) * f ** (n - 2 * i) * s2**i
        out.append(float(np.broadcast_to(power, f.shape).sum()))
    return out


def from_moments(sums: Sequence[float], qs: Sequence[int], spread: float = 0.0) -> list[float]:
    """Sums of the estimates of `with_moments` for each q, from `moment_sums`."""
    if spread and max(qs) > 5:
        raise ValueError("the spread of the variance is known up to q = 5")
    taken = {4: 3 * spread * sums[0], 5: 15 * spread * sums[1]} if spread else {}
    return [sum(float(a) * (sums[k] - taken.get(k, 0.0)) for k, a in enumerate(falling_coefficients(q)[1:], 1)) for q in qs]


def normal_variances(mu: np.ndarray, s2: np.ndarray, q: int) -> np.ndarray:
    """`tuple_variance` over arrays."""
    poly, out = [float(x) for x in falling_coefficients(q)], 0.0
    for k in range(1, q + 1):
        poly = [i * a for i, a in enumerate(poly)][1:]
        out = out + s2**k / factorial(k) * sum(a * mu**i for i, a in enumerate(poly)) ** 2
    return out


def tuple_variance(mu: float, s2: float, q: int) -> float:
    """Variance of the corrected estimate of (mu over q) when the report is normal."""
    poly, out = [float(x) for x in falling_coefficients(q)], 0.0
    for k in range(1, q + 1):
        poly = [i * a for i, a in enumerate(poly)][1:]
        out += s2**k / factorial(k) * sum(a * mu**i for i, a in enumerate(poly)) ** 2
    return out


def normal_variance(mu: Column, s2: Column, q: int) -> Column:
    """`tuple_variance` of columns."""
    poly, out = [float(x) for x in falling_coefficients(q)], F.lit(0.0)
    for k in range(1, q + 1):
        poly = [i * a for i, a in enumerate(poly)][1:]
        slope = sum((a * F.pow(mu, F.lit(i)) for i, a in enumerate(poly)), F.lit(0.0))
        out = out + F.pow(s2, F.lit(k)) / float(factorial(k)) * slope * slope
    return out


def printed_variance_3(mu: float, s2: float) -> float:
    """The variance for q = 3 as printed, for comparison: cubic in mu and so negative between 1 and 2."""
    return s2 * (mu - 1) * (mu - 2) * (3 * mu - 3) / 6


def edge_bits(n1: int, n2: int) -> float:
    return log2(n1 * n2)
