from math import comb

import numpy as np
import pytest

from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.operators import diagnostics, sampling
from edgeveil.operators import estimators as est
from edgeveil.sources.graphs import BipartiteGraph

NOISE = Noise(3, "xxhash64")


def test_samples_are_distinct_subsets(spark):
    for n1, p, tau in ((6, 3, 100), (12, 3, 100), (60, 3, 500)):
        rows = [tuple(r) for r in sampling.sample_tuples(spark, n1, p, tau, NOISE).collect()]
        assert len(rows) == len(set(rows)) == min(tau, comb(n1, p))
        assert all(0 <= r[0] < r[1] < r[2] < n1 for r in rows)


def test_estimates_over_samples_and_strict_budgets(spark):
    rng = np.random.default_rng(3)
    e = [(u, v) for u in range(9) for v in range(70) if rng.random() < 0.4]
    g = BipartiteGraph(spark.createDataFrame(e, "u long, v long"), 9, 70)
    truth = float(est.exact(g, 3, 2).first()[0])
    assert est.all_centre(g, 3, 2, Budget(1e5), NOISE, tau=84).first()[0] == pytest.approx(truth, abs=0.5)
    assert est.all_centre(g, 3, 2, Budget(1e5), NOISE, tau=40).first()[0] == pytest.approx(truth, rel=0.3)
    b = Budget().strict(9, 3)
    assert b.parts[2] * (1 + 8 + 28) == pytest.approx(Budget().parts[2])
    triples = float(est.exact(g, 2, 3).first()[0])
    for f in (est.single_centre, est.all_centre_dual):
        assert f(g, 2, 3, Budget(1e5), NOISE, cumulant_fix=True).first()[0] == pytest.approx(triples, rel=1e-3)


def test_shape_of_normal_draws(spark):
    z = spark.createDataFrame([(0, float(x)) for x in np.random.default_rng(1).normal(size=20000)], "bucket int, z double")
    s = diagnostics.shape(z).first()
    assert abs(s["mean"]) < 0.05 and abs(s["skew"]) < 0.1 and abs(s["excess"]) < 0.2
    assert all(abs(r["seen"] - r["normal"]) < 0.08 for r in diagnostics.quantiles(z).collect())
