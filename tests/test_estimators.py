import numpy as np
import pytest

from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.operators import estimators as est
from edgeveil.sources.graphs import BipartiteGraph


def graph(spark, edges, n1, n2):
    return BipartiteGraph(spark.createDataFrame(edges, "u long, v long"), n1, n2)


def test_one_edge_takes_the_count_from_one_to_three(spark):
    edges = [(0, 0), (0, 1), (0, 2), (2, 0), (2, 1), (2, 2), (1, 0), (1, 1), (1, 3)]
    for more, n in (([], 1), ([(1, 2)], 3)):
        for side in ("upper", "lower", "auto"):
            assert int(est.exact(graph(spark, edges + more, 3, 4), 2, 3, side).first()[0]) == n


def test_nearly_no_noise_gives_the_truth(spark):
    rng = np.random.default_rng(3)
    g = graph(spark, [(u, v) for u in range(5) for v in range(70) if rng.random() < 0.4], 5, 70)
    noise, budget = Noise(1, "xxhash64"), Budget(1e5)
    for p, q in ((2, 2), (3, 2)):
        truth = float(est.exact(g, p, q).first()[0])
        assert est.noisy_plugin(g, p, q, 30.0, noise).first()[0] == truth
        assert est.one_round_debias(g, p, q, 30.0, noise).first()[0] == pytest.approx(truth)
        for method in (est.single_centre, est.all_centre, est.all_centre_dual):
            assert method(g, p, q, budget, noise).first()[0] == pytest.approx(truth, abs=0.5)


def test_flip_rate_of_both_noise_kinds(spark):
    g = graph(spark, [(0, 0)], 20, 640)
    for kind in ("md5", "xxhash64"):
        n = est.noisy_edges(est.randomize(g, 1.0, Noise(2, kind))).count()
        assert abs(n / 12800 - 0.2689) < 0.02
