import numpy as np
import pytest

from edgeveil.functions.channel import Budget, Channel, tuple_variance
from edgeveil.operators import measures
from edgeveil.sources.graphs import BipartiteGraph


def test_least_loss_counts_pairs_without_common_neighbours_by_degree(spark, monkeypatch):
    """Equal to the sum over all pairs, vertices without edges too, and pairs that share nothing are never rows."""
    rng = np.random.default_rng(5)
    cells = rng.random((9, 30)) < 0.15
    cells[4] = False
    g = BipartiteGraph(spark.createDataFrame([(int(u), int(v)) for u, v in zip(*cells.nonzero())], "u long, v long"), 9, 30)
    budget = Budget()
    ch, e2 = Channel(budget.parts[1]), budget.parts[2]
    monkeypatch.setattr(measures, "common_neighbours", lambda *a, **k: pytest.fail("all pairs"), raising=False)
    for q in (2, 3):
        want = sum(tuple_variance(float((cells[i] & cells[j]).sum()), ch.theta / 2 * (cells[i].sum() + cells[j].sum()) / 4 + ch.gamma**2 / e2**2, q) for i in range(9) for j in range(i))
        assert measures.least_loss(g, q, budget, 2).first()[0] == pytest.approx(want)
