from math import comb

import numpy as np
import pytest

from edgeveil.functions.channel import Budget, Channel, falling_coefficients, last_entry, transition_matrix, tuple_variance, unflipped_histogram


def test_worked_values():
    c = Channel(0.6)
    assert (round(c.flip, 6), round(c.gamma, 6), round(c.theta, 6)) == (0.354344, 2.216369, 2.695923)


def test_transition_rows_sum_to_one_and_invert():
    r = Channel(1.0).flip
    t = np.array(transition_matrix(2, 3, r))
    assert np.allclose(t.sum(axis=1), 1) and t[6, 6] == pytest.approx((1 - r) ** 6)
    assert np.allclose(t @ np.array(transition_matrix(2, 3, -r / (1 - 2 * r))), np.eye(7))


def test_last_entry_is_the_end_of_the_whole_histogram():
    h = [100, 80, 60, 40, 30, 20, 10]
    assert last_entry(h, 2, 3, 1.0) == pytest.approx(unflipped_histogram(h, 2, 3, 1.0)[-1])
    assert sum(unflipped_histogram(h, 2, 3, 1.0)) == pytest.approx(sum(h))


def test_falling_coefficients_and_variance():
    for q in range(1, 6):
        assert all(sum(a * x**i for i, a in enumerate(falling_coefficients(q))) == comb(x, q) for x in range(10))
    assert tuple_variance(5.0, 2.0, 2) == pytest.approx(2.0 * 4.5**2 + 2.0**2 / 2)


def test_bad_budgets():
    for bad in ((0, (0.05, 0.6, 0.35)), (1, (0, 0.6, 0.4)), (1, (0.1, 0.1, 0.1))):
        with pytest.raises(ValueError):
            Budget(*bad)
