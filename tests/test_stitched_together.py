"""Requests on one path are answered together as each would be alone."""

from __future__ import annotations

import numpy as np

from ecoroute.operators import lines


def test_many_vehicles_on_the_same_windows():
    rng = np.random.default_rng(5)
    regime = lambda n: lines.Regime(rng.normal(size=n), rng.normal(size=n), 5, 0.1, 0.2)
    windows = [(0, [regime(4) for _ in range(3)]), (2, [regime(4) for _ in range(2)]), (3, [regime(5)])]
    costs = rng.normal(size=(40, 2))
    at, vf = lines.locate_many(costs, windows[0][1])
    assert len(set(at.tolist())) == 3
    got = lines.fold_many(windows, at, vf)
    for i, c in enumerate(costs):
        first = lines.locate(c, windows[0][1])
        assert first[0] == at[i] and np.isclose(first[1], vf[i])
        assert np.allclose(got[i], lines.union_cost(lines.fold(windows, first)))


def test_flat_lines_locate():
    flat = [lines.Regime(np.array([1.0, 2.0]), np.zeros(2)), lines.Regime(np.array([5.0, 5.0]), np.array([1.0, 1.0]))]
    at, vf = lines.locate_many(np.array([[1.0, 2.0], [9.0, 9.0]]), flat)
    assert at.tolist() == [0, 1] and vf.tolist() == [0.0, 4.0]
