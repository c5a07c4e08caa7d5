import itertools

import numpy as np
import pytest

from latticegraph.plans.workloads import demo_runs
from latticegraph.tuning import choose


def test_noise_free_surface_is_recovered():
    data = np.array(demo_runs())
    s = choose.Surface().fit(data[:, :3], data[:, 3])
    assert s.r2 > 1 - 1e-6 and len(s.coefficients) == 27


def test_minimum_matches_the_lattice():
    data = np.array(demo_runs())
    s = choose.Surface().fit(data[:, :3], data[:, 3])
    best, trace = choose.minimise(s)
    assert all(b <= a + 1e-9 for a, b in zip(trace, trace[1:], strict=False))
    grid = np.array(list(itertools.product(range(1, 17), range(1, 10), range(1, 10))))
    assert s.predict([best])[0] <= s.predict(grid).min() + 0.02 * np.ptp(s.predict(grid))


def test_estimate_needs_more_cuts_with_less_memory():
    big = choose.estimate_cuts(41_700_000, 1_500_000_000, 100, 16 << 30, 4)
    small = choose.estimate_cuts(41_700_000, 1_500_000_000, 100, 2 << 30, 2)
    assert small.product > big.product
    assert choose.estimate_cuts(10, 100, 1, 1, 1, history=[("rank", 120, choose.Cuts(2, 3, 4))]) == choose.Cuts(2, 3, 4)


def test_cuts_are_checked():
    with pytest.raises(ValueError):
        choose.Cuts(0, 1, 1)
    assert choose.Cuts(4, 3, 0).product == 12


def test_flat_interval():
    assert choose.flat_interval([(1, 9.0), (2, 5.0), (4, 4.8), (8, 5.0), (16, 9.0)], 0.1) == (2, 8)


def test_sweep_holds_the_other_counts():
    rows = choose.sweep(lambda c: float(c.product), "q", (1, 7))
    assert rows == [(5, 1, 5, 25.0), (5, 7, 5, 175.0)]
