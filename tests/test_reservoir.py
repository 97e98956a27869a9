"""Skips give the same law as a random number for each result."""

import math
from collections import Counter

import pytest

from joinreservoir.operators.estimate import chi_square, critical
from joinreservoir.operators.reservoir import Bernoulli, PerItem, WithoutReplacement, WithReplacement, _ratio

BATCHES = [1, 3, 10, 22, 40]


@pytest.mark.parametrize("make", [WithoutReplacement, WithReplacement, PerItem])
def test_every_result_is_as_likely(make):
    n, m, runs = sum(BATCHES), 4, 6000
    seen, twice = Counter(), 0
    for seed in range(runs):
        r, held = make(m, seed), {}
        for b in BATCHES:
            held.update(r.offer(b))
        assert len(held) == m
        seen.update(held.values())
        twice += len(set(held.values())) < m
    assert chi_square([seen[i] for i in range(n)]) < critical(n - 1)
    rate = 1 - math.prod(1 - i / n for i in range(m))
    assert abs(twice / runs - (rate if make is WithReplacement else 0)) < 4 * math.sqrt(rate / runs) * (make is WithReplacement) + 1e-9


def test_fewer_results_than_slots():
    assert WithoutReplacement(10, 1).offer(3) == {0: 0, 1: 1, 2: 2}
    assert WithReplacement(10, 1).offer(0) == {}


def test_bernoulli_rate():
    kept = sum(len(Bernoulli(0.05, s).offer(2000)) for s in range(100))
    assert abs(kept - 10_000) < 5 * math.sqrt(10_000 * 0.95)


def test_skip_law_far_out():
    """The log-gamma branch has the mean of the product law: seen * m / (m - 1) - seen, about seen / (m - 1)."""
    r = WithoutReplacement(50, 7, seen=10_000)
    got = [r.skip(10_000) for _ in range(20_000)]
    mean = (10_000 - 49) / 49
    assert abs(sum(got) / len(got) - mean) < 5 * mean / math.sqrt(len(got))


def test_ratio_of_factorials():
    n, m = 50_000, 40
    assert math.isclose(_ratio(n, m), math.lgamma(n - m + 1) - math.lgamma(n + 1), rel_tol=1e-9)
