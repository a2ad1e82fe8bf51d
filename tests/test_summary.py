"""Summaries against brute force, and the worked stream of the fixtures."""

import random
from collections import Counter
from fractions import Fraction

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from paircorr.functions.summary import SCHEMES, SpaceSaving, merge
from paircorr.functions.thresholds import Thresholds, passes_int, ratio, size_for


def fed(items, m, cls=SpaceSaving):
    s = cls(m)
    for i in items:
        s.add(i)
    return s


def test_worked_stream_of_two_counters():
    s = fed([1, 1, 2], 2)
    assert s.counters() == [(1, 2, 0), (2, 1, 0)]
    s.add(3)
    assert s.counters() == [(1, 2, 0), (3, 2, 1)]
    assert s.minimum == 2


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 12), max_size=120), st.integers(1, 8))
def test_space_saving_promises(items, m):
    s, true = fed(items, m), Counter(items)
    got = s.counters()
    assert sum(c for _, c, _ in got) == len(items) == s.total
    for i, c, e in got:
        assert true[i] <= c <= true[i] + e and e <= min(x[1] for x in got)
    if len(got) == m:
        assert s.minimum * m <= len(items)
        assert all(n <= s.minimum for i, n in true.items() if i not in s.cnt)
    if len(true) <= m:
        assert {i: c for i, c, _ in got} == dict(true)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 9), st.integers(1, 5)), max_size=60), st.integers(1, 6))
def test_weighted_entries_keep_the_bounds(pairs, m):
    s, true = SpaceSaving(m), Counter()
    for i, w in pairs:
        s.add(i, w)
        true[i] += w
    assert sum(s.cnt.values()) == sum(true.values())
    assert all(true[i] <= c <= true[i] + s.err[i] for i, c in s.cnt.items())


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(0, 9), max_size=80), st.lists(st.integers(0, 9), max_size=80), st.integers(2, 6))
def test_merge_bounds(a, b, m):
    true = Counter(a) + Counter(b)
    out = merge([fed(a, m), fed(b, m)], m)
    assert out.total == len(a) + len(b)
    for i, c, e in out.counters():
        assert c - e <= true[i] <= c


@pytest.mark.parametrize("scheme", sorted(SCHEMES))
def test_schemes_bound_from_above(scheme):
    r = random.Random(3)
    items = [min(int(r.expovariate(0.4)), 30) for _ in range(2000)]
    true = Counter(items)
    s = fed(items, 50, SCHEMES[scheme])
    got = {i: (c, e) for i, c, e in s.counters()}
    assert all(true[i] <= c for i, (c, _) in got.items())
    assert {i for i, n in true.items() if n > 0.05 * len(items)} <= set(got)


def test_frequent_stops_at_the_bar():
    s = fed([1] * 6 + [2] * 3 + [3], 5)
    assert [f[0] for f in s.frequent(Fraction(1, 5))] == [1, 2]


@settings(max_examples=300, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 10**6), st.sampled_from(["0.07", "0.1", "0.3", "0.5", "1"]))
def test_integer_test_is_the_definition(f, total, t):
    q = ratio(t)
    ceil = -(-q.numerator * total // q.denominator)
    assert passes_int(f, total, q) == (f > ceil)
    assert passes_int(f, total, q, "inclusive") == (f >= q * total)


def test_settings():
    t = Thresholds()
    assert (t.m, t.n, t.reduced) == (100, 100, Fraction(1, 20))
    assert size_for("0.07") == 15
    with pytest.raises(ValueError):
        Thresholds(phi_r="0.2")
    with pytest.raises(TypeError):
        ratio(0.1)
