"""Kernels against brute force, without Spark."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tempagg.kernels import core
from tempagg.kernels.core import INF

spans = st.lists(st.tuples(st.integers(0, 60), st.one_of(st.integers(0, 30), st.none())).map(lambda x: (x[0], INF if x[1] is None else x[0] + x[1])), max_size=40)


def brute(rows):
    cuts = sorted({0} | {s for s, _ in rows} | {e + 1 for _, e in rows if e < INF})
    return [(a, cuts[i + 1] - 1 if i + 1 < len(cuts) else INF, (sum(s <= a <= e for s, e in rows),)) for i, a in enumerate(cuts)]


@settings(max_examples=150, deadline=None)
@given(spans)
def test_all_kernels_agree(rows):
    want = brute(rows)
    for kind in ("list", "tree"):
        assert core.counted(kind, [(s, e, (1,)) for s, e in rows])[0] == want
    ordered = sorted(rows)
    for k in (0, 1, 3):
        for tight in (False, True):
            got, n = core.counted("ktree", [(s, e, (1,)) for s, e in ordered], k=k, tight=tight and k > 0)
            assert got == want
            assert n.peak <= 2 * (len(want) - 1) + 1


@settings(max_examples=60, deadline=None)
@given(spans, st.integers(1, 5), st.randoms())
def test_k_ordered_input(rows, k, rng):
    rows = sorted(rows)
    for at in range(0, len(rows) - 2 * k + 1, 2 * k):  # swaps k apart leave the order k-ordered
        for t in range(k):
            if rng.random() < 0.5:
                rows[at + t], rows[at + t + k] = rows[at + t + k], rows[at + t]
    assert core.counted("ktree", [(s, e, (1,)) for s, e in rows], k=k)[0] == brute(rows)


def test_understated_k_is_found_out():
    rows = [(i, i, (1,)) for i in range(10, 40)] + [(0, 1, (1,))]
    with pytest.raises(core.OrderViolation):
        core.counted("ktree", rows, k=1)


def test_worked_example_nodes():
    rows = [(18, INF), (8, 20), (7, 12), (18, 21)]
    t = core.Tree()
    for i, (s, e) in enumerate(rows):
        t.add(s, e, (1,))
        if i == 1:
            assert len(list(t.rows())) == 4
    assert list(t.rows()) == brute(rows) and t.n.allocated == 13
    b = core.BucketList()
    for s, e in rows:
        b.add(s, e, (1,))
    assert len(list(b.rows())) == 7 and b.n.allocated == 7


def test_growth_of_visits():
    rng = random.Random(1)
    cost = {}
    for n in (500, 4000):
        rows = [(s, s + rng.randint(0, 999), (1,)) for s in (rng.randint(0, 999_000) for _ in range(n))]
        for kind in ("list", "tree"):
            cost[kind, n] = core.counted(kind, rows)[1].visits
        cost["sorted", n] = core.counted("tree", sorted(rows))[1].visits
    assert cost["tree", 4000] / cost["tree", 500] < 14 < 50 < cost["list", 4000] / cost["list", 500]
    assert cost["sorted", 4000] > 10 * cost["tree", 4000]
