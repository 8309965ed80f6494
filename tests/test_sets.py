"""Attribute sets, tries, transversals and bounds against brute force."""

from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from depmine import attrset
from depmine.bounds import bound, bound_focused, stderr
from depmine.settrie import SetTrie
from depmine.spec import MineSpec, fraction, holds
from depmine.transversal import extended, transversals

families = st.lists(st.integers(0, 255), max_size=7)


def brute_transversals(family, n=8):
    hitting = [m for m in range(1 << n) if all(m & f for f in family)]
    return sorted(m for m in hitting if not any(h != m and h & m == h for h in hitting))


@settings(max_examples=60, deadline=None)
@given(families)
def test_transversals(family):
    assert sorted(transversals(family)) == brute_transversals(family)


@settings(max_examples=40, deadline=None)
@given(families, st.integers(1, 255))
def test_transversals_grow(family, edge):
    assert sorted(extended(transversals(family), edge)) == brute_transversals([*family, edge])


def test_transversals_of_one_pair():
    assert transversals([0b1100]) == [0b0100, 0b1000]
    assert transversals([]) == [0]
    assert transversals([0]) == []


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(0, 1023), max_size=30), st.integers(0, 1023))
def test_trie(masks, query):
    t = SetTrie()
    for m in masks:
        t.insert(m, m)
    assert len(t) == len(masks)
    assert sorted(m for m, _ in t.subsets_of(query)) == sorted(m for m in masks if m & query == m)
    assert sorted(m for m, _ in t.supersets_of(query)) == sorted(m for m in masks if m & query == query)
    for m in list(masks)[::2]:
        t.remove(m)
    assert t.keys() == sorted(set(masks) - set(list(masks)[::2]))


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 255), max_size=20))
def test_antichains(masks):
    low, high = SetTrie(), SetTrie()
    for m in masks:
        low.insert_minimal(m)
        high.insert_maximal(m)
    assert low.keys() == sorted(attrset.minimal(masks))
    assert high.keys() == sorted(m for m in set(masks) if not any(o != m and o & m == m for o in masks))


def test_bits():
    assert list(attrset.bits(0b10110)) == [1, 2, 4]
    assert attrset.of([0, 3]) == 9
    assert attrset.names(5, ["a", "b", "c"]) == ["a", "c"]


def test_bound_values():
    assert bound(1000, 0.01, 0.006) == pytest.approx(0.96354, abs=1e-5)
    assert bound_focused(1000, 0.01, 0.001, 0.1) == pytest.approx(0.7318, abs=1e-3)
    assert bound(10, 0.0, 0.0) == 1.0
    assert stderr(0.01, 1000) == pytest.approx(0.00314643, rel=1e-4)
    assert stderr(0.01, 1000, 0.1) < stderr(0.01, 1000)


def test_thresholds_are_exact():
    total = 60000 * 59999
    assert not holds(36_003_644, total, fraction("0.01"))
    assert holds(total // 100, total, fraction(0.01))
    assert holds(0, 0, fraction(0))
    with pytest.raises(ValueError):
        MineSpec.of("2")
    with pytest.raises(ValueError):
        MineSpec.of("0.1", kinds={"x"})


def test_levels_join_like_brute_force():
    from depmine.baselines.levelwise import _next_level

    active = {attrset.of(c) for c in combinations(range(5), 2)} - {0b11}
    want = {attrset.of(c) for c in combinations(range(5), 3) if not {0, 1} <= set(c)}
    assert _next_level(active) == want
