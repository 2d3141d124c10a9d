from collections import Counter
from fractions import Fraction
from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from basketflow.functions import thresholds as th
from basketflow.operators.elimination import EliminationMiner, eliminate_items


def mined(rows, theta, eps=1, flush=True, **how):
    m = EliminationMiner(th.Limits.of(theta, eps), **how)
    for t in rows:
        m.add(sorted(set(t)))
        assert pair_rate_unbounded(how) or m.c <= m.limits.most_eliminations(m.n)
    if flush:
        m.flush()
    return m


def pair_rate_unbounded(how):
    return how.get("pair_rate") == "mean"


def supports(rows):
    out = Counter()
    for t in rows:
        for k in range(1, len(set(t)) + 1):
            out.update(combinations(sorted(set(t)), k))
    return out


def test_fractions_not_doubles():
    assert th.Limits.of("0.1", "0.1").per_elimination == 100
    assert th.min_count("0.07", 100) == 8 and th.min_count("0.07", 100, "ge") == 7
    for bad in ("0", "1", "-0.1", "1.5"):
        with pytest.raises(ValueError):
            th.support_level(bad)
    for bad in ("0", "1.1"):
        with pytest.raises(ValueError):
            th.relative_error(bad)


def test_recency_weighted_rate_keeps_what_the_mean_loses():
    rows = ["ab", "cd", "abef"]
    weighted = mined(rows, "0.5")
    assert weighted.c == 1 and ("a", "b") in weighted.answer()
    plain = mined(rows, "0.5", pair_rate="mean")
    assert plain.c == 2 and ("a", "b") not in plain.answer()
    assert mined(["ab", "cd", "abe"], "0.5", pair_rate="mean").c == 1


def test_equality_of_the_elimination_bound():
    m = mined(["ab", "cd"], "0.5")
    assert m.c == 1 and m.limits.most_eliminations(2) == 1


def test_the_flush_finds_deep_sets_of_the_tail():
    rows = ["abc"] * 3
    assert ("a", "b", "c") in mined(rows, "0.01", "0.5").answer()
    assert ("a", "b", "c") not in mined(rows, "0.01", "0.5", flush=False).answer()


def test_length_violation_and_unbounded_superset():
    with pytest.raises(ValueError):
        mined(["abc", "ab"], "0.5", txn_len=3)
    held, _ = eliminate_items("aaab", 3)
    assert "b" in held  # seen once, still held: why a bound is needed


baskets = st.lists(st.sets(st.sampled_from("abcdefghij"), max_size=6), min_size=1, max_size=80)


@settings(max_examples=200, deadline=None)
@given(baskets, st.sampled_from(["0.1", "0.2", "0.34"]), st.sampled_from(["0.3", "0.5", "1"]))
def test_guarantees_on_any_stream(rows, theta, eps):
    m = mined(rows, theta, eps)
    true, told, n = supports(rows), m.answer(), len(rows)
    level = Fraction(theta) * n
    for s, v in true.items():
        if v > level:
            assert s in told, (s, v)
    for s, v in told.items():
        assert true[s] > (1 - Fraction(eps)) * level
        assert v <= true[s] <= v + (0 if len(s) == 1 else m.c)
    assert m.c <= m.limits.most_eliminations(n)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.permutations("abcdefgh").map(lambda p: p[:4]), min_size=1, max_size=120), st.sampled_from(["0.2", "0.1"]), st.sampled_from(["0.5", "1"]))
def test_fixed_length_bounds(rows, theta, eps):
    m = mined(rows, theta, eps, txn_len=4)
    assert m.peak_pairs <= (m.limits.per_elimination + 1) * 6
    same = mined(rows, theta, eps)  # equal lengths: the weighted rate is the constant
    assert same.answer() == m.answer() and same.c == m.c


@settings(max_examples=200, deadline=None)
@given(st.lists(st.sampled_from("abcdef"), max_size=200), st.integers(2, 6))
def test_item_elimination(stream, limit):
    held, c = eliminate_items(stream, limit)
    true = Counter(stream)
    assert c * limit <= len(stream) and len(held) < limit
    for x, v in true.items():
        assert v - c <= held.get(x, 0) <= v
