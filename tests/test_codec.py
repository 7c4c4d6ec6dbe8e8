import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from bitpyramid.functions import codec as C

bits = st.one_of(st.sets(st.integers(0, 700)), st.builds(lambda a, n, extra: set(range(a, a + n)) | extra, st.integers(0, 300), st.integers(0, 300), st.sets(st.integers(0, 2000), max_size=5)))
FIXED = [set(), {0}, {63}, {64}, set(range(64)), set(range(65)), set(range(1, 64)), set(range(6400)), set(range(0, 6400, 64))]


@settings(max_examples=150, deadline=None)
@given(bits, bits)
def test_operations_equal_sets(a, b):
    x, y = C.encode(sorted(a)), C.encode(sorted(b))
    assert C.positions(x).tolist() == sorted(a) and C.card(x) == len(a)
    assert len(x) == C.size_rule(sorted(a))
    assert C.bit_or(x, y) == C.encode(sorted(a | b)) == C.or_many([x, y])
    assert C.bit_and(x, y) == C.encode(sorted(a & b))
    assert C.bit_xor(x, y) == C.encode(sorted(a ^ b))
    assert C.andnot(x, y) == C.encode(sorted(a - b))
    n = max(a | {0}) + 70
    assert C.complement(x, n) == C.encode(sorted(set(range(n)) - a))


@pytest.mark.parametrize("s", FIXED, ids=range(len(FIXED)))
def test_fixed_bitmaps(s):
    assert set(C.positions(C.encode(sorted(s))).tolist()) == s
    assert len(C.encode(sorted(s))) == C.size_rule(sorted(s))


def test_one_run_takes_four_words_at_most():
    assert all(len(C.encode(range(a, a + n))) <= 32 for a in (0, 1, 63, 64, 100) for n in (1, 64, 65, 1000, 100_000))


def test_many_bitmaps_at_once_equal_one_by_one():
    r = np.random.default_rng(0)
    owner = np.sort(r.integers(0, 20, 3000))
    position = np.concatenate([np.sort(r.choice(500, (owner == o).sum(), replace=False)) for o in np.unique(owner)])
    spans = C.spans_of(owner, position)
    owners, coded, cards = C.coded(spans)
    back = C.decoded(coded, owners)
    assert all((a == b).all() for a, b in zip(spans, back, strict=True)) and C.cards(back, 20)[owners].tolist() == cards.tolist()
    assert all((a == b).all() for a, b in zip(C.spelled(back), (owner, position), strict=True))
    assert coded == [C.encode(position[owner == o]) for o in owners] and cards.tolist() == [(owner == o).sum() for o in owners]


@settings(max_examples=60, deadline=None)
@given(st.lists(bits, min_size=1, max_size=6), st.lists(bits, min_size=1, max_size=6))
def test_many_operations_at_once(plus, less):
    """Unions and differences of several bitmaps, each pair under a number of its own; empty ones among them."""
    a, b = (C.decoded([C.encode(sorted(s)) for s in many]) for many in (plus, less))
    both = C.union(C.concatenated([a, b]))
    want = [sorted((plus[i] if i < len(plus) else set()) | (less[i] if i < len(less) else set())) for i in range(max(len(plus), len(less)))]
    assert C.coded(both)[1] == [C.encode(w) for w in want if w]
    assert C.coded(C.minus(a, b))[1] == [C.encode(w) for i, s in enumerate(plus) if (w := sorted(s - (less[i] if i < len(less) else set())))]


def test_runs_are_not_spelled_out():
    ones = C.encode(range(64)) + b""
    long = C.one(C.Spans(np.array([0, 1 << 30]), np.array([1 << 30, 1]), np.array([C.ONES, 5], np.uint64)))
    assert len(ones) == 8 and len(long) == 16 and C.card(long) == 64 * (1 << 30) + 2
    assert C.card(C.or_many([long, ones])) == C.card(long) and C.card(C.andnot(long, ones)) == C.card(long) - 64


def test_negative_positions_are_errors():
    with pytest.raises(ValueError):
        C.encode([-1])
