import random
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from foldtrace.functions import sequitur as sq


def broken(rules, runs=True):
    """Pairs of neighbours that come twice without overlap, equal neighbours, rules used once."""
    seen, out, uses = {}, [], Counter()
    for r, body in enumerate(rules):
        for k in range(len(body) - 1):
            pair = (body[k], body[k + 1])
            if pair in seen and seen[pair] != (r, k - 1):
                out.append(("pair", pair))
            seen.setdefault(pair, (r, k))
            if runs and body[k][0] == body[k + 1][0]:
                out.append(("run", body))
        for s, n in body:
            if s < 0:
                uses[-s] += 2 if n > 1 else 1
    return out + [("rule", r) for r in range(1, len(rules)) if uses[r] < 2]


def test_hand_examples():
    assert sq.fold([0] * 4) == [[(0, 4)]]
    assert sq.fold([0, 1, 0, 1]) == [[(-1, 2)], [(0, 1), (1, 1)]]
    assert sq.fold([0, 0, 0, 1] * 7) == [[(-1, 7)], [(0, 3), (1, 1)]]
    assert sq.fold([0] * 10**6) == [[(0, 10**6)]]
    assert sq.fold([]) == [[]]
    assert sq.fold([5]) == [[(5, 1)]]


def test_doubling():
    for k in range(8):
        rules = sq.doubling(k)
        assert len(rules) == k + 1
        assert list(sq.expand(rules)) == [0] * 2**k
    plain = sq.fold([0] * 256, runs=False)
    assert len(plain) <= 9 and not broken(plain, False)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 4), max_size=200), st.booleans())
def test_roundtrip_and_properties(seq, runs):
    rules = sq.fold(seq, runs)
    assert list(sq.expand(rules)) == seq
    assert broken(rules, runs) == []
    assert sq.unpack(sq.pack(rules)) == rules
    assert sq.lengths(rules)[0] == len(seq)
    assert sq.weights(rules) == dict(Counter(seq))
    assert [t for t, _ in sq.paths(rules)] == seq


@pytest.mark.parametrize("runs", [True, False])
def test_windows_of_nested_loops(runs):
    rng = random.Random(5)
    inner = [1, 2, 2, 3]
    seq = (inner * 9 + [4] * 5) * 6 + [7] + inner * 3
    rules = sq.fold(seq, runs)
    for _ in range(100):
        lo, hi = sorted((rng.randrange(len(seq) + 1), rng.randrange(len(seq) + 1)))
        assert sq.window(rules, lo, hi) == seq[lo:hi]


def test_all_different_and_long_loops():
    seq = list(range(3000))
    assert list(sq.expand(sq.fold(seq))) == seq
    body = [1, 2, 3] * 400 + [4]
    assert len(sq.pack(sq.fold(body * 500))) < 40


def test_a_changed_exponent_is_seen():
    rules = sq.fold([0, 0, 0, 1] * 7)
    rules[1][0] = (0, 4)
    assert list(sq.expand(rules)) != [0, 0, 0, 1] * 7
