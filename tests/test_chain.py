"""Chain inference against enumeration of all labellings."""

import itertools

import numpy as np
import pytest

from neardup.functions.chain import infer, viterbi


@pytest.mark.parametrize("chunk", [2, 3, 64])
def test_against_enumeration(chunk):
    rng = np.random.default_rng(0)
    k, lengths = 3, np.array([1, 0, 5, 2, 7])
    z, t, s, e = rng.normal(size=(lengths.sum(), k)), rng.normal(size=(k, k)), rng.normal(size=k), rng.normal(size=k)
    got, best, at, moves = infer(z, lengths, t, s, e, chunk), viterbi(z, lengths, t, s, e), 0, np.zeros((k, k))
    for q, n in enumerate(lengths):
        if not n:
            continue
        ways = [(s[y[0]] + e[y[-1]] + sum(z[at + i, y[i]] for i in range(n)) + sum(t[a, b] for a, b in zip(y, y[1:])), y) for y in itertools.product(range(k), repeat=int(n))]
        w = np.exp([a for a, _ in ways])
        m = np.zeros((n, k))
        for (_, y), p in zip(ways, w / w.sum()):
            m[np.arange(n), y] += p
            for a, b in zip(y, y[1:]):
                moves[a, b] += p
        assert np.isclose(np.log(w.sum()), got.log_z[q])
        assert np.allclose(m, got.marginals[at : at + n])
        assert tuple(best[at : at + n]) == max(ways)[1]
        at += n
    assert np.allclose(moves, got.transitions)


def test_no_transitions_is_independent():
    rng = np.random.default_rng(1)
    z = rng.normal(size=(6, 2))
    got = infer(z, np.array([4, 2]), np.zeros((2, 2)), np.zeros(2), np.zeros(2))
    p = np.exp(z) / np.exp(z).sum(1, keepdims=True)
    assert np.allclose(got.marginals, p)
