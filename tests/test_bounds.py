"""Thresholds and windows: worked values and properties under random drift of idfs."""

import math
import random

import pytest

from strsim.functions import bounds as b

CASES = [(b.tau_tight, (0.9, 1.1), 0.860084), (b.tau_loose, (0.9, 1.1), 0.614712), (b.tau_tight, (0.5, 1.05), 0.451364), (b.tau_tight, (0.7, 1.03), 0.674600)]
CASES += [(b.tau_adaptive, a, x) for a, x in (((0.9, 1.02, 1.1), 0.878650), ((0.9, 1, 1.1), 0.882565), ((0.7, 1.01, 1.05), 0.678756), ((0.5, 1, 1.05), 0.481823), ((0.5, 1.03, 1.05), 0.465374))]


@pytest.mark.parametrize("f,args,want", CASES)
def test_worked_values(f, args, want):
    assert f(*args) == pytest.approx(want, abs=1e-6)


def length(ts, idf):
    return math.sqrt(sum(idf[t] ** 2 for t in ts))


def score(q, s, idf):
    return sum(idf[t] ** 2 for t in q & s) / (length(q, idf) * length(s, idf))


def drawn(rng):
    u = range(12)
    q = {t for t in u if rng.random() < 0.5} or {0}
    s = {t for t in q if rng.random() < 0.8} | {t for t in u if rng.random() < 0.2} or {1}
    return q, s, {t: rng.uniform(0.5, 12) for t in u}


def test_scores():
    idf = {1: 10.0, 2: 8.0, 3: 2.0}
    q = {1, 2, 3}
    assert length(q, idf) == pytest.approx(12.9615, abs=1e-4)
    assert 100 / (3 * 1) == pytest.approx(33.333, abs=1e-3) and 168 / 9 == pytest.approx(18.667, abs=1e-3)
    assert score(q, q, idf) == pytest.approx(1) and score(q, {1}, idf) == pytest.approx(0.7715, abs=1e-4)
    assert 10 / 0.5 == 20 and not 20 <= b.length_window(0.649, length(q, idf))[1]


def test_length_window_holds_all_answers():
    rng = random.Random(1)
    for _ in range(5000):
        q, s, idf = drawn(rng)
        x = score(q, s, idf)
        assert 0 <= x <= 1 + 1e-12 and x == pytest.approx(score(s, q, idf))
        if x > 0:
            low, high = b.length_window(min(x, 1.0), length(q, idf))
            assert low <= length(s, idf) <= high
            l1 = [sum(idf[t] for t in v) for v in (q, s)]
            y = sum(idf[t] for t in q & s) / math.sqrt(l1[0] * l1[1])
            low, high = b.length_window(min(y, 1.0), l1[0], "l1")
            assert low <= l1[1] <= high


def test_reduced_thresholds_lose_nothing():
    rng = random.Random(2)
    for _ in range(20000):
        q, s, idf = drawn(rng)
        rho = rng.uniform(1, 1.3)
        lam = rng.uniform(1, rho)
        stale = {t: x * (lam if t in q else rho) ** rng.choice([-1, -1, 1, 1, rng.uniform(-1, 1)]) for t, x in idf.items()}
        x, y = score(q, s, idf), score(q, s, stale)
        if not 0 < x <= 1:
            continue
        assert y >= b.tau_adaptive(x, lam, rho) - 1e-9
        assert b.tau_adaptive(x, lam, rho) >= b.tau_tight(x, rho) - 1e-12 >= b.tau_loose(x, rho) - 2e-12
        if y < 1:
            assert x >= 1 / (1 + rho**4 * (1 - y) / y) - 1e-9  # what tau_certain inverts


def test_certain_answers():
    for tau in (0.3, 0.7, 0.9):
        for rho in (1.01, 1.1):
            c = b.tau_certain(tau, rho)
            assert b.tau_tight(c, rho) == pytest.approx(tau)
    assert b.tau_tight(1.0, 1.2) == 1.0 == b.tau_adaptive(1.0, 1.1, 1.2)


def test_bands():
    low, high = b.n_band(36249, 7073, 1.05)
    assert (low, high) == (pytest.approx(32667, abs=1), pytest.approx(40358, abs=1))
    for n in (low, high):
        a, c = math.log2(1 + n / 7073), math.log2(1 + 36249 / 7073)
        assert max(a / c, c / a) == pytest.approx(1.05)
    for df, want in ((1, (0.5, 2.0)), (100, (60, 162)), (100_000, (84518, 117495))):
        got = b.df_band(math.log2(1 + 2460433 / df), 2460433, 1.05)
        assert got == (pytest.approx(want[0], rel=0.05), pytest.approx(want[1], rel=0.05))


@pytest.mark.parametrize("bad", [(0.0, 1.1), (1.2, 1.1), (0.5, 0.9)])
def test_refused(bad):
    with pytest.raises(ValueError):
        b.tau_tight(*bad)
