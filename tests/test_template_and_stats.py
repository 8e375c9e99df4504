import math

import numpy as np
import pytest

from patterncube.functions import stats
from patterncube.query import Requirement
from patterncube.template import PatternTemplate

P = PatternTemplate.of


def test_parsing_and_renaming():
    assert P("XYYX") == P("X", "Y", "Y", "X") == P("(X,Y,Y,X)")
    assert P("XY").canonical() == P("ZU").canonical()
    assert P("XX").canonical() != P("XY").canonical()
    assert P("XYZX").columns == ["x", "y", "z"]
    assert P("XYZX").cell_bound(100) == 1_000_000


def test_admits_worked_rows():
    s28 = ["Clarendon", "Pentagon", "Pentagon", "Clarendon"]
    assert P("XYYX").admits(s28)
    assert not P("XYYX").admits(["Pentagon", "Wheaton"])
    assert P("XYYX").admits(["a"] * 4)
    assert not PatternTemplate.of("XYYX", distinct_bindings=True).admits(["a"] * 4)
    assert not P("XYX").restrict(X=["b"]).admits(["a", "b", "a"])


def test_split_and_derivation():
    left, right, shift = P("XYYX").split()
    assert (str(left), str(right), shift) == ("XYY", "YX", 2)
    assert [(str(t), s) for t, s in P("XYZX").bigram_plan()] == [("XY", 0), ("YZ", 1), ("ZX", 2)]
    assert P("XX").derive_from(P("XY")) == [("x", "y")]
    assert P("XY").derive_from(P("XX")) is None
    assert P("YX").derive_from(P("XY")) == []


def test_beta_against_binomial_sums():
    for n, x in ((20, 0.3), (50, 0.05), (7, 0.9)):
        mass = [math.comb(n, k) * x**k * (1 - x) ** (n - k) for k in range(n + 1)]
        for k in range(n + 1):
            assert float(stats.lower_tail(k, n, x)) == pytest.approx(sum(mass[: k + 1]), abs=1e-12)
            assert float(stats.upper_tail(k, n, x)) == pytest.approx(sum(mass[k:]), abs=1e-12)


def test_beta_symmetry_and_limits():
    assert stats.beta_reg(0.3, 2.5, 4.5) == pytest.approx(1 - stats.beta_reg(0.7, 4.5, 2.5), abs=1e-13)
    assert stats.beta_reg(0.0, 2, 3) == 0 and stats.beta_reg(1.0, 2, 3) == 1
    assert stats.beta_reg(0.5, 3, 1e-9) == pytest.approx(0, abs=1e-6)


def test_default_cutoffs():
    got = [(c.prune, c.accept) for size in (1_000, 5_000, 10_000, 50_000, 100_000, 200_000, 400_000) for c in [stats.cutoffs(10_000, 0.95, size / 2e6)]]
    assert got == [(1, 10), (16, 34), (38, 63), (224, 277), (463, 537), (950, 1051), (1933, 2067)]


def test_hits_needed_for_accuracy():
    got = [stats.least_accurate_hits(size / 2e6, 0.1, 0.95) for size in (1_000, 100_000, 400_000)]
    assert got == [385, 366, 308]


def test_cutoffs_of_settings():
    assert stats.cutoffs(50, 0.95, 0.5) == stats.Cutoffs(18, 32)
    assert not stats.cutoffs(8, 0.95, 0.25).zero_hit_safe
    assert stats.cutoffs(1, 0.95, 0.5).accept == 2


def test_estimator_is_unbiased_and_sharpens():
    rng = np.random.default_rng(5)
    d, runs = 400, 4000
    u = np.sort(rng.random((runs, d)), axis=1)
    means, spread = {}, {}
    for r in (5, 20, 100):
        e = stats.kmv_estimate(np.full(runs, r), u[:, r - 1])
        means[r], spread[r] = e.mean(), e.std()
        assert means[r] == pytest.approx(d, rel=5 * spread[r] / d / math.sqrt(runs))
    assert spread[5] > spread[20] > spread[100]


def test_accuracy_probability_matches_simulation():
    rng = np.random.default_rng(6)
    d, r, eps = 500, 100, 0.2
    u = np.sort(rng.random((6000, d)), axis=1)[:, r - 1]
    seen = (np.abs((r - 1) / u - d) <= eps * d).mean()
    assert float(stats.accuracy_prob(r, d, eps)) == pytest.approx(seen, abs=0.02)
    assert float(stats.accuracy_prob(1, 1, 0.1)) == 0


def test_requirement_guards():
    assert Requirement.from_selectivity(0.005, 2_000_000).sigma == 10_000
    assert Requirement(7.2).count_sigma == 8
    for bad in ({"sigma": 0}, {"sigma": 5, "theta": 0.5}, {"sigma": 5, "epsilon": 1.0}):
        with pytest.raises(ValueError):
            Requirement(**bad)


def test_required_rate_grows_as_sigma_falls():
    rates = [stats.required_rate(s, 0.95, 0.1, 0.95) for s in (10_000, 2_000)]
    assert 0.03 < rates[0] < 0.05 < rates[1]
