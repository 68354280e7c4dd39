import math

import numpy as np
import pytest

from sketchsim.families import StripeFamily, XorThresholdFamily
from sketchsim.functions import theory

GOLDEN = {  # fixed values: t, f0, f1, f2
    0.05: (0.039894, 0.001250, 0.000066), 0.1: (0.079788, 0.005000, 0.000532), 0.25: (0.199464, 0.030529, 0.007590), 0.5: (0.381975, 0.087432, 0.028015),
    0.75: (0.474752, 0.116963, 0.038746), 1: (0.497085, 0.124072, 0.041330), 1.5: (0.499994, 0.124998, 0.041666), 2: (0.5, 0.125, 0.041667),
}
CURVE = {  # fixed values: cosine, symmetric and asymmetric error for n=128, m=256
    0.99: (0.000038, 0.000014), 0.9: (0.000926, 0.000418), 0.75: (0.003009, 0.001520), 0.5: (0.006399, 0.003803), 0.25: (0.008729, 0.006177),
    0.1: (0.009414, 0.007506), 0.0: (0.009546, 0.008318), -0.25: (0.008729, 0.009971), -0.5: (0.006399, 0.010879), -0.9: (0.000926, 0.009889),
}


@pytest.mark.parametrize("t", GOLDEN)
def test_stripe_moments(t):
    for k in range(3):
        assert theory.stripe_moment(k, t) == pytest.approx(GOLDEN[t][k], abs=2e-6)
    assert theory.stripe_sym_closed(t) == pytest.approx(GOLDEN[t][0], abs=1e-6)


def test_error_curve():
    for c, sym, asym, flip in theory.mse_curve(128, 256, list(CURVE)):
        assert (sym, asym) == pytest.approx(CURVE[c], abs=1e-6)
        assert flip == pytest.approx(CURVE.get(abs(c), (0, 0))[1], abs=1e-6)


def test_stripe_means_are_met():
    fam = StripeFamily(8, 4096, "mean", window=1.0)
    p, q = np.zeros(8), np.full(8, 0.4 / math.sqrt(8))
    x = fam.numpy_bits(np.array([p, q]))
    differ = x[0] != x[1]
    f0, f1 = theory.stripe_moment(0, 0.4), theory.stripe_moment(1, 0.4)
    assert abs(differ.mean() - f0) < 4 * math.sqrt(theory.stripe_variance("sym", 0.4, 4096))
    w = fam.numpy_weights(np.array([q]))[0]
    assert abs((w * differ).mean() - f1) < 4 * math.sqrt(theory.stripe_variance("asym", 0.4, 4096))


@pytest.mark.parametrize("b", [1, 2, 3])
def test_xor_means_are_met(b):
    lo, hi = np.zeros(3), np.array([1.0, 2.0, 0.5])
    fam = XorThresholdFamily(tuple(lo), tuple(hi), 8192, b, "mean")
    p, q = np.array([0.2, 0.4, 0.1]), np.array([0.5, 1.1, 0.3])
    x = fam.numpy_bits(np.array([p, q]))
    differ = x[0] != x[1]
    assert differ.mean() == pytest.approx(theory.xor_mean(np.abs(p - q).sum() / hi.sum(), b), abs=0.025)
    asym = (fam.numpy_weights(np.array([q]))[0] * differ).mean()
    expected = theory.xor_asym_mean(p, q, lo, hi, b)
    assert asym == pytest.approx(expected, abs=0.1 * expected + 0.004)
    if b == 1:
        assert expected == pytest.approx(((p - q) ** 2).sum() / (2 * hi.sum()), rel=1e-3)


def test_lookup_inverts():
    for kind, k in (("sym", 0), ("asym", 1)):
        step, table = theory.lookup_table(kind)
        for t in (0.2, 0.5, 0.9):
            e = theory.stripe_moment(k, t)
            assert np.interp(e, np.arange(len(table)) * step, table) == pytest.approx(t, abs=0.02)
