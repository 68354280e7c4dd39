"""Expected sketch distances, their variances, and inverse tables (driver arithmetic)."""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np

POINTS = 4000


def _normal_cdf(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.vectorize(math.erf, otypes=[float])(x / math.sqrt(2)))


@lru_cache(maxsize=4096)
def stripe_moment(k: int, t: float) -> float:
    """Mean of weight**k over differing bits for two points t windows apart.

    The phase of the other point integrates to normal probabilities of the stripes of
    the other colour, which leaves one integral over the query's phase (midpoints)."""
    if t <= 0:
        return 0.0
    x = (np.arange(POINTS) + 0.5) / POINTS
    total = np.zeros(POINTS)
    reach = math.ceil(10 * t / 2) + 2
    for j in range(-reach, reach + 1):
        # the step of length t*normal takes phase x into an odd-numbered stripe away
        total += _normal_cdf((2 * j + 2 - x) / t) - _normal_cdf((2 * j + 1 - x) / t)
    return float((np.minimum(x, 1 - x) ** k * total).mean())


def stripe_sym_closed(t: float, terms: int = 199) -> float:
    """Series for the symmetric mean."""
    odd = np.arange(1, terms + 1, 2)
    return 0.5 - 4 / math.pi**2 * float((np.exp(-((odd * math.pi * t) ** 2) / 2) / odd**2).sum())


def stripe_variance(kind: str, t: float, m: int) -> float:
    f0 = stripe_moment(0, t)
    if kind == "sym":
        return (f0 - f0 * f0) / m
    return (stripe_moment(2, t) - stripe_moment(1, t) ** 2) / m


@lru_cache(maxsize=64)
def lookup_table(kind: str, steps: int = 200, reach: float = 2.0) -> tuple[float, tuple[float, ...]]:
    """(step, distances in windows at 0, step, 2 step, ...): the inverse of the expected
    sketch distance on an even grid, so a look-up needs no search.  It ends at `reach`
    windows, where the expectation is flat."""
    ts = np.linspace(0, reach, 401)
    if kind == "sym":
        values = [stripe_sym_closed(float(t)) if t else 0.0 for t in ts]
    else:
        values = [stripe_moment(1, float(t)) for t in ts]
    values = np.maximum.accumulate(values)
    step = round(float(values[-1]) / steps, 12)
    return step, tuple(round(float(t), 9) for t in np.interp(np.arange(steps + 1) * step, values, ts))


def beta_half(n: int) -> float:
    """Beta(n/2, 1/2)."""
    return math.exp(math.lgamma(n / 2) + math.lgamma(0.5) - math.lgamma((n + 1) / 2))


def cos_scale(n: int) -> float:
    """cosine = 1 - scale * (asymmetric half-space distance)."""
    return 2 * math.pi / beta_half(n)


def angle_mean(theta: float) -> float:
    return theta / math.pi


def _binomial(m: int, p: float) -> np.ndarray:
    k = np.arange(m + 1)
    if p <= 0 or p >= 1:
        out = np.zeros(m + 1)
        out[0 if p <= 0 else m] = 1.0
        return out
    logs = [math.lgamma(m + 1) - math.lgamma(i + 1) - math.lgamma(m - i + 1) for i in k]
    return np.exp(np.array(logs) + k * math.log(p) + (m - k) * math.log(1 - p))


def cos_sym_mean(theta: float, m: int) -> float:
    return float(_binomial(m, theta / math.pi) @ np.cos(math.pi * np.arange(m + 1) / m))


def cos_asym_mean(theta: float, n: int) -> float:
    return beta_half(n) / (2 * math.pi) * (1 - math.cos(theta))


def cos_asym_variance(theta: float, n: int, m: int) -> float:
    return ((theta - 0.5 * math.sin(2 * theta)) / (n * math.pi) - cos_asym_mean(theta, n) ** 2) / m


def cos_moments(theta: float, n: int, m: int) -> dict[str, float]:
    return {
        "angle": angle_mean(theta),
        "sym_cos": cos_sym_mean(theta, m),
        "asym": cos_asym_mean(theta, n),
        "asym_variance": cos_asym_variance(theta, n, m),
    }


def mse_curve(n: int, m: int, grid: list[float]) -> list[tuple[float, float, float, float]]:
    """(cosine, symmetric, asymmetric, flipped) mean squared errors in the cosine."""
    out = []
    for c in grid:
        theta = math.acos(c)
        sym = float(_binomial(m, theta / math.pi) @ (np.cos(math.pi * np.arange(m + 1) / m) - c) ** 2)
        asym = cos_scale(n) ** 2 * cos_asym_variance(theta, n, m)
        flip = cos_scale(n) ** 2 * cos_asym_variance(math.acos(abs(c)), n, m)
        out.append((c, sym, asym, flip))
    return out


def xor_mean(ratio: float, b: int) -> float:
    """Mean share of differing bits for an L1 distance of `ratio` times the total width."""
    return 0.5 * (1 - (1 - 2 * ratio) ** b)


def xor_asym_mean(p: np.ndarray, q: np.ndarray, lo: np.ndarray, hi: np.ndarray, b: int, steps: int = 4000) -> float:
    """Mean asymmetric distance: integral over z of the chance that no threshold lies
    within z of the query and the bits differ."""
    width = float((hi - lo).sum())
    z = (np.arange(steps) + 0.5) / steps * float((hi - lo).max())
    near = (np.minimum(q[:, None] + z, hi[:, None]) - np.maximum(q[:, None] - z, lo[:, None])).clip(0).sum(axis=0) / width
    far = 1 - near
    rho = (np.abs(p - q)[:, None] - z).clip(0).sum(axis=0) / width
    return float((0.5 * (far**b - (far - 2 * rho) ** b)).mean() * (hi - lo).max())


def suggest_window(kth_distance: float, factor: float = 2.0) -> float:
    """A starting window: twice the usual distance of the k-th neighbour."""
    return factor * kth_distance
