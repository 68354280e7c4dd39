"""Seeded families of two-part splits of a vector space.

Every random number is a function of (seed, bit, place) through md5, so a family is
the same on every cluster and in any engine, and a family of fewer bits is a prefix of
a larger one.
"""

from __future__ import annotations

import hashlib
import json
import math
from dataclasses import dataclass, field, replace
from functools import cached_property
from typing import Protocol

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import expr


def uniform(key: str, i: int, j: int) -> float:
    """Uniform in (0, 1): thirteen hex digits of an md5."""
    return (int(hashlib.md5(f"{key}|{i}|{j}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52


def uniform_col(key: str, i: Column, j: Column) -> Column:
    text = F.concat_ws("|", F.lit(key), i.cast("string"), j.cast("string"))
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(2.0**52)


def gaussian(key: str, i: int, j: int) -> float:
    return round(math.sqrt(-2 * math.log(uniform(key + "a", i, j))) * math.cos(2 * math.pi * uniform(key + "b", i, j)), 9)


def gaussian_col(key: str, i: Column, j: Column) -> Column:
    return F.round(F.sqrt(-2 * F.log(uniform_col(key + "a", i, j))) * F.cos(2 * F.pi() * uniform_col(key + "b", i, j)), 9)


def gaussian_matrix(key: str, m: int, n: int) -> np.ndarray:
    return np.array([[gaussian(key, i, j) for j in range(n)] for i in range(m)]).reshape(m, n)


class SketchFamily(Protocol):
    """What search and measures need of a family: bits of a vector, and the query's
    distance to the far side of each split (zero on a boundary)."""

    m: int

    def bits(self, vec: Column) -> Column: ...
    def weights(self, vec: Column) -> Column: ...
    def numpy_bits(self, x: np.ndarray) -> np.ndarray: ...
    def numpy_weights(self, x: np.ndarray) -> np.ndarray: ...
    def size_bytes(self, for_l2: bool = False) -> int: ...


def _check_bits(m: int) -> None:
    if m <= 0 or m % 8:
        raise ValueError("the number of bits is a positive multiple of 8")


def _array(values) -> Column:
    return expr.table([float(v) for v in values])


@dataclass(frozen=True)
class _Linear:
    n: int
    m: int
    seed: str

    def prefix(self, m: int):
        """The family of the first m bits."""
        if m > self.m:
            raise ValueError("a prefix is no longer than its family")
        return replace(self, m=m)

    def _dots(self, vec: Column) -> Column:
        """All m projections: one pass over the rows of the matrix, in index order."""
        rows = expr.table(self.matrix().tolist())
        return F.transform(rows, lambda a: expr.dot(a, vec))


def _grid(family: _Linear, spark: SparkSession, dims: DataFrame | None) -> DataFrame:
    dims = spark.range(family.n).withColumnRenamed("id", "dim") if dims is None else dims
    return spark.range(family.m).withColumnRenamed("id", "bit").crossJoin(dims)


@dataclass(frozen=True)
class StripeFamily(_Linear):
    """L2: random direction, random phase, stripes of equal width, alternating bit."""

    window: float = 1.0

    def __post_init__(self) -> None:
        _check_bits(self.m)
        if not self.window > 0:
            raise ValueError("the window is positive")

    @cached_property
    def _data(self) -> tuple[np.ndarray, np.ndarray]:
        phase = np.array([round(self.window * uniform(self.seed + "-phase", i, 0), 9) for i in range(self.m)])
        return gaussian_matrix(self.seed, self.m, self.n), phase

    def matrix(self) -> np.ndarray:
        return self._data[0]

    def phases(self) -> np.ndarray:
        return self._data[1]

    def rows(self, spark: SparkSession, dims: DataFrame | None = None) -> DataFrame:
        """(bit, dim, value, offset), drawn by the cluster; with `dims` (dim), for those
        dimensions only."""
        grid = _grid(self, spark, dims)
        phase = F.round(F.lit(self.window) * uniform_col(self.seed + "-phase", F.col("bit"), F.lit(0)), 9)
        return grid.select("bit", "dim", gaussian_col(self.seed, F.col("bit"), F.col("dim")).alias("value"), phase.alias("offset"))

    def coords(self, vec: Column) -> Column:
        w = F.lit(float(self.window))
        return F.zip_with(self._dots(vec), _array(self.phases()), lambda d, b: (d + b) / w)

    def bits(self, vec: Column) -> Column:
        return F.transform(self.coords(vec), lambda g: F.pmod(F.floor(g), F.lit(2)).cast("int"))

    def weights(self, vec: Column) -> Column:
        return F.transform(self.coords(vec), lambda g: F.least(F.ceil(g) - g, g - F.floor(g)).cast("double"))

    def _numpy_coords(self, x: np.ndarray) -> np.ndarray:
        return (x @ self.matrix().T + self.phases()) / self.window

    def numpy_bits(self, x: np.ndarray) -> np.ndarray:
        return (np.floor(self._numpy_coords(x)) % 2).astype(np.uint8)

    def numpy_weights(self, x: np.ndarray) -> np.ndarray:
        g = self._numpy_coords(x)
        return np.minimum(np.ceil(g) - g, g - np.floor(g))

    def size_bytes(self, for_l2: bool = False) -> int:
        return -(-self.m // 8)


@dataclass(frozen=True)
class HalfspaceFamily(_Linear):
    """Cosine: the side of a random hyperplane through the origin (a tie counts as 1)."""

    def __post_init__(self) -> None:
        _check_bits(self.m)

    @cached_property
    def _data(self) -> np.ndarray:
        g = gaussian_matrix(self.seed, self.m, self.n)
        return g / np.sqrt((g * g).sum(axis=1, keepdims=True))

    def matrix(self) -> np.ndarray:
        return self._data

    def rows(self, spark: SparkSession, dims: DataFrame | None = None) -> DataFrame:
        """(bit, dim, value) on the unit sphere, rounded to nine places; with `dims`
        (dim), for those dimensions only."""
        grid = _grid(self, spark, dims)
        drawn = grid.select("bit", "dim", gaussian_col(self.seed, F.col("bit"), F.col("dim")).alias("g"))
        size = drawn.groupBy("bit").agg(F.sqrt(F.sum(F.col("g") * F.col("g"))).alias("size"))
        return drawn.join(F.broadcast(size), "bit").select("bit", "dim", F.round(F.col("g") / F.col("size"), 9).alias("value"))

    def bits(self, vec: Column) -> Column:
        return F.transform(self._dots(vec), lambda d: (d >= 0).cast("int"))

    def weights(self, vec: Column) -> Column:
        """Distances of the normalised query to the planes."""
        size = expr.norm(vec)
        return F.transform(self._dots(vec), lambda d: F.coalesce(F.try_divide(F.abs(d), size), F.lit(0.0)))

    def numpy_bits(self, x: np.ndarray) -> np.ndarray:
        return (x @ self.matrix().T >= 0).astype(np.uint8)

    def numpy_weights(self, x: np.ndarray) -> np.ndarray:
        size = np.linalg.norm(x, axis=1, keepdims=True)
        return np.abs(x @ self.matrix().T) / np.where(size > 0, size, 1)

    def size_bytes(self, for_l2: bool = False) -> int:
        return -(-self.m // 8) + 4 * for_l2


@dataclass(frozen=True)
class XorThresholdFamily:
    """L1 in a box: the exclusive or of b coordinate thresholds.  A dimension is drawn
    with probability proportional to its width (times its weight for weighted L1)."""

    lo: tuple[float, ...]
    hi: tuple[float, ...]
    m: int
    b: int = 1
    seed: str = "xor"
    weights_of: tuple[float, ...] | None = field(default=None)

    def __post_init__(self) -> None:
        _check_bits(self.m)
        if self.b < 1 or len(self.lo) != len(self.hi) or any(h < x for x, h in zip(self.lo, self.hi, strict=True)):
            raise ValueError("b is at least 1, and the box has its bounds in order")
        if not sum(self.widths()) > 0:
            raise ValueError("the box has a width")

    @property
    def n(self) -> int:
        return len(self.lo)

    def widths(self) -> list[float]:
        w = self.weights_of or (1.0,) * len(self.lo)
        return [k * (h - x) for k, x, h in zip(w, self.lo, self.hi, strict=True)]

    def prefix(self, m: int) -> XorThresholdFamily:
        return replace(self, m=m)

    @cached_property
    def pairs(self) -> list[list[tuple[int, float]]]:
        """For each bit its b (dimension, threshold) pairs."""
        reach = np.cumsum(self.widths())
        out = []
        for i in range(self.m):
            row = []
            for j in range(self.b):
                s = int(np.searchsorted(reach, uniform(self.seed + "-dim", i, j) * reach[-1], side="right"))
                row.append((s, round(self.lo[s] + (self.hi[s] - self.lo[s]) * uniform(self.seed + "-cut", i, j), 9)))
            out.append(row)
        return out

    def rows(self, spark: SparkSession) -> DataFrame:
        """(bit, j, dim, threshold)."""
        data = [(i, j, s, t) for i, row in enumerate(self.pairs) for j, (s, t) in enumerate(row)]
        return spark.createDataFrame(data, "bit long, j long, dim long, threshold double")

    def _table(self) -> Column:
        """array<array<struct<s, t>>> with one-based dimensions, as one folded constant."""
        return F.from_json(F.lit(json.dumps([[{"s": s + 1, "t": t} for s, t in row] for row in self.pairs])), "array<array<struct<s:int,t:double>>>")

    def bits(self, vec: Column) -> Column:
        def one(row: Column) -> Column:
            return F.pmod(F.aggregate(F.transform(row, lambda p: (F.element_at(vec, p["s"]) >= p["t"]).cast("int")), F.lit(0), lambda a, x: a + x), F.lit(2))

        return F.transform(self._table(), one)

    def weights(self, vec: Column) -> Column:
        scale = _array(self.weights_of or (1.0,) * self.n)
        return F.transform(
            self._table(),
            lambda row: F.array_min(F.transform(row, lambda p: F.element_at(scale, p["s"]) * F.abs(F.element_at(vec, p["s"]) - p["t"]))),
        )

    def _numpy_gaps(self, x: np.ndarray) -> np.ndarray:
        dims = np.array([[s for s, _ in row] for row in self.pairs])
        cuts = np.array([[t for _, t in row] for row in self.pairs])
        return x[:, dims] - cuts

    def numpy_bits(self, x: np.ndarray) -> np.ndarray:
        return ((self._numpy_gaps(x) >= 0).sum(axis=2) % 2).astype(np.uint8)

    def numpy_weights(self, x: np.ndarray) -> np.ndarray:
        dims = np.array([[s for s, _ in row] for row in self.pairs])
        scale = np.array(self.weights_of or (1.0,) * self.n)[dims]
        return (np.abs(self._numpy_gaps(x)) * scale).min(axis=2)

    def size_bytes(self, for_l2: bool = False) -> int:
        return -(-self.m // 8)
