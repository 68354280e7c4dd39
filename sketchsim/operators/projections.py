"""Real-valued baselines: principal axes and Gaussian projection (4 bytes a dimension)."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..families import gaussian_matrix
from ..functions import expr


@dataclass(frozen=True)
class Projection:
    """Rows of `axes` applied to a vector less `center`."""

    axes: np.ndarray
    center: np.ndarray
    name: str

    @property
    def d(self) -> int:
        return len(self.axes)

    def size_bytes(self) -> int:
        return 4 * self.d

    def column(self, vec: Column | str) -> Column:
        shift = expr.table([float(v) for v in self.axes @ self.center])
        dots = F.transform(expr.table(self.axes.tolist()), lambda a: expr.dot(a, expr.col(vec)))
        return F.zip_with(dots, shift, lambda x, s: x - s)

    def transform(self, df: DataFrame, vec: str = "vec") -> DataFrame:
        return df.withColumn("proj", self.column(vec))


def gaussian_projection(n: int, d: int, seed: str = "rp") -> Projection:
    """Scaled by 1 / sqrt(d), so squared distances are unbiased."""
    return Projection(gaussian_matrix(seed, d, n) / math.sqrt(d), np.zeros(n), "rp")


def moments(df: DataFrame, n: int, vec: str = "vec") -> tuple[int, np.ndarray, np.ndarray]:
    """(count, mean, covariance) in one pass: each task sums its outer products, and the
    sums of the tasks are added by the cluster."""
    cells = n + n * n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count, total = 0, np.zeros(cells)
        for batch in batches:
            x = np.array(batch.column(0).to_pylist(), np.float64).reshape(len(batch), n)
            count += len(x)
            total[:n] += x.sum(axis=0)
            total[n:] += (x.T @ x).ravel()
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.full(cells, count)), pa.array(np.arange(cells)), pa.array(total)], names=["count", "cell", "value"]
        )

    sums = df.select(vec).mapInArrow(run, "count long, cell long, value double").groupBy("cell").agg(F.sum("count").alias("c"), F.sum("value").alias("v"))
    rows = sorted(sums.collect())  # n + n*n numbers, whatever the input
    if not rows or not rows[0][1]:
        raise ValueError("no vectors to fit on")
    count, flat = rows[0][1], np.array([r[2] for r in rows])
    mean = flat[:n] / count
    return count, mean, flat[n:].reshape(n, n) / count - np.outer(mean, mean)


def fit_pca(df: DataFrame, n: int, d: int, vec: str = "vec") -> Projection:
    _, mean, cov = moments(df, n, vec)
    _, axes = np.linalg.eigh(cov)
    return Projection(axes[:, ::-1][:, :d].T.copy(), mean, "pca")
