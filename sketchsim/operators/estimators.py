"""Distance estimates from sketches: symmetric, asymmetric, and back to distances."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import expr, theory


def sym(a: Column | str, b: Column | str, m: int) -> Column:
    """Share of differing bits of two word arrays."""
    return expr.hamming(a, b) / F.lit(float(m))


def asym(bits: Column | str, query_bits: Column | str, weights: Column | str, m: int) -> Column:
    """Mean over bits of the query's weight where the bits differ."""
    return expr.weighted_hamming(bits, query_bits, weights) / F.lit(float(m))


def query_table(queries: DataFrame, family, vec: str = "vec") -> DataFrame:
    """queries with q_bits, q_words, weights, weight_total (mean weight) and, per bit,
    the two values that a data bit of 0 or 1 adds (`table`)."""
    out = queries.withColumn("q_bits", family.bits(F.col(vec))).withColumn("weights", family.weights(F.col(vec)))
    out = out.withColumn("q_words", expr.bits_to_words("q_bits", family.m))
    out = out.withColumn("weight_total", expr.total(F.col("weights")) / F.lit(float(family.m)))
    pair = F.zip_with("q_bits", "weights", lambda b, w: F.struct(F.when(b == 1, w).otherwise(0.0).alias("w0"), F.when(b == 0, w).otherwise(0.0).alias("w1")))
    return out.withColumn("table", pair)


def asym_from_table(bits: Column | str, table: Column | str, m: int) -> Column:
    """The m-additions form: one look-up per bit."""
    return expr.total(F.zip_with(expr.col(bits), expr.col(table), lambda b, t: F.when(b == 1, t["w1"]).otherwise(t["w0"]))) / F.lit(float(m))


def byte_tables(x: np.ndarray, family) -> np.ndarray:
    """(queries, m / 8, 256): what each value of each sketch byte adds, so a data row
    costs m / 8 look-ups."""
    q, w = family.numpy_bits(x), family.numpy_weights(x)
    values = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little")
    q, w = q.reshape(len(x), -1, 8), w.reshape(len(x), -1, 8)
    return ((values[None, None] != q[:, :, None, :]) * w[:, :, None, :]).sum(axis=3) / family.m


def asym_from_bytes(packed: np.ndarray, tables: np.ndarray) -> np.ndarray:
    """(queries, rows) estimates of packed sketches (rows, m / 8) by byte look-up."""
    out = np.zeros((tables.shape[0], len(packed)))
    for k in range(packed.shape[1]):
        out += tables[:, k, :][:, packed[:, k]]
    return out


def stripe_to_l2(est: Column | str, window: float, kind: str) -> Column:
    """Interpolated inverse of the expected sketch distance, times the window; estimates
    past the table's end get its last distance.  The estimate is bound once by a lambda,
    so it is not computed again for each use."""
    step, table = theory.lookup_table(kind)
    knots = expr.table(list(table))

    def look_up(x: Column) -> Column:
        at = F.least(F.floor(x).cast("int"), F.lit(len(table) - 2))
        lo, hi = F.element_at(knots, at + 1), F.element_at(knots, at + 2)
        return F.lit(float(window)) * (lo + (hi - lo) * (x - at))

    place = F.least(F.greatest(expr.col(est) / F.lit(step), F.lit(0.0)), F.lit(float(len(table) - 1)))
    return F.transform(F.array(place), look_up)[0]


def halfspace_to_cos(est: Column | str, kind: str, n: int = 0, total: Column | str | None = None, flip: bool | str = False) -> Column:
    """Cosine from half-space estimates.  `flip` needs the query's mean weight: the
    estimate from the opposite sketch is taken where the mid of both is negative;
    flip="mid" gives the mid itself."""
    e = expr.col(est)
    if kind == "sym":
        return F.cos(F.pi() * e)
    c = F.lit(theory.cos_scale(n))
    direct = F.lit(1.0) - c * e
    if not flip:
        return direct
    mirrored = F.lit(-1.0) + c * (expr.col(total) - e)
    mid = (direct + mirrored) / 2
    return mid if flip == "mid" else F.when(mid >= 0, direct).otherwise(mirrored)


def cos_to_l2(c: Column | str, norm_p: Column | str, norm_q: Column | str) -> Column:
    p, q = expr.col(norm_p), expr.col(norm_q)
    return F.sqrt(F.greatest(p * p + q * q - 2 * expr.col(c) * p * q, F.lit(0.0)))


def xor_to_l1(est: Column | str, width: float, b: int = 1) -> Column:
    """L1 from xor-threshold estimates; from one half on it is the saturated value."""
    e = F.least(expr.col(est), F.lit(0.5))
    return F.lit(float(width)) * (1 - F.pow(1 - 2 * e, F.lit(1.0 / b))) / 2 if b > 1 else F.lit(float(width)) * expr.col(est)
