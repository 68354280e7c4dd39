import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchsim.families import HalfspaceFamily, StripeFamily, XorThresholdFamily
from sketchsim.functions import expr
from sketchsim.operators import estimators as est
from sketchsim.sketching import pack, sketch, unpack


class Fixed(StripeFamily):
    """One direction of 1, phase 0, window 1, in eight equal bits."""

    @property
    def _data(self):
        return np.ones((8, 1)), np.zeros(8)


def vectors(spark, rows):
    return spark.createDataFrame([(i, [float(x) for x in r]) for i, r in enumerate(rows)], "vec_id long, vec array<double>")


def test_stripe_parity_and_weights(spark):
    fam = Fixed(1, 8, "x", window=1.0)
    df = vectors(spark, [[-1.25], [-0.25], [0.25], [1.75], [2.0]])
    got = df.select(fam.bits(F.col("vec"))[0].alias("b"), fam.weights(F.col("vec"))[0].alias("w")).collect()
    assert [r.b for r in got] == [0, 1, 0, 1, 0]
    assert [r.w for r in got] == pytest.approx([0.25, 0.25, 0.25, 0.25, 0])


def test_halfspace_tie_counts_as_one(spark):
    class Axis(HalfspaceFamily):
        @property
        def _data(self):
            return np.tile([[1.0, 0.0]], (8, 1))

    fam = Axis(2, 8, "x")
    got = vectors(spark, [[0, 1], [-1, 0], [1, 0]]).select(fam.bits(F.col("vec"))[0].alias("b"), fam.weights(F.col("vec"))[0].alias("w")).collect()
    assert [(r.b, r.w) for r in got] == [(1, 0.0), (0, 1.0), (1, 1.0)]


def test_xor_of_three_thresholds():
    class Given(XorThresholdFamily):
        @property
        def pairs(self):
            return [[(0, 0.2), (0, 0.6), (1, 0.5)]] * 8

    fam = Given((0.0, 0.0), (1.0, 1.0), 8, 3)
    x = np.array([[0.3, 0.7], [0.7, 0.7], [0.1, 0.1]])
    assert fam.numpy_bits(x)[:, 0].tolist() == [0, 1, 0]
    assert fam.numpy_weights(x)[:, 0] == pytest.approx([0.1, 0.1, 0.1])


@pytest.mark.parametrize("family", [StripeFamily(6, 64, "s", window=1.3), HalfspaceFamily(6, 64, "h"), XorThresholdFamily((-1.0,) * 6, (1.0,) * 6, 64, 2, "x")])
def test_native_and_arrow_agree_and_prefix_holds(spark, family):
    x = np.random.default_rng(0).uniform(-1, 1, (40, 6))
    df = vectors(spark, x.tolist())
    for encoding, col in (("bits", "bits"), ("words", "words")):
        a = {r.vec_id: r[col] for r in sketch(df, family, encoding=encoding).collect()}
        b = {r.vec_id: r[col] for r in sketch(df, family, encoding=encoding, engine="arrow").collect()}
        assert a == b
    bits = {r.vec_id: r.bits for r in sketch(df, family, encoding="bits").collect()}
    short = {r.vec_id: r.bits for r in sketch(df, family.prefix(16), encoding="bits").collect()}
    assert all(bits[i][:16] == short[i] for i in bits)
    packed = {r.vec_id: bytes(r.sketch) for r in sketch(df, family, encoding="packed", engine="arrow").collect()}
    assert all(unpack(packed[i], 64) == bits[i] and pack(bits[i]) == packed[i] for i in bits)
    weights = np.array([r.w for r in df.orderBy("vec_id").select(family.weights(F.col("vec")).alias("w")).collect()])
    assert np.allclose(weights, family.numpy_weights(x))
    tables = est.byte_tables(x[:3], family)
    data = np.frombuffer(b"".join(packed[i] for i in range(40)), np.uint8).reshape(40, 8)
    direct = (family.numpy_bits(x[:3])[:, None] != family.numpy_bits(x)[None]) * family.numpy_weights(x[:3])[:, None]
    assert np.allclose(est.asym_from_bytes(data, tables), direct.mean(axis=2), atol=1e-12)


def test_weighted_sum_and_hamming(spark):
    df = spark.createDataFrame([([1, 0, 1, 0], [0, 0, 0, 0], [0.1, 0.2, 0.3, 0.4])], "p array<int>, q array<int>, w array<double>")
    got = df.select(est.asym("p", "q", "w", 4).alias("a"), expr.weighted_hamming("p", "q", F.transform("w", lambda _: F.lit(1.0))).alias("s")).first()
    assert got.a == pytest.approx(0.1) and got.s == 2


def test_bad_parameters():
    with pytest.raises(ValueError):
        StripeFamily(2, 0, "x")
    with pytest.raises(ValueError):
        StripeFamily(2, 8, "x", window=0)
    with pytest.raises(ValueError):
        XorThresholdFamily((0.0,), (0.0,), 8)


def test_flat_dimension_is_never_drawn():
    fam = XorThresholdFamily((0.0, 0.0, 0.0), (1.0, 0.0, 1.0), 64, 3)
    assert {s for row in fam.pairs for s, _ in row} == {0, 2}


def test_sizes():
    assert HalfspaceFamily(4, 224, "h").size_bytes(for_l2=True) == 32
    assert StripeFamily(4, 256, "s").size_bytes() == 32
