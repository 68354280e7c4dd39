"""Queries about families and theory take their dimensions, points and bins from a table."""

import numpy as np
import pytest

from sketchsim.families import StripeFamily
from sketchsim.functions import theory
from sketchsim.queries import BIN, QUERIES, WINDOW


@pytest.fixture(scope="module")
def given(spark, tmp_path_factory):
    x = np.random.default_rng(5).standard_normal((250, 64)).astype(np.float32)
    x[7] = x[100]
    path = str(tmp_path_factory.mktemp("given"))
    rows = [(i, r.tolist()) for i, r in enumerate(x)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{path}/embeddings.parquet")
    return x.astype(np.float64), path


@pytest.mark.parametrize("name", ["family_gaussian_rows", "family_sphere_rows"])
def test_family_rows_follow_the_table(spark, given, name):
    full = {(r.bit, r.dim) for r in QUERIES[name](spark, given[1]).collect()}
    assert full == {(i, j) for i in range(64) for j in range(64)}
    assert "embeddings" in QUERIES[name](spark, given[1])._jdf.queryExecution().toString()


def test_partition_map_has_every_row(spark, given):
    x, path = given
    rows = [r for r in QUERIES["partition_maps"](spark, path).collect() if r.family == "stripe"]
    want = StripeFamily(2, 8, "map", window=0.2).numpy_bits(x[:, :2])[:, 0]
    assert sorted((r.vec_id, r.bit) for r in rows) == list(enumerate(want.tolist()))


def test_theory_counts_every_pair(spark, given):
    x, path = given
    queries = (0, 100, 200)
    pairs = [(q, i) for q in queries for i in range(len(x)) if i != q]
    d = np.round([np.linalg.norm(x[q] - x[i]) for q, i in pairs], 6)
    c = np.round([x[q] @ x[i] / np.linalg.norm(x[q]) / np.linalg.norm(x[i]) for q, i in pairs], 9)
    for name, bins in (("theory_stripe_curve", np.floor(d / BIN)), ("theory_cos_mse", np.minimum(np.floor(c / BIN), 9))):
        got = QUERIES[name](spark, path).collect()
        assert {r.bin: r.n for r in got} == {int(b): int(n) for b, n in zip(*np.unique(bins, return_counts=True), strict=True)}
        for r in got:
            if name == "theory_stripe_curve":
                assert r.sym == pytest.approx(theory.stripe_moment(0, (r.bin + 0.5) * BIN / WINDOW), abs=1e-6)
            else:
                assert r.sym == pytest.approx(theory.mse_curve(64, 64, [(r.bin + 0.5) * BIN])[0][1], abs=1e-6)
