import hashlib

import numpy as np
import pytest

from sketchsim.operators import measures


@pytest.mark.parametrize("metric", ["l2", "l1", "cos"])
def test_near_pairs_are_the_first_by_hash(spark, metric, monkeypatch):
    monkeypatch.setattr(measures, "PAIR_ROWS", 64)  # several blocks
    x = np.random.default_rng(3).standard_normal((200, 6))
    x[150:] = x[:50]
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>").repartition(4)
    far = {
        "l2": lambda a, b: np.sqrt(((a - b) ** 2).sum()), "l1": lambda a, b: np.abs(a - b).sum(),
        "cos": lambda a, b: 1 - a @ b / (np.linalg.norm(a) * np.linalg.norm(b)),
    }[metric]
    most = {"l2": 3.0, "l1": 6.0, "cos": 0.6}[metric]
    near = [(a, b) for a in range(200) for b in range(a + 1, 200) if far(x[a], x[b]) <= most]
    want = sorted(near, key=lambda p: hashlib.md5(f"pairs|{p[0]}|{p[1]}".encode()).hexdigest())[:70]
    made = measures.sample_pairs(df, 70, metric=metric, max_distance=most)
    got = made.collect()
    assert [(r.id_a, r.id_b) for r in got] == want and len(near) > 70
    for r in got:
        assert np.array_equal(r.vec_a, x[r.id_a]) and np.array_equal(r.vec_b, x[r.id_b]) and r.d_true == pytest.approx(far(x[r.id_a], x[r.id_b]), abs=1e-12)
    assert "Join" not in made._jdf.queryExecution().toString()  # no row a pair


def test_near_pairs_of_few_rows(spark):
    df = spark.createDataFrame([(7, [1.0, 0.0])], "vec_id long, vec array<double>")
    assert measures.sample_pairs(df, 5, max_distance=9.0).count() == 0
    assert measures.sample_pairs(df.where("vec_id < 0"), 5, max_distance=9.0).count() == 0
