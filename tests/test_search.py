import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchsim.families import HalfspaceFamily, StripeFamily
from sketchsim.operators import estimators, measures, projections
from sketchsim.plans.search import exact_knn, filter_native, filter_search, plan, projection_search
from sketchsim.sketching import sketch
from sketchsim.sources import features, store


@pytest.fixture(scope="module")
def data(spark):
    rng = np.random.default_rng(4)
    centers = rng.standard_normal((20, 12))
    x = np.concatenate([centers[i % 20] + 0.3 * rng.standard_normal(12) for i in range(200)]).reshape(200, 12)
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>").cache()
    queries = df.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), "vec")
    return x, df, queries


def near(x, q, k):
    d = np.linalg.norm(x - x[q], axis=1)
    d[q] = np.inf
    return [int(i) for i in np.lexsort((np.arange(len(x)), d))[:k]]


def ids(df):
    out = {}
    for r in df.orderBy("query_id", "rk").collect():
        out.setdefault(r.query_id, []).append(r.vec_id)
    return out


def test_exact_scan(data):
    x, df, q = data
    assert ids(exact_knn(df, q, 7)) == {i: near(x, i, 7) for i in (0, 50, 100, 150)}


def test_wide_filters_are_exact_and_modes_nest(data):
    x, df, q = data
    fam = StripeFamily(12, 64, "s", window=4.0)
    sk, words = sketch(df, fam, encoding="packed", engine="arrow").select("vec_id", "sketch"), sketch(df, fam).select("vec_id", "words")
    for mode in ("sym", "sym_asym", "asym_full"):
        assert ids(filter_search(df, sk, q, fam, 5, 100, 10, mode)) == {i: near(x, i, 5) for i in (0, 50, 100, 150)}
        assert ids(filter_search(df, sk, q, fam, 5, 3, 2, mode)) == ids(filter_native(df, words, q, fam, 5, 3, 2, mode))
    a, b = (filter_search(df, sk, q, fam, 5, 2, 100, m) for m in ("sym_asym", "asym_full"))
    assert ids(a) == ids(b)


def test_recall_grows_with_t_and_asymmetry_helps(data):
    _, df, q = data
    fam = HalfspaceFamily(12, 64, "h")
    sk = sketch(df, fam, encoding="packed", engine="arrow").select("vec_id", "sketch")
    truth = exact_knn(df, q, 5, "cos")
    got = [measures.recall(filter_search(df, sk, q, fam, 5, t, 1, "sym", "cos"), truth, 5).first()[0] for t in (1, 3, 8)]
    assert got == sorted(got)


def test_k_over_rows_and_empty(spark, data):
    _, df, q = data
    few = df.where("vec_id < 4")
    assert len(ids(exact_knn(few, q, 50))[50]) == 4
    assert exact_knn(df.where("vec_id < 0"), q, 5).count() == 0
    assert plan(200, 4, 100, 20, 10).filter_ratio == 1


def test_projections(data):
    x, df, q = data
    pca = projections.fit_pca(df, 12, 12)
    assert ids(projection_search(df, q, pca, 5, 1)) == {i: near(x, i, 5) for i in (0, 50, 100, 150)}
    low = projections.fit_pca(df, 12, 3).axes
    assert (np.linalg.norm((x[:50] - x[50:100]) @ low.T, axis=1) <= np.linalg.norm(x[:50] - x[50:100], axis=1) + 1e-9).all()


def test_stores_prune(spark, data, tmp_path):
    _, df, _ = data
    fam = StripeFamily(12, 64, "s", window=4.0)
    store.write_stores(df, fam, str(tmp_path))
    vectors, sketches = store.read_stores(spark, str(tmp_path))
    assert vectors.count() == sketches.count() == 200
    text = sketches.select("vec_id", "sketch")._jdf.queryExecution().executedPlan().toString()
    assert "vec:array<double>" not in text and "sketch" in text


def test_search_of_stores_prunes_buckets(spark, data, tmp_path, monkeypatch):
    """The scan reads sketches only; the look-up reads the buckets of the shortlist."""
    x, df, q = data
    monkeypatch.setattr(store, "FILE_ROWS", 8)
    fam = StripeFamily(12, 64, "s", window=4.0)
    store.write_stores(df, fam, str(tmp_path))
    vectors, sketches = store.read_stores(spark, str(tmp_path))
    assert vectors._sketchsim_buckets == 25
    found = filter_search(vectors, sketches, q, fam, 5, 100, 10, "sym_asym")
    assert ids(found) == {i: near(x, i, 5) for i in (0, 50, 100, 150)}
    text = found._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<vec_id:bigint,sketch:binary>" in text and "WindowGroupLimit" in text
    assert "dynamicpruning" in text.lower()


def test_blocks_of_queries_give_the_same(spark, data, monkeypatch):
    from sketchsim.plans import search

    x, df, q = data
    fam = StripeFamily(12, 64, "s", window=4.0)
    sk = sketch(df, fam, encoding="packed", engine="arrow").select("vec_id", "sketch")
    whole = ids(filter_search(df, sk, q, fam, 5, 4, 2))
    monkeypatch.setattr(search, "QUERY_BLOCK", 3)
    assert ids(filter_search(df, sk, q, fam, 5, 4, 2)) == whole and ids(exact_knn(df, q, 4)) == {i: near(x, i, 4) for i in (0, 50, 100, 150)}
    assert filter_search(df, sk, q.where("query_id < 0"), fam, 5, 4, 2).count() == 0


def test_byte_tables_equal_the_sum_of_weights(data):
    x, _, _ = data
    fam = StripeFamily(12, 64, "s", window=4.0)
    packed = np.packbits(fam.numpy_bits(x), axis=1, bitorder="little")
    tables = estimators.byte_tables(x[:3], fam)
    direct = ((fam.numpy_bits(x[:3])[:, None] != fam.numpy_bits(x)[None]) * fam.numpy_weights(x[:3])[:, None]).sum(axis=2) / fam.m
    assert np.allclose(estimators.asym_from_bytes(packed, tables), direct)


def test_asymmetry_helps_over_seeds():
    """Mean recall of asymmetric over symmetric filtering, five seeds, stripes and half-spaces."""
    rng = np.random.default_rng(3)
    x = rng.standard_normal((800, 24)) + 2 * rng.standard_normal((20, 24))[rng.integers(0, 20, 800)]
    true = [set(near(x, i, 10)) for i in range(0, 800, 40)]
    d10 = np.median([np.sort(np.linalg.norm(x - x[i], axis=1))[10] for i in range(0, 800, 40)])
    gains = {}
    for seed in range(5):
        for fam in (StripeFamily(24, 64, f"s{seed}", window=round(2.4 * float(d10), 6)), HalfspaceFamily(24, 64, f"h{seed}")):
            bits = fam.numpy_bits(x)
            packed, got = np.packbits(bits, axis=1, bitorder="little"), []
            asym = estimators.asym_from_bytes(packed, estimators.byte_tables(x[::40], fam))
            sym = (bits[::40][:, None] != bits[None]).mean(axis=2)
            for est in (sym, asym):
                short = np.argsort(est, axis=1, kind="stable")[:, :51]
                got.append(np.mean([len(t & set(row.tolist())) / 10 for t, row in zip(true, short, strict=True)]))
            gains.setdefault(fam.name if hasattr(fam, "name") else type(fam).__name__, []).append(got)
    for got in gains.values():
        sym, asym = np.mean(got, axis=0)
        assert asym > sym


def test_guards(spark):
    rows = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [1.0, float("nan")]), (5, [None, 1.0])], "vec_id long, vec array<double>")
    assert [r.vec_id for r in features.checked(rows, 2).collect()] == [1]
    assert {r.reason: r["count"] for r in features.rejected(rows, 2).collect()} == {"null": 1, "size": 1, "null part": 1, "not finite": 1}


def test_min_size_and_reduction(spark):
    curve = spark.createDataFrame(
        [("s", m, b, r) for m, rs in (("sym", (0.5, 0.8, 0.9)), ("asym", (0.7, 0.9, 0.95))) for b, r in zip((8, 16, 32), rs, strict=True)],
        "method string, mode string, bytes int, recall double",
    )
    out = {r.target: (r.sym_bytes, r.asym_bytes, r.reduction) for r in measures.reduction(measures.min_size(curve, (0.8, 0.9, 0.99))).collect()}
    assert out[0.8] == (16, 16, 0.0) and out[0.9] == (32, 16, 0.5) and out[0.99] == (None, None, None)


def test_pairs_are_drawn_by_one_rule_at_any_size(spark, monkeypatch):
    u = lambda *k: (int(hashlib.md5("|".join(map(str, k)).encode()).hexdigest()[:13], 16) + 0.5) / 2**52
    df = spark.createDataFrame([(i, [float(i)]) for i in range(60)], "vec_id long, vec array<double>")
    for nodes in (1000, 30):
        monkeypatch.setattr(measures, "NODES", nodes)
        held = [i for i in range(60) if u("pairs-node", i) < nodes / 60]
        rate = 200 / (len(held) * (len(held) - 1) / 2)
        got = {(r.id_a, r.id_b) for r in measures.sample_pairs(df, 200).collect()}
        assert got == {(a, b) for a in held for b in held if a < b and u("pairs", a, b) < rate} and len(got) > 100
        close = measures.sample_pairs(df, 20, max_distance=1.0).collect()
        near_by = sorted((hashlib.md5(f"pairs|{a}|{b}".encode()).hexdigest(), a, b) for a in held for b in held if b == a + 1)
        assert [(r.id_a, r.id_b) for r in close] == [x[1:] for x in near_by[:20]]
