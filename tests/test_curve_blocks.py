import math
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from sketchsim import experiments as ex
from sketchsim.families import HalfspaceFamily, StripeFamily, XorThresholdFamily
from sketchsim.operators import projections
from sketchsim.plans import scan
from sketchsim.sources import features

K, T, T2, SIZES = 3, 4, 2, (8, 16)


def vectors(rows=1_500, n=8):
    x = np.abs(np.random.default_rng(5).standard_normal((rows, n)))
    x[200:400] = x[0]  # a group of equal vectors, with queries in it
    x[50] = 0.0
    return x


def estimates(x, q, family, norm):
    """For each size (sym, asym) of all rows and one query, added up bit by bit."""
    from sketchsim.functions import theory

    own, w = family.numpy_bits(q[None])[0], family.numpy_weights(q[None])[0]
    differ, p2, q2 = family.numpy_bits(x) != own, np.linalg.norm(x, axis=1), np.linalg.norm(q)
    for s in SIZES:
        m = 8 * (s - 4 * norm)
        sym, asym = differ[:, :m].mean(axis=1), (differ * w)[:, :m].sum(axis=1) / m
        if norm:
            c = theory.cos_scale(len(q))
            direct, mirrored = 1 - c * asym, c * (w[:m].sum() / m - asym) - 1
            sym, asym = (np.sqrt(np.maximum(p2**2 + q2**2 - 2 * z * p2 * q2, 0)) for z in (np.cos(np.pi * sym), np.where((direct + mirrored) / 2 >= 0, direct, mirrored)))
        yield s, np.round(sym, 9), np.round(asym, 9)


def expected(x, ids, metric, families):
    out = {}
    for at in ids:
        others = [i for i in range(len(x)) if i != at]
        gap = np.abs(x - x[at])
        d = np.round(np.sqrt((gap**2).sum(axis=1)) if metric == "l2" else gap.sum(axis=1), 9)
        near = set(sorted(others, key=lambda i: (d[i], i))[:K])
        for name, f in families.items():
            for s, sym, asym in estimates(x, x[at], f, metric == "l2" and isinstance(f, HalfspaceFamily)):
                by_sym = sorted(others, key=lambda i: (sym[i], i))
                lists = {"sym": by_sym[: K * T], "asym": sorted(others, key=lambda i: (asym[i], i))[: K * T], "three_step": sorted(by_sym[: K * T * T2], key=lambda i: (asym[i], i))[: K * T]}
                for mode in ("sym", "asym", "three_step") if metric == "l2" else ("sym", "asym"):
                    out[name, mode, s] = out.get((name, mode, s), 0) + len(near & set(lists[mode]))
    return out


@pytest.mark.parametrize("metric", ["l2", "l1"])
@pytest.mark.parametrize("rank", [None, 1])  # with 1, a sample says too little, and lists are made again
def test_block_is_brute_force_with_and_without_a_good_sample(monkeypatch, metric, rank):
    x = vectors()
    monkeypatch.setattr(ex, "CURVE_ROWS", 32)
    monkeypatch.setattr(ex, "CURVE_QUERIES", 7)
    if rank:
        monkeypatch.setattr(ex, "_sample_rank", lambda keep, share: rank if keep else 0)
    if metric == "l2":
        families = {"s": StripeFamily(8, 128, "s", window=2.0), "h": HalfspaceFamily(8, 128, "h")}
    else:
        families = {f"x{b}": XorThresholdFamily((0.0,) * 8, (4.0,) * 8, 128, b, "x") for b in (1, 2)}
    coders = [ex._Prefixes(name, f, SIZES, metric == "l2" and name == "h") for name, f in families.items()]
    ids = np.array([0, 50, 100, 210, 300, 390, 700, 1_000, 1_400, 1_499])
    near = []
    for at in ids:
        gap = np.abs(x - x[at])
        d = np.round(np.sqrt((gap**2).sum(axis=1)) if metric == "l2" else gap.sum(axis=1), 9)
        d[at] = np.inf
        near.append(np.lexsort((np.arange(len(x)), d))[:K])
    truth = np.concatenate(near), K * np.arange(len(ids)), K * np.arange(1, len(ids) + 1)
    order = np.random.default_rng(1).permutation(len(x))
    parts = [order[lo : lo + 97] for lo in range(0, len(x), 97)]
    cols = [pa.array([9] * len(parts)), pa.array([p.astype(np.int64).tobytes() for p in parts], pa.binary())]
    cols.append(pa.array([np.hstack([c.encode(x[p]) for c in coders]).tobytes() for p in parts], pa.binary()))
    run = ex._curve_block({9: 0}, len(ids), ids, x[ids], truth, coders, K, T, T2 if metric == "l2" else 0)
    got = {(r["method"], r["mode"], r["bytes"]): r["hits"] for b in run(iter([pa.RecordBatch.from_arrays(cols, names=["block", "ids", "codes"])])) for r in b.to_pylist()}
    assert got == expected(x, ids.tolist(), metric, families)


def test_codes_of_all_rows_go_to_no_more_tasks_than_needed(spark):
    """Every task takes a copy of all codes: 4,000 queries made 16 of them."""
    x = np.random.default_rng(3).standard_normal((4_000, 4))
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>").cache()
    curve = ex.recall_curve(df, df.select(F.col("vec_id").alias("query_id"), "vec"), {"s": StripeFamily(4, 64, "s", window=3.0)}, (8,), 2, 2, 2)
    plan = curve._jdf.queryExecution().optimizedPlan().toString()
    assert f", {ex.CURVE_TASKS}" in plan[plan.index("RepartitionByExpression") :].split("\n")[0]


@pytest.mark.parametrize("metric", ["l2", "l1", "cos"])
def test_scan_within_reach_is_the_same_and_gives_fewer_rows(spark, metric):
    x = vectors()[60:]
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>").repartition(40).cache()
    ids = list(range(0, 600, 7))
    within = scan.reach(df, ids, x[ids], 5, metric)
    rows = [sorted(map(tuple, scan.exact_top(df, ids, x[ids], 5, metric, 9, w).collect())) for w in (None, within)]
    assert rows[0] == rows[1] and np.isfinite(within).all()
    assert (scan.reach(df, ids, x[ids], 2_000, metric) == np.inf).all()


def test_steps_leave_out_most_rows_and_no_near_one():
    x = np.abs(np.random.default_rng(2).standard_normal((3_000, 128)))
    x[5, 3] = 40.0  # beyond the steps
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    q = x[:20]
    steps = scan._Steps(q)
    d = np.abs(x[:, None, :] - q).sum(axis=2)
    most = np.sort(d, axis=0)[10]
    good = steps.near(steps.rounded(x), slice(0, 20), most)
    assert good[d <= most].all() and good.mean() < 0.2
    assert scan._Steps(np.full((2, 4), np.nan)).step == 1.0


def test_turn_windows_are_counted_in_blocks(spark, tmp_path):
    """Same numbers as by hand, and no expression over each character."""
    rng, letters = random.Random(4), list("aEZ0.? \n\té中\x00") + ["😀", "́"]
    texts = ["".join(rng.choice(letters) for _ in range(size)) for size in (1, 2, 31, 32, 33, 34, 64, 65, 300)]
    rows = [(c, 0, text) for c, text in enumerate(texts)] + [(50, 0, ""), (51, 0, None)]
    spark.createDataFrame(rows, "conv_id long, turn int, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    df = features.conv192(spark, str(tmp_path))
    assert "MapInArrow" in df._jdf.queryExecution().toString()
    got = {r.vec_id: list(r.vec) for r in df.collect()}
    assert set(got) == {1_000 * c for c in range(len(texts))}
    for c, text in enumerate(texts):
        w, made = min(32, len(text)), []
        for i in range(32):
            part = text[i * (len(text) - w) // 31 :][:w]
            made += [sum(x in kept for x in part) / w for kept in ("aeiouAEIOU", " ", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789.,;:!?")]
            mean = sum(map(ord, part)) / w
            made += [mean / 128, math.sqrt(max(sum(ord(x) ** 2 for x in part) / w - mean * mean, 0.0)) / 128]
        assert got[1_000 * c] == made
