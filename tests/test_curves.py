from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchsim import experiments as ex
from sketchsim.families import HalfspaceFamily, StripeFamily
from sketchsim.operators import projections
from sketchsim.plans import scan

DISTANCES = {
    "l2": lambda a, b: float(np.round(np.sqrt(((a - b) ** 2).sum()), 9)), "l1": lambda a, b: float(np.round(np.abs(a - b).sum(), 9)),
    "cos": lambda a, b: float(np.round(1 - a @ b / (np.linalg.norm(a) * np.linalg.norm(b)), 9)),
}


@pytest.fixture(scope="module")
def data(spark):
    x = np.random.default_rng(8).standard_normal((300, 8))
    x[100:140] = x[0:40]  # copies tie, and the smaller id goes first
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>").repartition(5).cache()
    return x, df, df.where("vec_id % 10 = 0").select(F.col("vec_id").alias("query_id"), "vec")


def order(x, q, d):
    return sorted((i for i in range(len(x)) if i != q), key=lambda i: (d(x[i], x[q]), i))


@pytest.mark.parametrize("metric", DISTANCES)
def test_exact_top_is_brute_force(data, metric):
    x, df, _ = data
    ids = list(range(0, 300, 10))
    got = {}
    for r in scan.exact_top(df, ids, x[ids], 6, metric, 9).orderBy("query_id", "rk").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert got == {q: order(x, q, DISTANCES[metric])[:6] for q in ids}


def test_curve_is_brute_force_over_several_blocks(data):
    """Every list is whole, though a task holds one block of the 30 queries only."""
    x, df, queries = data
    k, t, t2, size = 4, 3, 2, 8
    stripe, half = StripeFamily(8, 64, "s", window=3.0), HalfspaceFamily(8, 64, "h")
    rp = projections.gaussian_projection(8, 2)
    got = {(r.method, r.mode, r.bytes): r.recall for r in ex.recall_curve(df, queries, {"stripe": stripe, "half": half}, (size,), k, t, t2, "l2", (rp,)).collect()}
    assert set(got) == {(f, m, size) for f in ("stripe", "half") for m in ("sym", "asym", "three_step")} | {("rp", "proj", size)}
    bits, weights, made = stripe.numpy_bits(x), stripe.numpy_weights(x), x @ rp.axes.T
    hits = Counter()
    for q in range(0, 300, 10):
        near = set(order(x, q, DISTANCES["l2"])[:k])
        differ = bits != bits[q]
        sym, asym = np.round(differ.mean(axis=1), 9), np.round((differ * weights[q]).mean(axis=1), 9)
        others = [i for i in range(300) if i != q]
        first = sorted(others, key=lambda i: (sym[i], i))
        hits["sym"] += len(near & set(first[: t * k]))
        hits["asym"] += len(near & set(sorted(others, key=lambda i: (asym[i], i))[: t * k]))
        hits["three_step"] += len(near & set(sorted(first[: t2 * t * k], key=lambda i: (asym[i], i))[: t * k]))
        hits["proj"] += len(near & set(sorted(others, key=lambda i: (DISTANCES["l2"](made[i], made[q]), i))[: t * k]))
    for mode in ("sym", "asym", "three_step"):
        assert got["stripe", mode, size] == hits[mode] / (30 * k)
    assert got["rp", "proj", size] == hits["proj"] / (30 * k)


def test_lists_that_leave_a_task_hold_the_nearest_only(data):
    """The scan gives k rows a query and task at most, and the curve no rows at all."""
    x, df, queries = data
    plan = ex.recall_curve(df, queries, {"stripe": StripeFamily(8, 64, "s", window=3.0)}, (8,), 4, 3, 2)._jdf.queryExecution().toString()
    assert "Window" not in plan and "hits" in plan


def test_recall_by_method_ranks_no_row_a_pair(data):
    """Truth and projections come from bounded lists, not from a join of rows and queries."""
    x, df, queries = data
    rows = ex.recall_by_method(df, queries, {"stripe": StripeFamily(8, 64, "s", window=3.0)}, 4, 3, 2, None, projections.gaussian_projection(8, 2))
    assert "BroadcastNestedLoopJoin BuildRight, Inner, NOT" not in rows._jdf.queryExecution().toString()
    assert "NOT (vec_id" not in rows._jdf.queryExecution().toString()
    got = {r.method: r.recall for r in rows.collect()}
    rp, hits = projections.gaussian_projection(8, 2), 0
    made = x @ rp.axes.T
    for q in range(0, 300, 10):
        short = sorted((i for i in range(300) if i != q), key=lambda i: (np.sqrt(((made[i] - made[q]) ** 2).sum()), i))[:12]
        hits += len(set(short) & set(order(x, q, lambda a, b: np.sqrt(((a - b) ** 2).sum()))[:4]))
    assert got["rp"] == hits / 120
