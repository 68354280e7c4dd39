"""Accuracy and cost measures; each is one partial aggregate over tidy rows."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expr
from ..sketching import lists


#: Vectors among which pairs are drawn, on the mean; of a larger set, those of small hash.
NODES = 20_000
#: Rows on each side of a block of pairs, and the tasks that share the blocks.
PAIR_ROWS, PAIR_TASKS = 1_024, 48


def _share(*parts) -> Column:
    """Uniform in (0, 1): thirteen hex digits of an md5."""
    return (F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(2.0**52)


def sample_pairs(df: DataFrame, count: int, seed: str = "pairs", metric: str = "l2", max_distance: float | None = None) -> DataFrame:
    """(id_a, id_b, vec_a, vec_b, d_true): about `count` random pairs a < b, or with
    max_distance the first `count` pairs within it by hash.

    One rule at every size, as the SQL of the queries says: vectors whose hash is below
    NODES / rows, and of their pairs those whose hash is below count / pairs.  A pair is
    drawn by its ids alone; vectors are joined to the drawn pairs only, unless a cut-off
    asks for the distance first."""
    rows = df.count()
    held = df.where(_share(F.lit(f"{seed}-node"), F.col("vec_id").cast("string")) < F.lit(NODES / max(1, rows)))
    drawn = held.count()
    a = held.select(F.col("vec_id").alias("id_a"), F.col("vec").alias("vec_a"))
    b = held.select(F.col("vec_id").alias("id_b"), F.col("vec").alias("vec_b"))
    ids = (F.lit(seed), F.col("id_a").cast("string"), F.col("id_b").cast("string"))
    if max_distance is None:
        rate = count / max(1.0, drawn * (drawn - 1) / 2)
        pairs = a.select("id_a").join(b.select("id_b"), F.col("id_a") < F.col("id_b")).where(_share(*ids) < F.lit(rate))
        return pairs.join(a, "id_a").join(b, "id_b").withColumn("d_true", expr.METRICS[metric]("vec_a", "vec_b"))
    return _near_pairs(held, count, seed, metric, max_distance)


def _near_pairs(held: DataFrame, count: int, seed: str, metric: str, most: float) -> DataFrame:
    """The first `count` pairs of `held` within the distance, by hash.

    The held vectors, some NODES whatever the table, go to every task; a task measures
    blocks of pairs, hashes those within the distance and returns its first `count`.  A
    product of matrices says which pairs may be within an L2 distance."""
    spark, got = held.sparkSession, held.select("vec_id", "vec").orderBy("vec_id").toArrow()
    ids = got.column("vec_id").to_numpy()
    col = got.column("vec").combine_chunks()
    x = col.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1) if len(ids) else np.zeros((0, 1))
    square, starts = (x * x).sum(axis=1), range(0, len(ids), PAIR_ROWS)
    grid = [(lo, hi) for lo in starts for hi in starts if lo <= hi]

    def within(lo: int, hi: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(places a, places b, distances) of pairs in a block with id_a < id_b."""
        a, b = x[lo : lo + PAIR_ROWS], x[hi : hi + PAIR_ROWS]
        before = ids[lo : lo + PAIR_ROWS, None] < ids[None, hi : hi + PAIR_ROWS]
        if metric == "l2":
            size = square[lo : lo + PAIR_ROWS, None] + square[None, hi : hi + PAIR_ROWS]
            before &= size - 2 * (a @ b.T) <= most * most + 1e-9 * (1 + size)
        i, j = np.nonzero(before)
        for at in range(0, len(i), 32_768):
            u, v = a[i[at : at + 32_768]], b[j[at : at + 32_768]]
            if metric == "cos":
                d = 1 - np.einsum("ij,ij->i", u, v) / (np.linalg.norm(u, axis=1) * np.linalg.norm(v, axis=1))
            else:
                d = np.abs(u - v).sum(axis=1) if metric == "l1" else np.sqrt(((u - v) ** 2).sum(axis=1))
            good = d <= most
            yield lo + i[at : at + 32_768][good], hi + j[at : at + 32_768][good], d[good]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first: list[tuple] = []
        worst = None
        for batch in batches:
            for block in batch.column(0).to_pylist():
                for i, j, d in within(*grid[block]):
                    for p, q, a, b, far in zip(i.tolist(), j.tolist(), ids[i].tolist(), ids[j].tolist(), d.tolist(), strict=True):
                        key = hashlib.md5(f"{seed}|{a}|{b}".encode()).digest()
                        if worst is None or key <= worst:
                            first.append((key, a, b, p, q, far))
                    if len(first) > 4 * count:
                        first = sorted(first)[:count]
                        worst = first[-1][0]
        if first := sorted(first)[:count]:
            key, a, b, p, q, far = (list(c) for c in zip(*first, strict=True))
            cols = [pa.array([k.hex() for k in key]), pa.array(a), pa.array(b), lists(x[p]), lists(x[q]), pa.array(far)]
            yield pa.RecordBatch.from_arrays(cols, names=["key", "id_a", "id_b", "vec_a", "vec_b", "d_true"])

    # blocks are dealt in turn, some dozens to a task at most
    tasks = max(1, min(len(grid), PAIR_TASKS))
    dealt = spark.range(0, len(grid), 1, tasks)
    found = dealt.mapInArrow(run, "key string, id_a long, id_b long, vec_a array<double>, vec_b array<double>, d_true double")
    return found.orderBy("key", "id_a", "id_b").limit(count).drop("key")


def mse_by_bin(estimates: DataFrame, width: float) -> DataFrame:
    """(method, bin, n, mse, bias) of rows (method, d_true, d_est)."""
    error = F.col("d_est") - F.col("d_true")
    return (
        estimates.groupBy("method", F.floor(F.col("d_true") / width).cast("int").alias("bin"))
        .agg(F.count("*").alias("n"), F.avg(error * error).alias("mse"), F.avg(error).alias("bias"))
    )


def mse_by_size(estimates: DataFrame, cutoff: float) -> DataFrame:
    """(method, bytes, n, mse) over pairs within the cutoff."""
    error = F.col("d_est") - F.col("d_true")
    return estimates.where(F.col("d_true") <= cutoff).groupBy("method", "bytes").agg(F.count("*").alias("n"), F.avg(error * error).alias("mse"))


def distance_histogram(pairs: DataFrame, width: float) -> DataFrame:
    return pairs.groupBy(F.floor(F.col("d_true") / width).cast("int").alias("bin")).agg(F.count("*").alias("n"))


def recall(result: DataFrame, truth: DataFrame, k: int, by: tuple[str, ...] = ()) -> DataFrame:
    """Share of the true neighbours returned, meaned over queries; groups in `by` are
    columns of result."""
    near = truth.where(F.col("rk") <= k).select("query_id", "vec_id")
    hits = result.join(near, ["query_id", "vec_id"], "left_semi").groupBy(*by).agg(F.count("*").alias("hits"))
    groups = result.select(*by).distinct() if by else None
    size = near.agg(F.count("*").alias("total"))
    out = (groups.join(hits, list(by), "left") if by else hits).join(F.broadcast(size))
    return out.select(*by, (F.coalesce("hits", F.lit(0)) / F.col("total")).alias("recall"))


def recall_at_rank(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(rk, recall): the running share of true neighbours up to each returned rank."""
    near = truth.where(F.col("rk") <= k).select("query_id", "vec_id", F.lit(1).alias("hit"))
    per = result.join(near, ["query_id", "vec_id"], "left").groupBy("rk").agg(F.sum(F.coalesce("hit", F.lit(0))).alias("hits"))
    total = truth.where(F.col("rk") <= k).agg(F.count("*").alias("total"))
    running = F.sum("hits").over(Window.orderBy("rk").rowsBetween(Window.unboundedPreceding, 0))  # k rows
    return per.join(F.broadcast(total)).select("rk", (running / F.col("total")).alias("recall"))


def min_size(curve: DataFrame, targets: tuple[float, ...] = (0.85, 0.90, 0.95), interpolate: bool = False) -> DataFrame:
    """(method, mode, target, bytes): least size on the grid that reaches the target,
    null where none does; with `interpolate`, between the sizes around it."""
    goal = F.explode(F.array(*[F.lit(t) for t in targets])).alias("target")
    rows = curve.select("method", "mode", "bytes", "recall", goal)
    if interpolate:
        order = Window.partitionBy("method", "mode", "target").orderBy("bytes")
        rows = rows.withColumn("b0", F.lag("bytes").over(order)).withColumn("r0", F.lag("recall").over(order))
        between = F.col("b0") + (F.col("bytes") - F.col("b0")) * (F.col("target") - F.col("r0")) / (F.col("recall") - F.col("r0"))
        rows = rows.withColumn("bytes", F.when((F.col("r0") < F.col("target")) & (F.col("recall") > F.col("r0")), between).otherwise(F.col("bytes").cast("double")))
    return rows.groupBy("method", "mode", "target").agg(F.min(F.when(F.col("recall") >= F.col("target"), F.col("bytes"))).alias("bytes"))


def reduction(sizes: DataFrame) -> DataFrame:
    """(method, target, sym_bytes, asym_bytes, reduction) from min_size rows."""
    wide = sizes.groupBy("method", "target").agg(
        F.max(F.when(F.col("mode") == "sym", F.col("bytes"))).alias("sym_bytes"), F.max(F.when(F.col("mode") == "asym", F.col("bytes"))).alias("asym_bytes")
    )
    return wide.withColumn("reduction", 1 - F.col("asym_bytes") / F.col("sym_bytes"))


def search_stats(steps, queries: int, family, dims: int, for_l2: bool = False) -> dict[str, float]:
    """Work of a search: word comparisons, weight additions, exact distances, and the
    bytes of a sketch beside those of a vector."""
    scan = steps.rows * queries
    asym_rows = {"sym": 0, "sym_asym": steps.first * queries, "asym_full": scan}.get(steps.mode, 0)
    return {
        "hamming_words": scan * -(-family.m // 32) if steps.mode != "asym_full" else 0,
        "weight_additions": asym_rows * family.m,
        "exact_distances": steps.second * queries,
        "sketch_bytes": family.size_bytes(for_l2),
        "vector_bytes": 4 * dims,
    }
