"""Nearest neighbours by exact scan and by staged filtering.

Queries are a stated set: they travel to the data in blocks whose size is checked, and
every data row meets every query once.  `filter_search` scans packed sketches in numpy,
with byte tables for the asymmetric stage, and each task emits at most its list of each
query (see scan.py).  `filter_native` says the same in expressions: for integer Hamming
distances it first counts rows by (query, distance), at most m + 1 counters a query and
task, the least sufficient radius follows, and a second pass lets only rows within it on.
Ties are broken by id everywhere.  A query's own row is not its neighbour.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import expr
from ..operators import estimators as est
from . import scan

#: Queries sent along at once, and the bytes that a block of them may take.
QUERY_BLOCK, BLOCK_BYTES = 500, 64_000_000
MODES = ("sym", "sym_asym", "asym_full")


@dataclass(frozen=True)
class SearchPlan:
    """Sizes of the stages after clamping to the data."""

    rows: int
    queries: int
    k: int
    first: int
    second: int
    mode: str

    @property
    def filter_ratio(self) -> float:
        """Share of the data that is reranked; 1 means the filter did nothing."""
        return self.second / self.rows if self.rows else 1.0

    @property
    def first_ratio(self) -> float:
        return self.first / self.rows if self.rows else 1.0

    def explain(self) -> str:
        return f"{self.mode}: {self.rows} rows x {self.queries} queries -> {self.first} -> {self.second} -> {self.k} (ratio {self.filter_ratio:.4f})"


def plan(rows: int, queries: int, k: int = 100, t: int = 20, t2: int = 10, mode: str = "sym_asym") -> SearchPlan:
    if mode not in MODES and mode != "proj":
        raise ValueError(f"mode is one of {MODES} or proj")
    second = min(rows, t * k)
    return SearchPlan(rows, queries, min(k, rows), min(rows, t2 * t * k) if mode == "sym_asym" else second, second, mode)


def top(df: DataFrame, value: str, k: int, rank: str = "rk") -> DataFrame:
    """The k least of each query; Spark prunes to k a task before the shuffle."""
    order = Window.partitionBy("query_id").orderBy(F.col(value), F.col("vec_id"))
    return df.withColumn(rank, F.row_number().over(order)).where(F.col(rank) <= k)


def blocks(queries: DataFrame, dims: int) -> list[DataFrame]:
    """Queries in blocks that are safe to broadcast: at most QUERY_BLOCK rows and
    BLOCK_BYTES bytes, cut by rank of the id's hash."""
    count = queries.count()
    size = max(1, min(QUERY_BLOCK, BLOCK_BYTES // max(1, 64 * dims)))
    n = -(-count // size)
    if n <= 1:
        return [queries]
    dealt = [queries.where(F.pmod(F.xxhash64("query_id"), F.lit(2 * n)) == i) for i in range(2 * n)]
    if max(x.count() for x in dealt) > size:  # the hash deals unevenly: cut by rank instead
        ranked = queries.withColumn("block", F.floor((F.row_number().over(Window.orderBy("query_id")) - 1) / size))
        return [ranked.where(F.col("block") == i).drop("block") for i in range(n)]
    return dealt


def held_blocks(queries: DataFrame, bytes_each: int, most: int = QUERY_BLOCK) -> Iterator[tuple[list[int], np.ndarray]]:
    """(ids, vectors) of queries (query_id, vec), a block of bounded size at a time: at
    most `most` rows and BLOCK_BYTES bytes."""
    size, ids, rows = max(1, min(most, BLOCK_BYTES // max(1, bytes_each))), [], []
    for r in queries.select("query_id", "vec").orderBy("query_id").toLocalIterator():
        ids.append(r[0])
        rows.append(np.array(r[1], np.float64))
        if len(ids) == size:
            yield ids, np.array(rows, np.float64)
            ids, rows = [], []
    if ids:
        yield ids, np.array(rows, np.float64)


def _meet(data: DataFrame, queries: DataFrame) -> DataFrame:
    return data.join(F.broadcast(queries), F.col("vec_id") != F.col("query_id"))


def exact_knn(data: DataFrame, queries: DataFrame, k: int = 100, metric: str = "l2") -> DataFrame:
    """(query_id, vec_id, d, rk) by the true distance of every pair.

    data: (vec_id, vec); queries: (query_id, vec)."""
    q = queries.select("query_id", F.col("vec").alias("q_vec"))
    out = None
    for part in blocks(q, 256):
        near = top(_meet(data.select("vec_id", "vec"), part).select("query_id", "vec_id", expr.METRICS[metric]("vec", "q_vec").alias("d")), "d", k)
        out = near if out is None else out.unionAll(near)
    return out.select("query_id", "vec_id", "d", "rk")


def nearest(vectors: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """`exact_knn` in numpy; pairs without a distance are left out."""
    out = None
    for ids, x in held_blocks(queries, 256 * 8, most=BLOCK_BYTES):
        near = scan.exact_top(vectors, ids, x, k, metric)
        out = near if out is None else out.unionAll(near)
    return queries.sparkSession.createDataFrame([], "query_id long, vec_id long, d double, rk int") if out is None else out


def rerank(candidates: DataFrame, vectors: DataFrame, queries: DataFrame, k: int, metric: str) -> DataFrame:
    """Exact distances of the candidates only; the vector store is joined on its key, and
    on its bucket too where both sides carry one, so whole buckets are left unread."""
    keys = ["vec_id"] + (["vec_bucket"] if "vec_bucket" in candidates.columns and "vec_bucket" in vectors.columns else [])
    q = queries.select("query_id", F.col("vec").alias("q_vec"))
    joined = candidates.select("query_id", *keys).join(vectors.select(*keys, "vec"), keys).join(F.broadcast(q), "query_id")
    return top(joined.select("query_id", "vec_id", expr.METRICS[metric]("vec", "q_vec").alias("d")), "d", k).select("query_id", "vec_id", "d", "rk")


def within_radius(scored: DataFrame, keep: int) -> DataFrame:
    """Rows of (query_id, vec_id, ham, ...) among the `keep` least of their query, by a
    count of distances first."""
    counts = scored.groupBy("query_id", "ham").count()
    running = F.sum("count").over(Window.partitionBy("query_id").orderBy("ham"))
    radius = counts.withColumn("upto", running).where((F.col("upto") - F.col("count")) < keep).groupBy("query_id").agg(F.max("ham").alias("radius"))
    near = scored.join(F.broadcast(radius), "query_id").where(F.col("ham") <= F.col("radius")).drop("radius")
    return top(near, "ham", keep)


def filter_search(
    vectors: DataFrame, sketches: DataFrame, queries: DataFrame, family, k: int = 100, t: int = 20, t2: int = 10,
    mode: str = "sym_asym", metric: str = "l2", reranked: bool = True,
) -> DataFrame:
    """Two-step (`sym`, `asym_full`) or three-step (`sym_asym`) search.

    vectors: (vec_id, vec); sketches: (vec_id, sketch), packed, with vec_bucket where it is
    a store; queries: (query_id, vec).  Only `sketch` of the sketch store is scanned;
    vectors are looked up for the shortlist.  With reranked=False, the result is the order
    of the sketch distances (column d)."""
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}")
    last, out = t * k if reranked else k, None
    for ids, x in held_blocks(queries, 256 * family.m // 8 * 8):
        bits = family.numpy_bits(x)
        if mode == "asym_full":
            short = scan.scan_top(sketches, "sketch", ids, scan.table_scorer(est.byte_tables(x, family)), last)
            short = short.withColumnRenamed("value", "d")
        else:
            first = t2 * t * k if mode == "sym_asym" else last
            short = scan.scan_top(sketches, "sketch", ids, scan.hamming_scorer(bits), first, mode == "sym_asym")
            short = short.withColumn("d", F.col("value") / F.lit(float(family.m)))
            if mode == "sym_asym":
                short = top(_asym_of(short, est.byte_tables(x, family), ids), "d", last)
        if reranked:
            block = queries.sparkSession.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x, strict=True)], "query_id long, vec array<double>")
            short = rerank(_bucketed(short, vectors), vectors, block, k, metric)
        short = short.select("query_id", "vec_id", "d", "rk")
        out = short if out is None else out.unionAll(short)
    return queries.sparkSession.createDataFrame([], "query_id long, vec_id long, d double, rk int") if out is None else out


def _asym_of(candidates: DataFrame, tables: np.ndarray, ids: list[int]) -> DataFrame:
    """(query_id, vec_id, d): each candidate's sketch against its own query's tables."""
    place = {q: i for i, q in enumerate(ids)}

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            if not len(batch):
                continue
            x = scan.packed(batch.column(2))
            q = np.array([place[i] for i in batch.column(0).to_pylist()])
            d = np.zeros(len(x))
            for k in range(x.shape[1]):
                d += tables[q, k, x[:, k]]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(d)], names=["query_id", "vec_id", "d"])

    return candidates.select("query_id", "vec_id", "sketch").mapInArrow(run, "query_id long, vec_id long, d double")


def _bucketed(candidates: DataFrame, vectors: DataFrame) -> DataFrame:
    """Candidates with the bucket of their id where the vector store is cut by it, so that
    dynamic pruning leaves whole buckets unread."""
    from ..sources.store import bucket

    n = getattr(vectors, "_sketchsim_buckets", None)
    return candidates.select("query_id", "vec_id", bucket(n)) if n else candidates


def filter_native(
    vectors: DataFrame, sketches: DataFrame, queries: DataFrame, family, k: int = 100, t: int = 20, t2: int = 10,
    mode: str = "sym_asym", metric: str = "l2", reranked: bool = True, estimate: Column | None = None,
) -> DataFrame:
    """`filter_search` in expressions, over sketches (vec_id, words) and what else.

    `estimate` may replace the ranking value of the last filter by an expression over est,
    weight_total, norm and q_norm."""
    q = est.query_table(queries, family).drop("table")
    if "q_norm" not in q.columns:
        q = q.withColumn("q_norm", expr.norm("vec"))
    steps = plan(sketches.count(), 0, k, t, t2, mode)
    out = None
    for part in blocks(q, 16 * family.m):
        pairs = _meet(sketches, part.drop("vec"))
        if mode in ("sym", "sym_asym"):
            pairs = pairs.withColumn("ham", expr.hamming("words", "q_words"))
            pairs = within_radius(pairs, steps.first).drop("rk")
            pairs = pairs.withColumn("est", F.col("ham") / F.lit(float(family.m)))
        if mode != "sym":
            pairs = pairs.withColumn("est", est.asym(expr.words_to_bits("words", family.m), "q_bits", "weights", family.m))
        if estimate is not None:
            pairs = pairs.withColumn("est", estimate)
        short = top(pairs, "est", steps.second if reranked else k)
        short = rerank(short.drop("rk"), vectors, part, k, metric) if reranked else short.select("query_id", "vec_id", F.col("est").alias("d"), "rk")
        out = short if out is None else out.unionByName(short)
    return out


def projection_search(vectors: DataFrame, queries: DataFrame, projection, k: int = 100, t: int = 20, metric: str = "l2") -> DataFrame:
    """Filtering by distances of projected vectors, then exact reranking."""
    data, out = vectors.select("vec_id", projection.column("vec").alias("vec")), None
    for ids, x in held_blocks(queries, 8 * len(projection.center)):
        short = scan.exact_top(data, ids, (x - projection.center) @ projection.axes.T, t * k)
        block = queries.sparkSession.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x, strict=True)], "query_id long, vec array<double>")
        short = rerank(short, vectors, block, k, metric)
        out = short if out is None else out.unionAll(short)
    return queries.sparkSession.createDataFrame([], "query_id long, vec_id long, d double, rk int") if out is None else out
