"""Near-duplicate vectors by iterative quantisation and multi-index Hamming tables.

A rotation is learned so that the signs of the rotated vectors make balanced binary
codes that keep angles.  Codes are cut into substrings, each with a table of its own.
A vector is filed under its substring and every one-bit change of it, so two vectors
whose substrings differ in at most two bits meet.  Of what meets, pairs whose whole
codes are too far apart fall, and the rest are reranked by the cosine of the original
vectors in double precision.

The number of codes (rotations from different starts) is chosen so that a pair exactly
at the threshold is missed with probability at most `miss`, taking bits to differ with
the probability of its angle; closer pairs are missed less.  The substring's length
grows with the logarithm of the row count, so tables keep few rows a bucket.  Buckets
over BLOCK rows are cut into blocks, and each two blocks are compared in a task of
their own.  Index rows hold a table key, a vector's number and one code word.

Vectors of each length that occurs are searched among themselves, with rotations of
their own.  Vectors that are null, zero or hold null or non-finite parts link with
nothing.  Equal vectors collapse before the search.  Repeated ids keep a row each, and a
null id links with nothing; empty tables give empty ones; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, connected_components, join_named, sent_along

#: Most vectors the rotation is fitted on, rows compared at once, and substring bits.
MAX_TRAINING_ROWS, BLOCK, LEAST_BITS = 20_000, 2_048, 16
CODE_BITS = 64
#: A table's key: its number above the bits of the meeting value.
MID_BITS = 48


def fit_rotation(x: np.ndarray, bits: int, seed: int, rounds: int = 30) -> np.ndarray:
    """(d, bits): principal axes of the unit rows, then the rotation that brings them
    closest to the corners of a cube (alternating signs and orthogonal fits)."""
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    _, axes = np.linalg.eigh(x.T @ x)
    axes = axes[:, ::-1][:, :bits]
    v = x @ axes
    r, _ = np.linalg.qr(np.random.default_rng(seed).standard_normal((axes.shape[1],) * 2))
    for _ in range(rounds):
        a, _, b = np.linalg.svd(np.where(v @ r >= 0, 1.0, -1.0).T @ v)
        r = (a @ b).T
    return axes @ r


def plan_tables(rows: int, bits: int, threshold: float, miss: float) -> tuple[int, int, int]:
    """(substring bits, tables a code, codes) for a miss rate at the threshold."""
    sub = min(bits, MID_BITS, max(LEAST_BITS, math.ceil(math.log2(max(2, rows)))))
    per = max(1, bits // sub)
    p = math.acos(max(-1.0, min(1.0, threshold))) / math.pi
    hit = sum(math.comb(sub, k) * p**k * (1 - p) ** (sub - k) for k in range(3))
    need = math.ceil(math.log(miss) / math.log(max(1e-12, 1 - hit))) if hit < 1 else 1
    return sub, per, max(1, math.ceil(need / per))


def _compare(batches: Iterator[pa.RecordBatch], sub: int, per: int, far: int) -> Iterator[pa.RecordBatch]:
    """Pairs of a bucket, or of two blocks of one, whose code words are near.  Among the
    tables of one code a pair is given once: by the first table it meets in, and there by
    the lesser meeting value."""
    mask = np.uint64((1 << sub) - 1)
    for batch in batches:
        a_out, b_out = [], []
        for key, xs, ys in zip(*(batch.column(i) for i in range(3)), strict=True):
            table, mid = key.as_py() >> MID_BITS, key.as_py() & ((1 << MID_BITS) - 1)
            xs, own = xs.as_py(), not ys.is_valid
            sides = (xs, xs if own else ys.as_py())
            ids = [np.array([r["node"] for r in rows], np.int64) for rows in sides]
            codes = [np.array([r["code"] for r in rows], np.int64).view(np.uint64) for rows in sides]
            shift = np.uint64(table % per * sub)
            for lo in range(0, len(ids[0]), 512):
                a, ca, b, cb = ids[0][lo : lo + 512], codes[0][lo : lo + 512], ids[1], codes[1]
                diff = ca[:, None] ^ cb[None, :]
                ok = np.bitwise_count(diff) <= far
                if own:
                    ok &= a[:, None] < b[None, :]
                for t in range(table % per):
                    ok &= np.bitwise_count((diff >> np.uint64(t * sub)) & mask) > 2
                i, j = np.nonzero(ok)
                if not len(i):
                    continue
                x, y = (ca[i] >> shift) & mask, (cb[j] >> shift) & mask
                z = x ^ y
                low = z & (~z + np.uint64(1))  # lowest differing bit
                one = np.bitwise_count(z) == 1
                least = np.where(z == 0, x, np.where(one, np.minimum(x, y), np.minimum(x ^ low, y ^ low)))
                keep = least == np.uint64(mid)
                p, q = a[i[keep]], b[j[keep]]
                a_out.append(np.minimum(p, q))
                b_out.append(np.maximum(p, q))
        cat = lambda v: pa.array(np.concatenate(v) if v else np.empty(0, np.int64))
        yield pa.RecordBatch.from_arrays([cat(a_out), cat(b_out)], names=["a", "b"])


def candidate_pairs(codes: DataFrame, sub: int, per: int, n_codes: int, far: int, scratch: Scratch) -> DataFrame:
    """Distinct pairs (a, b), a < b, of rows (node, codes) that meet in a table."""

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mask, flips = np.uint64((1 << sub) - 1), np.array([0, *(1 << i for i in range(sub))], np.uint64)
        for batch in batches:
            node = batch.column(0).to_numpy()
            code = np.array(batch.column(1).to_pylist(), np.int64).reshape(len(node), n_codes).view(np.uint64)
            rows = np.repeat(np.arange(len(node)), len(flips))
            for table in range(per * n_codes):
                word = code[:, table // per]
                mids = (((word >> np.uint64(table % per * sub)) & mask)[:, None] ^ flips[None, :]).ravel() | np.uint64(table << MID_BITS)
                yield pa.RecordBatch.from_arrays([pa.array(mids.view(np.int64)), pa.array(node[rows]), pa.array(word[rows].view(np.int64))], names=["key", "node", "code"])

    filed = codes.mapInArrow(spread, "key long, node long, code long")
    sizes = filed.groupBy("key").count()
    large = scratch.written(sizes.where(F.col("count") > BLOCK).select("key", F.ceil(F.col("count") / BLOCK).cast("int").alias("n")))
    row = F.struct("node", "code")
    if large.isEmpty():
        both = filed.groupBy("key").agg(F.collect_list(row).alias("x")).where(F.size("x") > 1)
        both = both.select("key", "x", F.lit(None).cast("array<struct<node:bigint,code:bigint>>").alias("y"))
    else:
        marked = filed.join(sent_along(large), "key", "left").withColumn("n", F.coalesce("n", F.lit(1)))
        placed = marked.withColumn("k", F.pmod(F.xxhash64("node"), F.col("n")).cast("int")).select("key", "node", "code", "k", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("o"))
        placed = placed.select("key", F.least("k", "o").alias("i"), F.greatest("k", "o").alias("j"), "k", row.alias("row"))
        both = placed.groupBy("key", "i", "j").agg(
            F.collect_list(F.when(F.col("k") == F.col("i"), F.col("row"))).alias("x"),
            F.when(F.col("i") != F.col("j"), F.collect_list(F.when(F.col("k") != F.col("i"), F.col("row")))).alias("y"),
        )
        both = both.where("size(x) > 1 or size(y) > 0").select("key", "x", "y")
    pairs = both.mapInArrow(lambda it: _compare(it, sub, per, far), "a long, b long")
    return pairs.distinct() if n_codes > 1 else pairs


def _searched(nodes: DataFrame, size: int, threshold: float, miss: float, seed: int, scratch: Scratch) -> DataFrame:
    """(h, n, n_links, component_id) of nodes (h, node, n, v), the different vectors of one
    length."""
    sample = nodes.orderBy(F.xxhash64("node"), "node").limit(MAX_TRAINING_ROWS).select("v").collect()
    x = np.array([r[0] for r in sample], np.float64)
    bits = min(CODE_BITS, size)
    sub, per, n_codes = plan_tables(nodes.count(), bits, threshold, miss)
    turns = [fit_rotation(x, bits, seed + c) for c in range(n_codes)]
    p = math.acos(max(-1.0, min(1.0, threshold))) / math.pi
    far = math.floor(bits * p + 4 * math.sqrt(bits * p * (1 - p)))

    def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            v = np.array(batch.column(1).to_pylist(), np.float64).reshape(len(batch), size)
            words = []
            for turn in turns:
                signs = np.zeros((len(v), 64), np.uint8)
                signs[:, :bits] = v @ turn >= 0
                words.append(np.packbits(signs, axis=1, bitorder="little").view("<u8").ravel())
            flat = np.stack(words, axis=1).astype(np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(len(v) + 1, dtype=np.int32) * n_codes), pa.array(flat.ravel()))],
                names=["node", "codes"],
            )

    codes = scratch.written(nodes.select("node", "v").mapInArrow(coded, "node long, codes array<long>"))
    pairs = candidate_pairs(codes, sub, per, n_codes, far, scratch)

    def dot(a, b):
        return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, z: s + z)

    norm = nodes.select("node", "v", "n", F.sqrt(dot("v", "v")).alias("norm"))
    left = norm.select(F.col("node").alias("a"), F.col("v").alias("va"), F.col("norm").alias("na"), F.col("n").alias("ca"))
    right = norm.select(F.col("node").alias("b"), F.col("v").alias("vb"), F.col("norm").alias("nb"), F.col("n").alias("cb"))
    links = scratch.written(
        pairs.join(left, "a").join(right, "b").where(dot("va", "vb") / (F.col("na") * F.col("nb")) >= threshold).select("a", "b", "ca", "cb")
    )
    degree = links.select(F.col("a").alias("node"), F.col("cb").alias("c")).unionAll(links.select(F.col("b").alias("node"), F.col("ca").alias("c")))
    degree = degree.groupBy("node").agg(F.sum("c").alias("others"))
    comps = scratch.hold(connected_components(links.select("a", "b")))
    return scratch.written(
        nodes.drop("v").join(degree, "node", "left").join(comps, "node", "left").select(
            "h", "n", (F.coalesce("others", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "node").alias("component_id")
        )
    )


def near_vectors(vectors: DataFrame, threshold: float = 0.9, miss: float = 0.03, id_col: str = "vec_id", vec_col: str = "embedding", seed: int = 1) -> DataFrame:
    """One row per vector: id_col, n_links (other rows linked directly), component_id
    (smallest id reachable), kept (id_col is that).  Every pair given has a cosine of at
    least `threshold`."""
    scratch = Scratch()
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v"))
    usable = (F.size("v") > 0) & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    rows = rows.withColumn("ok", F.coalesce(usable, F.lit(False)) & F.col("id").isNotNull())
    # a vector's two hashes stand for it wherever its parts are not needed
    h = F.struct(F.xxhash64("v").alias("p"), F.xxhash64(F.lit(7), "v").alias("q")).alias("h")
    good = rows.where("ok").select("id", h, "v")
    alone = rows.where("not ok").select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.col("id").isNotNull().alias("kept"))
    known = None
    sizes = sorted(r[0] for r in good.groupBy(F.size("v").alias("size")).count().select("size").collect())
    for size in sizes:
        nodes = scratch.written(good.where(F.size("v") == size).groupBy("h").agg(F.min("id").alias("node"), F.count("*").alias("n"), F.first("v").alias("v")))
        part = _searched(nodes, size, threshold, miss, seed, scratch)
        known = part if known is None else known.unionByName(part)
    if known is None:
        return alone.withColumnRenamed("id", id_col)
    linked = join_named(good.select("id", "h"), known, "h").select("id", "n_links", "component_id", (F.col("id") == F.col("component_id")).alias("kept"))
    return scratch.last(linked.unionAll(alone).withColumnRenamed("id", id_col))
