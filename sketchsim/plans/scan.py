"""One pass of a block of queries over a table, in numpy, with bounded lists per task.

Each task scores its rows against all queries of the block and keeps, for each query and
each way of scoring, the `keep` least; it emits no other row.  Ties are broken by id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Rows scored at once, the parts over which a query's list is ranked first, and queries
#: that a slice of an exact scan meets at once.
SLICE_ROWS, SALTS, QUERY_SLICE = 4_096, 16, 256
#: Of how many rows one tells how far the nearest ones are at most.
REACH_SHARE = 16


class Least:
    """The least (value, id) of each query, with what goes along, over what was offered.
    With `digits`, values are compared rounded to so many places."""

    def __init__(self, queries: int, keep: int, digits: int | None = None) -> None:
        self.keep, self.digits = keep, digits
        self.held: list[list[tuple[np.ndarray, ...]]] = [[] for _ in range(queries)]
        self.size = np.zeros(queries, np.int64)
        self.most = np.full(queries, np.inf)
        self.slack = 0.0 if digits is None else 10.0**-digits

    def offer(self, ids: np.ndarray, values: np.ndarray, *beside: np.ndarray, payload: np.ndarray | None = None) -> None:
        """values, beside: (rows, queries); a value that is not finite is no candidate."""
        good = values <= self.most + self.slack
        good &= np.isfinite(values)
        qs, at = np.nonzero(good.T)
        self.take(qs, ids[at], values[at, qs], *(b[at, qs] for b in beside), *([] if payload is None else [payload[at]]))

    def take(self, qs: np.ndarray, ids: np.ndarray, values: np.ndarray, *beside: np.ndarray) -> None:
        """The same for chosen rows, in the order of their queries `qs`."""
        if not len(qs):
            return
        if self.digits is not None:
            values = np.round(values, self.digits)
        ends = np.append(np.flatnonzero(np.diff(qs)) + 1, len(qs)).tolist()
        lo = 0
        for hi in ends:
            q = int(qs[lo])
            self.held[q].append((values[lo:hi], ids[lo:hi], *(b[lo:hi] for b in beside)))
            self.size[q] += hi - lo
            if self.size[q] > 2 * self.keep:
                self._cut(q)
            lo = hi

    def _cut(self, q: int) -> tuple[np.ndarray, ...]:
        parts = [np.concatenate(x) for x in zip(*self.held[q], strict=True)]
        order = np.lexsort((parts[1], parts[0]))[: self.keep]
        parts = tuple(x[order] for x in parts)
        self.held[q], self.size[q] = [parts], len(order)
        if len(order) == self.keep:
            self.most[q] = parts[0][-1]
        return parts

    def lists(self) -> Iterator[tuple[int, tuple[np.ndarray, ...]]]:
        for q in range(len(self.held)):
            if self.held[q]:
                yield q, self._cut(q)


def marked(good: np.ndarray, always: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The places (row, column) of a matrix that are set, row by row; columns `always`
    count as set.  Most of it is taken to be empty, and looked at eight cells at a time."""
    if always is not None and always.any():
        good[:, always] = True
    flat = good.ravel()
    if flat.size % 8 == 0:
        words = np.flatnonzero(flat.view(np.uint64))
        if 8 * len(words) < flat.size // 4:
            at = (8 * words[:, None] + np.arange(8)).ravel()
            return np.divmod(at[flat[at]], good.shape[1])
    return np.divmod(np.flatnonzero(flat), good.shape[1])


def ranked(of: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, rank): ranks from 0 by value (to nine places) and order of arrival among
    the same `of`.  Sorted as one number each where these fit."""
    places, most = max(1, int(len(of) - 1).bit_length()), float(values.max(initial=0.0))
    left = 64 - places - int(of.max(initial=0)).bit_length()
    if values.min(initial=0.0) >= 0 and most * 1e9 + 1 < 2.0 ** min(left, 62):
        key = (of.astype(np.uint64) << np.uint64(64 - int(of.max(initial=0)).bit_length())) if of.any() else np.zeros(len(of), np.uint64)
        key |= (np.rint(values * 1e9).astype(np.uint64) << np.uint64(places)) | np.arange(len(of), dtype=np.uint64)
        key.sort()
        order = (key & np.uint64((1 << places) - 1)).astype(np.int64)
    else:
        order = np.lexsort((np.arange(len(of)), values, of))
    of = of[order]
    return order, np.arange(len(of)) - np.searchsorted(of, of)


class Shortlists:
    """The `keep` least (value to nine places, place) of each query, offered in the order
    of their places.  The lists of all queries lie in one table and are cut together.
    Values are `step` apart at least."""

    def __init__(self, queries: int, keep: int, step: float = 1e-9) -> None:
        self.step, self.keep, self.queries, self.held, self.size, self.base = step, keep, queries, [], 0, 0
        self.most = np.full(queries, np.inf)
        self.open = np.ones(queries, bool)
        self.own = self.own_end = np.zeros(queries, np.int64)

    def without(self, own: np.ndarray, own_end: np.ndarray) -> None:
        """Leaves the places own up to own_end of each query out."""
        self.own, self.own_end = own, own_end

    def expect(self, most: np.ndarray) -> None:
        """Takes no value over `most`; `short` says which lists that has left short."""
        self.most, self.open = most + self.step, ~np.isfinite(most)

    def offer(self, of: np.ndarray, places: np.ndarray, values: np.ndarray, beside: np.ndarray | None = None) -> None:
        """Values that are not finite are no candidates; nor is one that ties with the
        last of a full list, as its place comes later."""
        values = np.round(values, 9)
        good = (values < self.most[of]) & ((places < self.own[of]) | (places >= self.own_end[of]))
        if good.any():
            self.held.append((of[good], places[good], values[good], *(() if beside is None else (beside[good],))))
            self.size += len(self.held[-1][0])
            if self.size > max(self.base, self.keep * self.queries) * 1.5:
                self._cut()

    def _cut(self) -> tuple[np.ndarray, np.ndarray]:
        table = [np.concatenate(x) for x in zip(*self.held, strict=True)]
        order, rank = ranked(table[0], table[2])
        some = rank < self.keep
        order, rank = order[some], rank[some]
        self.held = [tuple(x[order] for x in table)]
        last = rank == self.keep - 1
        of, _, values = self.held[0][:3]
        self.most[of[last]], self.open[of[last]] = values[last], False
        self.size = self.base = len(order)
        return order, rank

    def lists(self) -> tuple[np.ndarray, ...]:
        """(queries, places, values, what goes along or None, rank from 0), by rank."""
        if not self.held:
            none = np.zeros(0, np.int64)
            return none, none, none.astype(float), none.astype(float), none
        _, rank = self._cut()
        return *self.held[0][:3], self.held[0][3] if len(self.held[0]) > 3 else None, rank

    def short(self) -> np.ndarray:
        """Queries that may have had more in their list, but for `expect`; after `lists`."""
        count = np.bincount(self.held[0][0], minlength=self.queries) if self.held else np.zeros(self.queries, np.int64)
        return np.flatnonzero((count < self.keep) & ~self.open)


def packed(col: pa.Array) -> np.ndarray:
    """A column of packed sketches of one length, as (rows, bytes)."""
    return np.frombuffer(b"".join(col.to_pylist()), np.uint8).reshape(len(col), -1)


def scan_top(
    data: DataFrame, column: str, query_ids: list[int], score: Callable[[pa.Array], Iterable[tuple[str, np.ndarray]]], keep: int, with_payload: bool = False
) -> DataFrame:
    """(way, query_id, vec_id, value, beside[, column], rk): for each way and query the `keep`
    rows of data (vec_id, column) with the least value, ranked over all tasks.

    score: gives, for a slice of the column, each way's name, (rows, queries) values and,
    if wanted, as many values that go along beside them."""
    ids_of = np.array(query_ids, np.int64)
    data = data.select("vec_id", column)
    carried = f", {column} {data.schema[column].dataType.simpleString()}" if with_payload else ""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least: dict[str, Least] = {}
        for batch in batches:
            for lo in range(0, len(batch), SLICE_ROWS):
                ids, col = batch.column(0).slice(lo, SLICE_ROWS).to_numpy(), batch.column(1).slice(lo, SLICE_ROWS)
                own = ids[:, None] == ids_of[None, :]
                payload = np.array(col.to_pylist(), object) if with_payload else None
                for way, values, *beside in score(col):
                    values = values.astype(np.float64)
                    values[own] = np.inf
                    if way not in least:
                        least[way] = Least(len(ids_of), keep)
                    least[way].offer(ids, values, beside[0] if beside else np.full(values.shape, np.nan), payload=payload)
        for way, lists in least.items():
            for q, (values, ids, beside, *rest) in lists.lists():
                cols = [pa.array([way] * len(ids), pa.string()), pa.array(np.full(len(ids), ids_of[q])), pa.array(ids), pa.array(values), pa.array(beside)]
                if rest:
                    cols.append(pa.array(rest[0].tolist(), batch.schema.field(1).type))
                yield pa.RecordBatch.from_arrays(cols, names=["way", "query_id", "vec_id", "value", "beside", *([column] if rest else [])])

    found = data.mapInArrow(run, "way string, query_id long, vec_id long, value double, beside double" + carried)
    # two ranks: the second meets at most SALTS * keep rows of a query
    for by in (["way", "query_id", F.pmod("vec_id", F.lit(SALTS))], ["way", "query_id"]):
        order = Window.partitionBy(*by).orderBy("value", "vec_id")
        found = found.withColumn("rk", F.row_number().over(order)).where(F.col("rk") <= keep)
    return found


class _Steps:
    """Vectors rounded to whole steps from 0 to 255, and what a row loses by that, for a
    bound of L1 distances that is never over them."""

    def __init__(self, q: np.ndarray) -> None:
        sound = q[np.isfinite(q).all(axis=1)]
        self.lo = sound.min(axis=0, initial=np.inf) if len(sound) else np.zeros(q.shape[1])
        self.step = (float(np.quantile(sound - self.lo, 0.995)) / 255 if len(sound) else 0.0) or 1.0
        self.q = self.rounded(q)

    def rounded(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(parts, rows) steps, their sums, and the loss in steps."""
        exact = (x - self.lo) / self.step
        steps = np.clip(np.rint(exact), 0, 255)
        return np.ascontiguousarray(steps.T.astype(np.uint8)), steps.sum(axis=1), np.abs(exact - steps).sum(axis=1)

    def near(self, rows: tuple[np.ndarray, np.ndarray, np.ndarray], part: slice, most: np.ndarray) -> np.ndarray:
        """(rows, queries): where the distance may be no more than `most`."""
        (x, x_sum, x_loss), (q, q_sum, q_loss) = rows, (self.q[0][:, part], self.q[1][part], self.q[2][part])
        least = np.empty((x.shape[1], q.shape[1]), np.uint8)
        common = np.zeros(least.shape, np.uint16 if len(x) < 257 else np.uint32)
        for k in range(len(x)):
            np.minimum(x[k][:, None], q[k], out=least)
            common += least
        # a distance is both sums less twice the common steps
        own, of = (x_sum - x_loss) / 2, (q_sum - q_loss - most / self.step) / 2
        return common.astype(np.float32) - (own - 1e-6 * np.abs(own))[:, None].astype(np.float32) >= (of - 1e-6 * np.abs(of) - 0.1).astype(np.float32)


def reach(data: DataFrame, query_ids: list[int], q: np.ndarray, k: int, metric: str = "l2") -> np.ndarray:
    """A distance for each query within which its k nearest rows lie: that of the k-th of
    one row in REACH_SHARE, or infinite if there are less.  As a list is found anew in each
    task, there are as many times fewer of them, but enough for all cores."""
    some = data.where(F.pmod(F.xxhash64("vec_id"), F.lit(REACH_SHARE)) == 0)
    some = some.coalesce(max(data.sparkSession.sparkContext.defaultParallelism, some.rdd.getNumPartitions() // REACH_SHARE))
    far = exact_top(some, query_ids, q, k, metric).where(F.col("rk") == k).select("query_id", "d").toArrow()  # a number a query
    known = dict(zip(far.column(0).to_pylist(), far.column(1).to_pylist(), strict=True))
    return np.array([known.get(i, np.inf) for i in query_ids])


def exact_top(
    data: DataFrame, query_ids: list[int], q: np.ndarray, k: int, metric: str = "l2", digits: int | None = None, within: np.ndarray | None = None
) -> DataFrame:
    """(query_id, vec_id, d, rk): the k nearest rows of data (vec_id, vec) to each query
    by the true distance, to `digits` places where given.  `within`: distances (see
    `reach`) that say from the first row on what is too far, else each task finds out.

    L2 and cosine distances of a slice come from products of matrices, L1 distances from
    parts rounded to a byte; both only say which pairs may be among the nearest, and those
    are measured by themselves."""
    ids_of, n = np.array(query_ids, np.int64), q.shape[1]
    q_square = (q * q).sum(axis=1)
    steps = _Steps(q) if metric == "l1" else None

    def near(x: np.ndarray, most: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(query places, row places, distances) of what may be no farther than `most`."""
        square = (x * x).sum(axis=1)
        rounded = steps.rounded(x) if steps else None
        for first in range(0, len(q), QUERY_SLICE):
            part = slice(first, first + QUERY_SLICE)
            if metric == "l1":
                good = steps.near(rounded, part, most[part] + 1e-6)
            elif metric == "l2":
                dots = x @ q[part].T
                dots -= (square * (0.5 - 5e-13))[:, None]
                good = dots >= q_square[part] * (0.5 - 5e-13) - (most[part] + 1e-6) ** 2 / 2
            else:
                with np.errstate(divide="ignore", invalid="ignore"):
                    good = 1 - x @ q[part].T / np.sqrt(square[:, None] * q_square[part]) <= most[part] + 1e-6
            at, qs = marked(good)
            by_query = np.argsort(qs, kind="stable")
            qs, at = qs[by_query] + first, at[by_query]
            for lo in range(0, len(qs), 32_768):
                j, i = qs[lo : lo + 32_768], at[lo : lo + 32_768]
                if metric == "l1":
                    yield j, i, np.abs(x[i] - q[j]).sum(axis=1)
                elif metric == "l2":
                    gap = x[i] - q[j]
                    yield j, i, np.sqrt(np.einsum("ij,ij->i", gap, gap))
                else:
                    yield j, i, 1 - np.einsum("ij,ij->i", x[i], q[j]) / (np.sqrt(square[i]) * np.sqrt(q_square[j]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least = Least(len(ids_of), k, digits)
        if within is not None:
            least.most = within.copy()
        for batch in batches:
            for lo in range(0, len(batch), SLICE_ROWS // 4):
                part = batch.slice(lo, SLICE_ROWS // 4)
                ids = part.column(0).to_numpy()
                x = part.column(1).flatten().to_numpy(zero_copy_only=False).reshape(len(part), n)
                for j, i, d in near(x, least.most):
                    other = (ids[i] != ids_of[j]) & np.isfinite(d)
                    least.take(j[other], ids[i][other], d[other])
        for j, (values, ids) in least.lists():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), ids_of[j])), pa.array(ids), pa.array(values)], names=["query_id", "vec_id", "d"])

    found = data.select("vec_id", "vec").mapInArrow(run, "query_id long, vec_id long, d double")
    order = Window.partitionBy("query_id").orderBy("d", "vec_id")
    return found.withColumn("rk", F.row_number().over(order)).where(F.col("rk") <= k)


def dealt_keys(spark: SparkSession, parts: int) -> list[int]:
    """For each of `parts` hash partitions, a number that Spark deals to it."""
    rows = spark.range(64 * parts).select("id", F.pmod(F.hash("id"), F.lit(parts)).alias("part")).groupBy("part").agg(F.min("id").alias("id")).collect()
    known = {r.part: r.id for r in rows}
    return [known.get(i, 64 * parts + i) for i in range(parts)]


def hamming_scorer(query_bits: np.ndarray) -> Callable[[pa.Array], Iterable[tuple[str, np.ndarray]]]:
    """`sym`: differing bits of packed sketches from the queries' (queries, m) bits."""
    own = np.packbits(query_bits, axis=1, bitorder="little")

    def score(col: pa.Array) -> np.ndarray:
        x = packed(col)
        out = np.zeros((len(x), len(own)), np.int64)
        for k in range(own.shape[1]):  # a byte at a time: no array of rows x queries x bytes
            out += np.bitwise_count(x[:, k, None] ^ own[None, :, k])
        yield "sym", out

    return score


def table_scorer(tables: np.ndarray) -> Callable[[pa.Array], Iterable[tuple[str, np.ndarray]]]:
    """`asym`: asymmetric estimates of packed sketches from the queries' byte tables: a look-up for
    each byte of a sketch."""
    by_byte = np.ascontiguousarray(tables.transpose(1, 2, 0))  # (byte, its value, query)

    def score(col: pa.Array) -> np.ndarray:
        x = packed(col)
        out = np.zeros((len(x), tables.shape[0]))
        for k in range(x.shape[1]):
            out += by_byte[k][x[:, k]]
        yield "asym", out

    return score
