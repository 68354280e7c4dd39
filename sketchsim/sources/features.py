"""Vector sets from the given tables: (vec_id, vec array<double>)."""

from __future__ import annotations

import hashlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import expr
from ..sketching import lists, matrix


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checked(df: DataFrame, n: int, vec: str = "vec") -> DataFrame:
    """Rows whose vector has n finite parts; others are left out (see `rejected`)."""
    ok = F.coalesce((F.size(vec) == n) & F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False))
    return df.where(ok)


def rejected(df: DataFrame, n: int, vec: str = "vec") -> DataFrame:
    """How many rows `checked` leaves out, by reason."""
    why = (
        F.when(F.col(vec).isNull(), "null")
        .when(F.size(vec) != n, "size")
        .when(F.exists(vec, lambda x: x.isNull()), "null part")
        .when(F.exists(vec, lambda x: F.isnan(x) | (F.abs(x) == float("inf"))), "not finite")
    )
    return df.select(why.alias("reason")).where("reason is not null").groupBy("reason").count()


def emb64(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("vec"))
    return checked(rows, 64)


def _dense(counts: DataFrame, n: int, unit: bool) -> DataFrame:
    """(vec_id, bucket, c) to dense vectors, normalised where `unit`."""
    filled = F.map_from_entries(F.collect_list(F.struct("bucket", F.col("c").cast("double"))))
    dense = counts.groupBy("vec_id").agg(filled.alias("m"))
    vec = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.coalesce(F.try_element_at("m", i.cast("long")), F.lit(0.0)))
    out = dense.select("vec_id", vec.alias("vec"))
    if not unit:
        return out
    return out.withColumn("size", expr.norm("vec")).select("vec_id", F.transform("vec", lambda x: x / F.col("size")).alias("vec"))


def _bucket(word: Column, n: int) -> Column:
    return F.pmod(F.conv(F.substring(F.md5(word), 1, 13), 16, 10).cast("bigint"), F.lit(n)).cast("long")


def _bucket_of(word: str, n: int) -> int:
    """The same for one word, in Python."""
    return int(hashlib.md5(word.encode()).hexdigest()[:13], 16) % n


class _Words:
    """Counts of a text's words, a column for each md5 bucket; a word is hashed once a task."""

    def __init__(self, n: int) -> None:
        self.n, self.known = n, {}

    def counts(self, texts: list[str]) -> np.ndarray:
        out, known = np.zeros((len(texts), self.n)), self.known
        for row, text in zip(out, texts, strict=True):
            for w, c in Counter(text.split(" ")).items():
                if w:
                    at = known.get(w)
                    if at is None:
                        if len(known) >= MOST_KNOWN:
                            known.clear()
                        at = known[w] = _bucket_of(w, self.n)
                    row[at] += c
        return out


class _Trigrams:
    """The same for runs of three characters.  Characters get numbers as they come; while
    there are at most LETTERS of them, a run's bucket stands in a table."""

    def __init__(self, n: int) -> None:
        self.n, self.number, self.letters = n, np.zeros(0x110000, np.int64), [""]

    def _hashed(self, codes: np.ndarray) -> np.ndarray:
        size = len(self.letters)
        return np.array([_bucket_of(self.letters[c // size**2] + self.letters[c // size % size] + self.letters[c % size], self.n) for c in codes.tolist()], np.int16)

    def counts(self, texts: list[str]) -> np.ndarray:
        points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        new = np.flatnonzero(np.bincount(points, minlength=1))
        for c in new[self.number[new] == 0].tolist():
            self.number[c] = len(self.letters)
            self.letters.append(chr(c))
        sizes = np.array([len(x) for x in texts], np.int64)
        x, size = self.number[points], len(self.letters)
        codes = (x[:-2] * size + x[1:-1]) * size + x[2:]
        text_of = np.repeat(np.arange(len(texts)), sizes)[: len(codes)]
        codes_in = np.arange(len(codes)) + 2 < sizes.cumsum()[text_of]  # not over the end of its text
        codes, text_of = codes[codes_in], text_of[codes_in]
        if size <= LETTERS:
            if getattr(self, "wide", 0) != size:
                self.wide, self.table = size, np.full(size**3, -1, np.int16)
            at = self.table[codes]
            if (at < 0).any():
                fresh = np.unique(codes[at < 0])
                self.table[fresh] = self._hashed(fresh)
                at = self.table[codes]
        else:
            distinct, place = np.unique(codes, return_inverse=True)
            at = self._hashed(distinct)[place]
        return np.bincount(text_of * self.n + at, minlength=len(texts) * self.n).reshape(len(texts), self.n).astype(float)


#: Words that a task remembers, characters whose runs stand in a table, and the most
#: characters of texts that are counted at once (a longer text by itself).
MOST_KNOWN, LETTERS, SLICE_CHARS = 200_000, 256, 2_000_000


def _hashed(texts: DataFrame, n: int, unit: bool, kind: type) -> DataFrame:
    """(vec_id, vec) of texts (vec_id, text); the rows of one id are added up, and an id
    without a count is left out."""

    def run(batches):
        counter = kind(n)
        for batch in batches:
            ids, held, chars, lo = batch.column(0), batch.column(1).to_pylist(), 0, 0
            for hi in range(1, len(held) + 1):
                chars += len(held[hi - 1])
                if chars > SLICE_CHARS or hi == len(held):
                    made = counter.counts(held[lo:hi])
                    some = made.any(axis=1)
                    yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo).filter(pa.array(some)), lists(made[some])], names=["vec_id", "c"])
                    chars, lo = 0, hi

    lowered = texts.select(F.col("vec_id").cast("long").alias("vec_id"), F.lower("text").alias("text")).where("text is not null")
    counted = lowered.mapInArrow(run, "vec_id long, c array<double>").groupBy("vec_id").agg(F.collect_list("c").alias("l"))
    added = "CASE WHEN size(l) = 1 THEN l[0] ELSE aggregate(slice(l, 2, size(l)), l[0], (a, b) -> zip_with(a, b, (x, y) -> x + y)) END"
    out = counted.select("vec_id", F.expr(added).alias("vec"))
    if not unit:
        return out

    def normalise(batches):
        for batch in batches:
            x = matrix(batch.column(1), n)
            yield pa.RecordBatch.from_arrays([batch.column(0), lists(x / np.sqrt((x * x).sum(axis=1, keepdims=True)))], names=["vec_id", "vec"])

    return out.mapInArrow(normalise, "vec_id long, vec array<double>")


def hashed_words(texts: DataFrame, n: int = 128, unit: bool = True) -> DataFrame:
    """Word counts in n md5 buckets.  texts: (vec_id, text)."""
    return _hashed(texts, n, unit, _Words)


def hashed_trigrams(texts: DataFrame, n: int = 128, unit: bool = True) -> DataFrame:
    """Character trigram counts in n md5 buckets."""
    return _hashed(texts, n, unit, _Trigrams)


def doc128(spark: SparkSession, sf_dir: str, unit: bool = True) -> DataFrame:
    return hashed_words(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("vec_id"), "text"), unit=unit)


def tri128(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hashed_trigrams(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("vec_id"), "text"))


def bench128(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hashed_words(table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("vec_id"), "text"))


def page128(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.regexp_replace("html", "<[^>]*>", " ")
    return hashed_words(table(spark, sf_dir, "pages").select(F.col("page_id").alias("vec_id"), text.alias("text")))


def _kinds() -> np.ndarray:
    """A bit for each kind that a character is of: vowel, blank, capital, digit or stop."""
    out = np.zeros(128, np.uint8)
    for bit, kept in enumerate(("aeiouAEIOU", " ", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789.,;:!?")):
        out[[ord(c) for c in kept]] |= 1 << bit
    return out


def _windows(texts: list[str]) -> np.ndarray:
    """(texts, 192): shares of the four kinds, mean and spread of the character codes in
    each of 32 windows.  Sums are whole numbers, so any order of adding gives the same."""
    points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    sizes = np.array([len(x) for x in texts], np.int64)
    codes = points.astype(np.int64)
    kinds = np.where(points < 128, _kinds()[np.minimum(points, 127)], 0)
    w = np.minimum(32, sizes)[:, None]
    lo = (sizes.cumsum() - sizes)[:, None] + np.arange(32) * (sizes[:, None] - w) // 31

    def inside(x: np.ndarray) -> np.ndarray:
        sums = np.concatenate([[0], x.cumsum(dtype=np.int64)])
        return (sums[lo + w] - sums[lo]).astype(np.float64)

    out = np.empty((len(texts), 32, 6))
    for bit in range(4):
        out[:, :, bit] = inside((kinds >> bit) & 1) / w
    mean = inside(codes) / w
    out[:, :, 4] = mean / 128
    out[:, :, 5] = np.sqrt(np.maximum(inside(codes * codes) / w - mean * mean, 0.0)) / 128
    return out.reshape(len(texts), 192)


def conv192(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six numbers of each of 32 evenly laid windows along a turn's text."""
    rows = table(spark, sf_dir, "conversations").where(F.length("text") > 0)
    rows = rows.select((F.col("conv_id") * 1000 + F.col("turn")).cast("long").alias("vec_id"), "text")

    def run(batches):
        for batch in batches:
            ids, held, chars, lo = batch.column(0), batch.column(1).to_pylist(), 0, 0
            for hi in range(1, len(held) + 1):
                chars += len(held[hi - 1])
                if chars > SLICE_CHARS or hi == len(held):
                    yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), lists(_windows(held[lo:hi]))], names=["vec_id", "vec"])
                    chars, lo = 0, hi

    return rows.mapInArrow(run, "vec_id long, vec array<double>")


EVENT_SLICES, EVENT_START, EVENT_DAYS = 32, "2024-01-01", 30


def user192(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per user and time slice: counts of the five event types and the mean value."""
    events = table(spark, sf_dir, "events")
    kinds = ("click", "view", "purchase", "signup", "error")
    step = EVENT_DAYS * 86400 / EVENT_SLICES
    at = F.floor((F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lit(EVENT_START + " 00:00:00"))) / F.lit(step))
    rows = events.select("user_id", F.greatest(F.lit(0), F.least(F.lit(EVENT_SLICES - 1), at)).cast("long").alias("slice"), "event_type", "value")
    per = rows.groupBy("user_id", "slice").agg(
        *[F.count(F.when(F.col("event_type") == k, 1)).cast("double").alias(f"k{i}") for i, k in enumerate(kinds)], F.avg("value").alias("mean")
    )
    cells = per.select("user_id", F.posexplode(F.array(*[f"k{i}" for i in range(5)], F.coalesce("mean", F.lit(0.0)))).alias("p", "c"), "slice")
    counts = cells.select(F.col("user_id").alias("vec_id"), (F.col("slice") * 6 + F.col("p")).cast("long").alias("bucket"), "c")
    return _dense(counts, EVENT_SLICES * 6, False)


LINEITEM_BOX = ((0.0,) * 4, (1.0,) * 4)


def li4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity, price, discount and tax of each line, scaled into the unit box."""
    rows = table(spark, sf_dir, "lineitem")
    vec = F.array(F.col("l_quantity") / 50, F.col("l_extendedprice") / 110000, F.col("l_discount") / 0.1, F.col("l_tax") / 0.08).cast("array<double>")
    return rows.select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("vec_id"), vec.alias("vec"))


def cust35(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of each customer by year (1995 to 2001) and priority."""
    orders = table(spark, sf_dir, "orders")
    level = F.substring("o_orderpriority", 1, 1).cast("int") - 1
    cell = (F.year("o_orderdate") - 1995) * 5 + F.coalesce(level, F.lit(0))
    counts = orders.groupBy(F.col("o_custkey").alias("vec_id"), cell.cast("long").alias("bucket")).agg(F.count("*").alias("c")).where("bucket between 0 and 34")
    known = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("vec_id"))
    return _dense(counts.join(known, "vec_id", "left_semi"), 35, False)


SETS = {
    "emb64": (emb64, 64), "doc128": (doc128, 128), "tri128": (tri128, 128), "conv192": (conv192, 192), "user192": (user192, 192),
    "li4": (li4, 4), "page128": (page128, 128), "bench128": (bench128, 128), "cust35": (cust35, 35),
}


def box(df: DataFrame, vec: str = "vec") -> tuple[tuple[float, ...], tuple[float, ...]]:
    """Least and greatest of each dimension: one partial aggregate."""
    rows = box_rows(df, vec).orderBy("dim").collect()  # one row a dimension
    return tuple(r[1] for r in rows), tuple(r[2] for r in rows)


def box_rows(df: DataFrame, vec: str = "vec") -> DataFrame:
    return df.select(F.posexplode(vec).alias("dim", "x")).groupBy("dim").agg(F.min("x").alias("lo"), F.max("x").alias("hi"))


def held_queries(df: DataFrame) -> DataFrame:
    """The stated query set: every row whose id divides by 100, as (query_id, vec)."""
    return df.where(F.pmod("vec_id", F.lit(100)) == 0).select(F.col("vec_id").alias("query_id"), "vec")


def dimensions(df: DataFrame, vec: str = "vec") -> DataFrame:
    """(dim): the places that the vectors have, each once."""
    sizes = df.select(F.size(vec).alias("n")).where("n > 0").distinct()
    return sizes.select(F.explode(F.sequence(F.lit(0).cast("long"), F.col("n").cast("long") - 1)).alias("dim")).distinct()
