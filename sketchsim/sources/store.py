"""The two-store layout: a narrow sketch store that is scanned, and a vector store that
is looked up.  Both are partitioned by `vec_bucket`, a hash of the id, and sorted by id
within it, so a shortlist prunes files by bucket and row groups by id, whatever the ids."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import expr
from ..sketching import sketch

#: Rows of a file, and the most buckets; more rows make more files a bucket.
FILE_ROWS, MOST_BUCKETS = 1 << 20, 4_096
VECTOR_SCHEMA = "vec_id bigint, vec array<double>"


def bucket(buckets: int, vec_id: str = "vec_id") -> Column:
    return F.pmod(F.xxhash64(vec_id), F.lit(buckets)).cast("int").alias("vec_bucket")


def shared_folder(spark: SparkSession) -> str:
    """A new folder below `spark.checkpoint.dir`; where that is unset and the session runs
    in one process, below a temporary one."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        top = f"file://{tempfile.mkdtemp(prefix='sketchsim-')}"
    return f"{top.rstrip('/')}/stores-{uuid.uuid4().hex}"


def _write(df: DataFrame, path: str, files: int) -> None:
    dealt = df.repartition("vec_bucket", F.pmod(F.xxhash64(F.lit(3), "vec_id"), F.lit(files))) if files > 1 else df.repartition("vec_bucket")
    dealt.sortWithinPartitions("vec_bucket", "vec_id").write.mode("overwrite").partitionBy("vec_bucket").parquet(path)


def write_stores(vectors: DataFrame, family, path: str, engine: str = "arrow") -> None:
    """`{path}/vectors` and `{path}/sketches` (packed, and the norm as a float), in as many
    buckets as the rows ask for; `{path}/layout` says how many."""
    rows = vectors.count()
    buckets = min(MOST_BUCKETS, max(1, -(-rows // FILE_ROWS)))
    files = max(1, -(-rows // (FILE_ROWS * buckets)))
    keyed = vectors.select("vec_id", bucket(buckets), "vec")
    _write(keyed, f"{path}/vectors", files)
    made = sketch(keyed, family, encoding="packed", engine=engine)
    _write(made.select("vec_id", "vec_bucket", "sketch", expr.norm("vec").cast("float").alias("norm")), f"{path}/sketches", files)
    vectors.sparkSession.createDataFrame([(buckets,)], "buckets int").write.mode("overwrite").parquet(f"{path}/layout")


def read_stores(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(vectors, sketches); the vectors know their number of buckets."""
    vectors = spark.read.parquet(f"{path}/vectors")
    vectors._sketchsim_buckets = spark.read.parquet(f"{path}/layout").first()[0]
    return vectors, spark.read.parquet(f"{path}/sketches")


def read_vectors(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Vectors from Parquet or JSON lines (vec_id, vec), or CSV with one column a part."""
    if kind == "csv":
        rows = spark.read.option("header", True).option("inferSchema", True).csv(path)
        parts = [c for c in rows.columns if c != "vec_id"]
        return rows.select(F.col("vec_id").cast("long"), F.array(*[F.col(c).cast("double") for c in parts]).alias("vec"))
    return spark.read.schema(VECTOR_SCHEMA).format(kind).load(path)


def write_report(df: DataFrame, path: str, kind: str = "parquet") -> None:
    """A small result table as Parquet, JSON lines or CSV."""
    df.coalesce(1).write.mode("overwrite").format(kind).option("header", True).save(path)


def distinct_sketches(sketches: DataFrame) -> DataFrame:
    """Collisions: rows, exact and estimated numbers of different sketches."""
    return sketches.agg(
        F.count("*").alias("n_rows"), F.countDistinct("words").alias("n_distinct"), F.approx_count_distinct("words").alias("n_approx")
    )
