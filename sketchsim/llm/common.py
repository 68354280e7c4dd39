"""Shared plumbing: written intermediates, joins around hot keys, connected components."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A list of ids goes along by broadcast up to so many rows (some 30 bytes each).
BROADCAST_ROWS = 500_000
#: A key is hot where it holds over one row in so many: there are at most so many hot keys.
HOT_KEYS = 10_000
#: Links that one task holds at once while it contracts them.
CONTRACT_LINKS = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: the session's `spark.checkpoint.dir`.  Only where that
    is unset and the session runs in one process (tests) is a folder of its own made; on a
    cluster an unset one is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        have = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = have.get() if have.isDefined() else None
    if not found:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='sketchsim-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def written(df: DataFrame) -> DataFrame:
    """Cut the lineage: write `df` to the shared folder as Parquet and read it again.

    A lost executor costs a re-read, never a re-computation, and unlike
    checkpoint() the plan runs once and the rows stay columnar."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/sketchsim-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._sketchsim_path = path
    return out


def forget(df: DataFrame) -> None:
    """Delete the files of a `written` frame that no later plan reads."""
    path = getattr(df, "_sketchsim_path", None)
    if path:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


class Scratch:
    """The intermediates of one operator: all are deleted once its last table is written."""

    def __init__(self) -> None:
        self.held: list[DataFrame] = []

    def written(self, df: DataFrame) -> DataFrame:
        return self.hold(written(df))

    def hold(self, df: DataFrame) -> DataFrame:
        self.held.append(df)
        return df

    def last(self, df: DataFrame) -> DataFrame:
        """Write the result and delete the rest; the caller may `forget` the result."""
        out = written(df)
        for x in self.held:
            forget(x)
        self.held = []
        return out


def sent_along(df: DataFrame) -> DataFrame:
    """A written frame of ids, marked for broadcast where it has few rows; else it is
    shuffled like any other."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def join_named(rows: DataFrame, named: DataFrame, key: str) -> DataFrame:
    """rows joined with named (key, n, ...), both written, n being the key's rows.

    Keys with over one row in HOT_KEYS are at most HOT_KEYS in number, whatever the
    input: they go along by broadcast, so no task of the shuffled join gets a hot key."""
    total = named.agg(F.sum("n")).first()[0] or 0
    hot = named.where(F.col("n") * HOT_KEYS > F.lit(total))
    cold = named.where(F.col("n") * HOT_KEYS <= F.lit(total))
    rest = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key)
    return rows.join(F.broadcast(hot), key).unionByName(rest)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The batches in short slices, so that few rows are Python objects at a time."""
    for batch in batches:
        for lo in range(0, len(batch), rows):
            yield batch.slice(lo, rows)


def whole_text(col: str = "text"):
    """The text of a row; null counts as empty."""
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


class Forest:
    """Union-find whose root is the smallest member; `join` tells if two sets met."""

    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        up = self.up
        top = x
        while (nxt := up.get(top, top)) != top:
            top = nxt
        while (nxt := up.get(x, x)) != top:
            up[x] = top
            x = nxt
        return top

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        if a == b:
            return False
        if a > b:
            a, b = b, a
        self.up.setdefault(a, a)
        self.up[b] = a
        return True


def contracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace links of one partition, some at a time, by a star around each local component."""
    forest = Forest()

    def stars() -> Iterator[pa.RecordBatch]:
        pairs = [(n, r) for n in forest.up if (r := forest.root(n)) != n]
        for i in range(0, len(pairs), 65536):
            part = pairs[i : i + 65536]
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in part], pa.int64()), pa.array([p[1] for p in part], pa.int64())], names=["a", "b"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            forest.join(a, b)
        if len(forest.up) > CONTRACT_LINKS:
            yield from stars()
            forest = Forest()
    yield from stars()


def _unsettled(now: DataFrame) -> bool:
    """True unless each component of the links (a, b), all with b < a, is a star around
    its smallest id: no node hangs on two others, none that hangs is hung on."""
    ends = now.select(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down"))
    ends = ends.unionAll(now.select(F.col("b").alias("node"), F.lit(0).alias("up"), F.lit(1).alias("down")))
    met = ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
    return not met.where("up > 1 or (up = 1 and down = 1)").isEmpty()


def connected_components(edges: DataFrame, stars: bool = False) -> DataFrame:
    """Components of an undirected graph given as rows (a long, b long); stars says that
    they come from `contracted`, which then needs no Python worker of its own.

    Returns (node, component), one row per node that has a link to another node;
    component is its smallest reachable id.  The links left by the tasks that found them
    are contracted once more in tasks of some CONTRACT_LINKS links each.  Then two star
    operations alternate until every component is a star: hang every larger neighbour on
    a node's smallest neighbour, then every smaller one.  Each round ends in a written
    table, so lineage stays one step long.  The smallest neighbour is a partial aggregate
    written before the join, so a hub's rows can be split over tasks by the skew handling
    of the join.  `forget` of the result deletes its table.
    """
    links = edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a is not null and b is not null and a <> b")
    found = written((links if stars else links.mapInArrow(contracted, "a long, b long")).distinct())
    tasks = max(1, ceil(found.count() / CONTRACT_LINKS))
    now = written(found.coalesce(tasks).mapInArrow(contracted, "a long, b long").distinct())
    forget(found)
    while _unsettled(now):
        both = now.select("a", "b").unionAll(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = written(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m")))
        large = written(
            both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        )
        forget(now)
        forget(least)
        least = written(large.groupBy("a").agg(F.min("b").alias("m")))
        small = (
            large.join(least, "a")
            .where("b <> m")
            .select(F.col("b").alias("a"), F.col("m").alias("b"))
            .unionAll(least.select("a", F.col("m").alias("b")))
            .distinct()
        )
        now = written(small)
        forget(large)
        forget(least)
    hung = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    tops = now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    out = hung.unionAll(tops)
    out._sketchsim_path = now._sketchsim_path
    return out
