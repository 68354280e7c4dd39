"""Online sketching, online queries, and vectors from windows of a stream."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.search import filter_search
from ..sketching import sketch


def sketch_stream(stream: DataFrame, family, engine: str = "native") -> DataFrame:
    """Sketches of new vectors as they come; a map, so it keeps no state."""
    return sketch(stream, family, encoding="words", engine=engine).drop("vec")


def query_stream(queries: DataFrame, vectors: DataFrame, sketches: DataFrame, family, sink: Callable[[DataFrame, int], None], checkpoint: str, **how):
    """Answer each micro-batch of queries (query_id, vec) against the static stores and
    hand the answers to `sink(answers, batch_id)`."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        batch = batch.persist()
        if batch.take(1):
            sink(filter_search(vectors, sketches, batch, family, **how), batch_id)
        batch.unpersist()

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint)


def _features(grouped):
    return grouped.agg(F.count("*").alias("n"), F.sum("value").alias("total"), F.avg("value").alias("mean"), F.max("value").alias("most"), F.min("value").alias("least"))


def _timed(rows: DataFrame, late: str) -> DataFrame:
    """Streams need a watermark, and that a timestamp with a zone."""
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late) if rows.isStreaming else rows


def windowed_vectors(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(user_id, start, vec) of each user's tumbling or sliding window; rows later than
    the watermark are dropped when streaming."""
    when = F.window("ts", length, slide) if slide else F.window("ts", length)
    rows = _timed(events, late)
    got = _features(rows.groupBy("user_id", when.alias("w")))
    return got.select("user_id", F.col("w.start").alias("start"), F.array(*[F.col(c).cast("double") for c in ("n", "total", "mean", "most", "least")]).alias("vec"))


def session_vectors(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """The same features over sessions that end after a gap."""
    rows = _timed(events, late)
    got = _features(rows.groupBy("user_id", F.session_window("ts", gap).alias("w")))
    return got.select("user_id", F.col("w.start").alias("start"), F.array(*[F.col(c).cast("double") for c in ("n", "total", "mean", "most", "least")]).alias("vec"))


def new_ids(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Drop rows that repeat an id within the watermark."""
    return _timed(stream, late).dropDuplicatesWithinWatermark(["vec_id"])
