"""Sketches of a DataFrame of vectors: one map, no shuffle."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import expr


def matrix(col: pa.Array, width: int) -> np.ndarray:
    """A column of number lists of one length, as (rows, width) doubles."""
    return col.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(len(col), width)


def lists(x: np.ndarray) -> pa.Array:
    """(rows, width) numbers as a column of lists."""
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))


def sketch(df: DataFrame, family, vec: str = "vec", encoding: str = "words", engine: str = "native") -> DataFrame:
    """df with a column of its sketch: `bits` (array<int>), `words` (array<bigint>) or
    `sketch` (packed binary, the storage form).

    `native` stays in whole expressions; `arrow` multiplies blocks in numpy and is the
    one for bulk loads.  Both give the same bits."""
    if encoding not in ("bits", "words", "packed"):
        raise ValueError("encoding is bits, words or packed")
    if engine == "native":
        bits = family.bits(F.col(vec))
        if encoding == "bits":
            return df.withColumn("bits", bits)
        if encoding == "words":
            return df.withColumn("bits", bits).withColumn("words", expr.bits_to_words("bits", family.m)).drop("bits")
    at = df.columns.index(vec)
    name, kind = {"bits": ("bits", "array<int>"), "words": ("words", "array<bigint>"), "packed": ("sketch", "binary")}[encoding]
    schema = df.withColumn(name, F.lit(None).cast(kind)).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bits = family.numpy_bits(matrix(batch.column(at), family.n))
            if encoding == "bits":
                made = lists(bits.astype(np.int32))
            elif encoding == "words":
                wide = np.zeros((len(bits), -(-family.m // 32) * 32), np.uint8)
                wide[:, : family.m] = bits
                words = np.packbits(wide, axis=1, bitorder="little").view("<u4").astype(np.int64)
                made = lists(words)
            else:
                made = pa.array([r.tobytes() for r in np.packbits(bits, axis=1, bitorder="little")], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns, made], names=schema.names)

    return df.mapInArrow(run, schema)


def pack(bits: list[int]) -> bytes:
    return np.packbits(np.array(bits, np.uint8), bitorder="little").tobytes()


def unpack(data: bytes, m: int) -> list[int]:
    return np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little")[:m].tolist()
