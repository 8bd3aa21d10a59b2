"""Dealing documents into shards of a bounded number of bytes, and packed messages between shards and buckets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SHARD = "__shard"
NO_ID = -(2**63)


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts: one scan of one column."""
    return docs.agg(F.sum(F.octet_length(column)).alias("n")).first()["n"] or 0


def deal(docs: DataFrame, n: int, key: str = "doc_id") -> DataFrame:
    """Add the shard (rows of one key stay together) and hash-partition by it once.

    Whoever groups or co-groups the result by its shard reuses this one exchange.
    """
    return docs.withColumn(SHARD, F.pmod(F.xxhash64(F.col(key)), F.lit(n)).cast("int")).repartition(SHARD)


def ids_of(column: pa.ChunkedArray) -> np.ndarray:
    """Document numbers as int64; a null counts as the smallest number."""
    return column.cast(pa.int64()).fill_null(NO_ID).to_numpy()


def packed(array: np.ndarray) -> bytes:
    return np.ascontiguousarray(array).tobytes()


def unpack(column: pa.ChunkedArray, dtype) -> list[np.ndarray]:
    return [np.frombuffer(x.as_buffer(), dtype=dtype) for x in column]


def table(schema: pa.Schema, columns: dict[str, list]) -> pa.Table:
    return pa.table({f.name: pa.array(columns[f.name], type=f.type) for f in schema}, schema=schema)
