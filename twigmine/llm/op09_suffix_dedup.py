"""Suffix-array dedup: bytes that lie in a 100-byte string which started before go.

The frame is that of `repeats`; a bucket's block of stretches is one shard's text here. Its suffix array comes
from Larsson-Sadakane refinement, common prefixes from Kasai's recurrence, and neighbours that share a whole
window form a group whose first member stays. Groups that meet in several buckets (frequent anchors only) are
merged by binary search in sorted fingerprint lists.

Defined cases: a null text counts as empty and stays null; texts shorter than the window stay whole; rows with
one document number count as one document in order of text; a null number counts as the smallest; no rows give
no rows; further columns pass through `remove_repeated_bytes` untouched, whatever their names.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .repeats import Block, Unit, earlier, remove_repeats
from .suffixes import repeated_windows

WINDOW = 100
SHARD_BYTES = 2 << 20


def by_suffix_array(block: Block) -> np.ndarray:
    order, same = repeated_windows(block.buf, block.unit.window)
    group = np.empty(len(order), np.int64)
    group[order] = np.cumsum(~same)
    at, owner = block.windows()
    return earlier(block.unit, group[at], block.doc[owner])


def _unit(window: int) -> Unit:
    if window < 24:
        raise ValueError("windows have 24 bytes at least: an anchor is 16 bytes")
    return Unit(words=False, window=window, gram=16, same_doc=True, search=by_suffix_array)


def remove_repeated_bytes(docs: DataFrame, window: int = WINDOW, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """docs with each repeated byte removed from `text`; a character that loses a byte goes as a whole."""
    return remove_repeats(docs, _unit(window), True, shard_bytes)


def repeated_byte_spans(docs: DataFrame, window: int = WINDOW, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n (bytes), n_removed, spans (array of start and end), kept_sha256 of the bytes that stay."""
    return remove_repeats(docs, _unit(window), False, shard_bytes)


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = repeated_byte_spans(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return spans.select("doc_id", F.col("n").alias("n_bytes"), "n_removed", F.size("spans").cast("long").alias("n_spans"), "kept_sha256")


QUERIES = {"op9_suffix_dedup": op9_suffix_dedup}
SQL: dict[str, str] = {}
