"""Substring dedup by relative Lempel-Ziv parsing: words in a 50-word window of a document with a smaller number go.

The frame is that of `repeats`. A bucket's stretches, in order of document, are its reference block: an index of
all their 50-word seeds gives the earliest document of each. Every stretch is factored greedily against it: at a
place whose seed lies in an earlier document the factor runs on as long as the source agrees, elsewhere one word
is a literal. A factor of 50 words or more is a duplicate span. After a factor the parse goes on at the first
window that crosses the factor's end, so windows across boundaries are looked up one by one.

Defined cases: a null text has no words and stays null; texts under 50 words stay; repeats within one document
stay (rows with one document number count as one document); a null number counts as the smallest; no rows give
no rows; further columns pass through `remove_repeated_words` untouched.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernels import mix, range_hash
from .repeats import Block, Unit, remove_repeats

WINDOW = 50
SHARD_BYTES = 2 << 20


class Reference:
    """The indexed words of a block: for each seed, where its earliest document has it."""

    def __init__(self, block: Block):
        self.window = block.unit.window
        self.words = range_hash(block.buf, block.word_start, block.word_end)
        at, owner = block.windows()
        seeds = np.zeros(len(at), dtype=np.uint64)
        for j in range(self.window):
            seeds = mix(seeds) + self.words[at + j]
        # windows come in order of document, so the first of a seed is the earliest
        self.seeds, first = np.unique(seeds, return_index=True)
        self.source = at[first]
        self.source_stretch = owner[first]
        self.of_window = seeds

    def look_up(self, windows: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.seeds, self.of_window[windows])


def parse(block: Block) -> np.ndarray:
    """For each window of the block: whether an earlier document has it."""
    ref = Reference(block)
    width = block.unit.window
    offset = np.cumsum(block.count) - block.count
    found = np.zeros(int(block.count.sum()), bool)
    at = np.zeros(len(block.count), np.int64)  # where each stretch's parse stands, in windows
    words, size = ref.words, block.size
    live = np.flatnonzero(at < block.count)
    while len(live):
        seed = ref.look_up(offset[live] + at[live])
        stretch = ref.source_stretch[seed]
        here, there = block.start[live] + at[live], ref.source[seed]
        hit = block.doc[stretch] < block.doc[live]
        if hit.any():
            i = np.flatnonzero(hit)
            for j in range(width):  # the seed's words themselves, not its hash, decide
                i = i[words[here[i] + j] == words[there[i] + j]]
            length = np.zeros(len(live), np.int64)
            length[i] = width
            grow = i
            while len(grow):  # greedy: as long as the source agrees
                n = length[grow]
                room = (at[live[grow]] + n < size[live[grow]]) & (there[grow] - block.start[stretch[grow]] + n < size[stretch[grow]])
                grow, n = grow[room], n[room]
                grow = grow[words[here[grow] + n] == words[there[grow] + n]]
                length[grow] += 1
            inside = length[i] - width + 1
            first = offset[live[i]] + at[live[i]]
            edge = np.zeros(len(found) + 1, np.int32)
            np.add.at(edge, first, 1)
            np.add.at(edge, first + inside, -1)
            found |= np.cumsum(edge[:-1]) > 0
            step = np.ones(len(live), np.int64)
            step[i] = inside
        else:
            step = 1
        at[live] += step
        live = live[at[live] < block.count[live]]
    return found


def _unit(window: int) -> Unit:
    if window < 16:
        raise ValueError("windows have 16 words at least: an anchor is 8 words")
    return Unit(words=True, window=window, gram=8, same_doc=False, search=parse)


def remove_repeated_words(docs: DataFrame, window: int = WINDOW, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """docs with each covered word removed; a text that loses words has the others joined by one space."""
    return remove_repeats(docs, _unit(window), True, shard_bytes)


def repeated_word_spans(docs: DataFrame, window: int = WINDOW, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n (words), n_removed, spans (array of start and end, in words), kept_sha256."""
    return remove_repeats(docs, _unit(window), False, shard_bytes)


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = repeated_word_spans(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return spans.select("doc_id", F.col("n").alias("n_words"), "n_removed", "kept_sha256", F.size("spans").cast("long").alias("n_spans"))


QUERIES = {"op6_substring_dedup": op6_substring_dedup}
SQL: dict[str, str] = {}
