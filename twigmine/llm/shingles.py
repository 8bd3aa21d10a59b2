"""Word shingles of texts as 64-bit hashes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .kernels import range_hash, spread, word_grams

WORDS = 5
#: Bytes of text that are taken at a time.
CHUNK_BYTES = 2 << 20


def chunks(batch: pa.RecordBatch, column: str = "text", limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of whole rows of about `limit` bytes of text."""
    sizes = np.array([len(x) if x is not None else 0 for x in (s.as_buffer() if s.is_valid else None for s in batch.column(column))], np.int64) if batch.num_rows else np.zeros(0, np.int64)
    part = np.cumsum(sizes) // limit
    edge = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        if b > a:
            yield batch.slice(a, b - a)


def shingle_rows(texts: list[str | None], words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """All shingles of all texts, in order, and how many each text has.

    A text of fewer words has one shingle of all of them; one without words has none.
    """
    kept = [b" ".join((x or "").encode().split()) + b" " for x in texts]
    buf = np.frombuffer(b"".join(kept), np.uint8)
    n_words = np.array([x.count(b" ") if len(x) > 1 else 0 for x in kept], np.int64)
    ends = np.flatnonzero(buf == 32)
    begins = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
    real = ends > begins
    hashes = range_hash(buf, begins[real], ends[real])
    grams = word_grams(hashes, words)
    first = np.cumsum(n_words) - n_words
    counts = np.where(n_words >= words, n_words - words + 1, np.minimum(n_words, 1))
    at = spread(first, np.where(n_words >= words, counts, 0))
    out = np.empty(int(counts.sum()), np.uint64)
    long = np.repeat(n_words >= words, counts)
    out[long] = grams[at]
    short = np.flatnonzero((n_words > 0) & (n_words < words))
    out[~long] = range_hash(buf, begins[real][first[short]], ends[real][first[short] + n_words[short] - 1], second=True)
    return out, counts


def distinct_sets(texts: list[str | None], words: int = WORDS) -> list[np.ndarray]:
    """The sorted set of shingles of each text."""
    flat, counts = shingle_rows(texts, words)
    end = np.cumsum(counts)
    return [np.unique(flat[e - n : e]) for e, n in zip(end.tolist(), counts.tolist(), strict=True)]
