"""Benchmark decontamination: size-partitioned MinHash containment search, verified by exact shingle containment.

Both sides are sets of five-word shingles. An item is contained in a document if at least 4/5 of the item's
shingles occur in the whole document. An item's sketch is its k smallest shingle hashes, k = one more than a fifth
of its size: were none of them in the document, more than a fifth of the item would be missing, so a document with
no sketch hash cannot contain the item and none is lost. Documents are not sketched, since a sketch of a long document
would miss a short item: all their shingles are looked up among the items' sketches. Documents are partitioned by size
in powers of two; a partition's index holds only the items that fit under its upper size, so short documents never meet
long items. Candidates are verified against the item's whole set.

An item of fewer than five words has one shingle, all its words in order; it is contained where these follow one another
anywhere in a document, which is looked up among the document's shingles of that many words.

The benchmark is taken in blocks of bounded bytes, and each block's index is broadcast: more items mean more passes,
never a larger broadcast. With several blocks each pass is written before the next index is made, and the index before
it is given back. Documents never move.

Defined cases: a null or empty text contains nothing; items without words match nothing; items that repeat each count;
a null number passes through as null; no rows on either side give no rows (and filter nothing); other columns pass.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernels import mix
from .shingles import WORDS, chunks, distinct_sets, shingle_rows
from .state import settled

THRESHOLD = (4, 5)
#: Bytes of benchmark text in one block.
BLOCK_BYTES = 16 << 20


class Sketches:
    """Sketches of items, by the size partition of documents, and the items' whole sets."""

    def __init__(self, items: list[tuple[int | None, str | None]], threshold: tuple[int, int], words: int):
        num, den = threshold
        self.words = words
        sets = distinct_sets([t for _, t in items], words)
        keep = [i for i, s in enumerate(sets) if len(s)]
        self.ids = [items[i][0] for i in keep]
        self.sets = [np.sort(mix(sets[i])) for i in keep]
        self.size = np.array([len(s) for s in self.sets], np.int64)
        self.need = -(-self.size * num // den)
        sketch = [s[: len(s) - n + 1] for s, n in zip(self.sets, self.need.tolist(), strict=True)]
        owner = np.repeat(np.arange(len(keep)), [len(s) for s in sketch])
        flat = np.concatenate(sketch) if sketch else np.zeros(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        flat, owner = flat[order], owner[order]
        # the partition of documents of 2**c to 2**(c+1) - 1 shingles, the last without an upper bound
        self.classes = int(self.need.max()).bit_length() if len(keep) else 0
        self.tables = []
        for c in range(self.classes + 1):
            fits = self.need[owner] < (1 << (c + 1)) if c < self.classes else np.ones(len(owner), bool)
            f, o = flat[fits], owner[fits]
            names, first = np.unique(f, return_index=True)
            self.tables.append((names, np.append(first, len(f)), o))
        # a hash above every sketch is no candidate's
        self.ceiling = flat[-1] if len(flat) else np.uint64(0)

    def search(self, texts: list[str | None]) -> list[list[tuple[int, int]]]:
        """For each text its contained items: place in `ids`, shared shingles."""
        out: list[list[tuple[int, int]]] = [[] for _ in texts]
        flat, counts = shingle_rows(texts, self.words)
        if not len(flat) or not self.ids:
            return out
        flat = mix(flat)
        doc = np.repeat(np.arange(len(texts)), counts)
        low = np.flatnonzero(flat <= self.ceiling)
        names, _, _ = self.tables[-1]
        at = np.searchsorted(names, flat[low])
        at[at == len(names)] = 0
        low = low[names[at] == flat[low]]  # in some sketch at all
        end = np.cumsum(counts)
        for d in np.unique(doc[low]).tolist():
            own = low[np.searchsorted(doc[low], d) : np.searchsorted(doc[low], d, side="right")]
            whole = np.unique(flat[end[d] - counts[d] : end[d]])
            names, first, owner = self.tables[min(len(whole).bit_length() - 1, self.classes)]
            at = np.searchsorted(names, flat[own])
            hits = at[(at < len(names)) & (names[np.minimum(at, len(names) - 1)] == flat[own])] if len(names) else at[:0]
            found = {int(i) for h in np.unique(hits) for i in owner[first[h] : first[h + 1]]}
            for i in sorted(found):
                s = self.sets[i]
                p = np.searchsorted(whole, s)
                n = int((whole[np.minimum(p, len(whole) - 1)] == s).sum())
                if n >= self.need[i]:
                    out[d].append((i, n))
        return out


class ItemIndex:
    """A block of items: those of `words` words and more together, shorter ones by their number of words."""

    def __init__(self, items: list[tuple[int | None, str | None]], threshold: tuple[int, int] = THRESHOLD, words: int = WORDS):
        by_words: dict[int, list] = {}
        for item in items:
            n = min(words, len((item[1] or "").encode().split()))
            if n:
                by_words.setdefault(n, []).append(item)
        self.parts = [Sketches(part, threshold, n) for n, part in sorted(by_words.items())]

    def search(self, texts: list[str | None]) -> list[list[tuple[int | None, int, int]]]:
        """For each text its contained items: number, shingles, shared shingles."""
        out: list[list] = [[] for _ in texts]
        for part in self.parts:
            for own, found in zip(out, part.search(texts), strict=True):
                own += [(part.ids[i], int(part.size[i]), n) for i, n in found]
        return out


def item_blocks(benchmark: DataFrame, limit: int = BLOCK_BYTES) -> Iterator[list[tuple[int | None, str | None]]]:
    """Items in blocks of about `limit` bytes, one block in memory at a time."""
    block, size = [], 0
    for row in benchmark.select("item_id", "text").toLocalIterator():
        block.append((row["item_id"], row["text"]))
        size += len(row["text"] or "") * 2
        if size > limit:
            yield block
            block, size = [], 0
    if block:
        yield block


def _passes(docs: DataFrame, benchmark: DataFrame, threshold: tuple[int, int], words: int, step) -> Iterator[DataFrame]:
    """step(docs, index) for each block; all but the last are written, and their broadcasts given back."""
    blocks = item_blocks(benchmark)
    block = next(blocks, None)
    while block is not None:
        index = docs.sparkSession.sparkContext.broadcast(ItemIndex(block, threshold, words))
        block = next(blocks, None)
        out = step(docs, index)
        if block is not None:
            out = settled(out)
            index.destroy()
        yield out


def contained_items(docs: DataFrame, benchmark: DataFrame, threshold: tuple[int, int] = THRESHOLD, words: int = WORDS) -> DataFrame:
    """doc_id, item_id, n_item, n_shared: a row for each document and item contained in it."""
    docs = docs.select("doc_id", "text")
    names, types = ["doc_id", "item_id", "n_item", "n_shared"], (pa.int64(), pa.int64(), pa.int32(), pa.int32())

    def step(rows: DataFrame, index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for batch in chunks(whole):
                    ids = batch.column("doc_id").to_pylist()
                    found = [(d, *hit) for d, hits in zip(ids, index.value.search(batch.column("text").to_pylist()), strict=True) for hit in hits]
                    columns = list(zip(*found, strict=True)) if found else [[], [], [], []]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

        return rows.mapInArrow(run, "doc_id long, item_id long, n_item int, n_shared int")

    out = None
    for pairs in _passes(docs, benchmark, threshold, words, step):
        out = pairs if out is None else out.unionByName(pairs)
    return out if out is not None else docs.limit(0).select("doc_id", F.lit(None).cast("long").alias("item_id"), F.lit(0).alias("n_item"), F.lit(0).alias("n_shared"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, threshold: tuple[int, int] = THRESHOLD, words: int = WORDS) -> DataFrame:
    """docs without those that contain an item."""
    left = docs

    def step(_: DataFrame, index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for batch in chunks(whole):
                    yield batch.filter(pa.array([not hits for hits in index.value.search(batch.column("text").to_pylist())], pa.bool_()))

        return left.mapInArrow(run, docs.schema)

    for left in _passes(docs, benchmark, threshold, words, step):  # noqa: B007
        pass
    return left


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contained_items(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


QUERIES = {"op4_decontamination": op4_decontamination}
SQL = {
    "op4_decontamination": r"""
    WITH word AS (SELECT 'd' AS side, doc_id AS id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
                  UNION ALL SELECT 'b', item_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') FROM benchmark),
    gram AS (SELECT DISTINCT side, id, g FROM (
        SELECT side, id, w[i:i + 4] AS g FROM (SELECT side, id, w, unnest(range(1, len(w) - 3)) AS i FROM word WHERE len(w) >= 5)
        UNION ALL SELECT side, id, w FROM word WHERE side = 'b' AND len(w) BETWEEN 1 AND 4
        UNION ALL SELECT side, id, w[i:i + k - 1] FROM (SELECT side, id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM word, (SELECT DISTINCT len(w) AS k FROM word WHERE side = 'b' AND len(w) BETWEEN 1 AND 4) WHERE side = 'd' AND len(w) >= k))),
    item AS (SELECT id, g, count(*) OVER (PARTITION BY id) AS n FROM gram WHERE side = 'b')
    SELECT d.id AS doc_id, item.id AS item_id, CAST(any_value(n) AS INTEGER) AS n_item, CAST(count(*) AS INTEGER) AS n_shared
    FROM gram d JOIN item ON d.g = item.g WHERE d.side = 'd' GROUP BY d.id, item.id HAVING 5 * count(*) >= 4 * any_value(n)"""
}
