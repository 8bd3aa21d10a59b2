"""N-gram Jaccard join by chosen paths.

Documents with the same set of five-word shingles collapse to one set first. Each set has a MinHash sketch. A run
splits sets on sampled coordinates of the sketch: a node of the recursion picks BRANCH coordinates by a hash of its
path, and sets that share a coordinate's value (a sampled shared token) go down together. Buckets of at most SMALL
sets are compared at once; larger ones are split again, to DEPTH levels at least and on as long as splitting saves
comparisons. What is left large then agrees in nearly all samples, and is compared by brute force, in blocks: to count
the links of m nearly equal but different sets takes m * m / 2 comparisons. Independent runs repeat until the chance to
meet reaches the target recall (`runs_for`; deeper levels lower it by under a hundredth a run).

Comparing takes two steps. In a bucket, sketches tell which pairs may reach the threshold; a pair belongs to the
first bucket that both its sets share, so nothing is counted twice. Only for sets with such a pair whole shingle
sets are fetched, and intersections are exact. A bucket sends on one row a set (its links, and an edge to the least
set that it hangs together with), never a row a pair. Groups come from connected components of those edges.

Defined cases: texts without words belong to no set, have no links and are their own class; a null document number
counts as the smallest; rows with one number and different texts are separate members; exact copies link each
other; no rows give no rows.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .components import components
from .kernels import ODD, U, give_back, mix
from .shingles import WORDS, chunks, distinct_sets
from .state import SMALL_ROWS, looked_up, settled

#: Similarity as a fraction of integers, so that the test is exact.
THRESHOLD = (4, 5)
SKETCH = 64
BRANCH = 3
SMALL = 1024
DEPTH = 3
#: Sets of a bucket from which its size is broadcast to them; there are fewer such buckets than sets by that factor.
HOT = 512
RECALL = 0.999
#: Sets of a bucket that one task compares with each other.
BLOCK = 1024
#: A pair goes on to the exact comparison if its sketches agree at least so far below the threshold.
SKETCH_SLACK = 0.22

SETS_DDL = "doc_id long, sid binary, n_shingles int, sketch array<long>"


def runs_for(recall: float = RECALL, similarity: float = THRESHOLD[0] / THRESHOLD[1], branch: int = BRANCH, depth: int = DEPTH) -> int:
    """Runs after which a pair at the threshold has met with the given chance, if every level splits."""
    meet = 1.0
    for _ in range(depth):
        meet = 1 - (1 - similarity * meet) ** branch
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - meet)))


def _sketches(words: int):
    seeds = mix(np.arange(1, SKETCH + 1, dtype=np.uint64) * ODD[50]) | U(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            give_back()
            for batch in chunks(whole):
                sets = distinct_sets(batch.column("text").to_pylist(), words)
                keep = [i for i, s in enumerate(sets) if len(s)]
                if not keep:
                    continue
                flat = np.concatenate([sets[i] for i in keep])
                size = np.array([len(sets[i]) for i in keep])
                at = np.cumsum(size) - size
                sketch = np.empty((len(keep), SKETCH), np.uint64)
                low = flat ^ (flat >> U(33))
                for j in range(SKETCH):
                    h = low * seeds[j]
                    h ^= h >> U(32)
                    h *= seeds[-1 - j]
                    sketch[:, j] = np.minimum.reduceat(h, at)
                sid = [hashlib.blake2b(sets[i].tobytes(), digest_size=16).digest() for i in keep]
                values = pa.ListArray.from_arrays(pa.array(np.arange(0, len(keep) * SKETCH + 1, SKETCH, dtype=np.int32)), pa.array(sketch.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()).take(pa.array(keep)), pa.array(sid, pa.binary()), pa.array(size, pa.int32()), values], names=["doc_id", "sid", "n_shingles", "sketch"])

    return run


def _whole_sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in chunks(whole):
                sets = distinct_sets(batch.column("text").to_pylist(), words)
                sets = [s.tobytes() for s in sets]
                # another row may have the same number and another text
                keep = [i for i, (s, d) in enumerate(zip(sets, batch.column("sid").to_pylist(), strict=True)) if hashlib.blake2b(s, digest_size=16).digest() == d]
                yield pa.RecordBatch.from_arrays([batch.column("sid").take(pa.array(keep, pa.int64())), pa.array([sets[i] for i in keep], pa.binary())], names=["sid", "shingles"])

    return run


def leaf_buckets(sets: DataFrame, runs: int, small: int = SMALL, depth: int = DEPTH) -> DataFrame:
    """sets(sid, sketch) -> (sid, path, n): the buckets of two sets or more in which the recursion ends.

    Below `depth`, a bucket is split on as long as that saves comparisons: if its parent's split made it so much smaller
    that BRANCH such buckets have fewer pairs than the parent.
    """
    picks = F.array(*[F.pmod(F.xxhash64("path", F.lit(j)), F.lit(SKETCH)).cast("int") for j in range(BRANCH)])

    def descend(nodes: DataFrame) -> DataFrame:
        down = nodes.select("sid", "path", "above", "sketch", F.explode(F.array_distinct(picks)).alias("i"))
        down = settled(down.select("sid", "above", F.xxhash64("path", "i", F.get("sketch", F.col("i"))).alias("path")))
        sizes = settled(down.groupBy("path").agg(F.count("*").alias("n")).filter("n > 1"))
        large = sizes.filter(F.col("n") > HOT)
        if not 0 < large.limit(SMALL_ROWS + 1).count() <= SMALL_ROWS:
            return settled(down.join(sizes, "path"))
        # the sets of a large bucket stay where they are: only their bucket's size goes to them
        known = down.join(F.broadcast(large), "path", "left")
        rest = known.filter(F.col("n").isNull()).drop("n").join(sizes.filter(F.col("n") <= HOT), "path")
        return settled(known.filter(F.col("n").isNotNull()).unionByName(rest))

    nodes = sets.select("sid", "sketch", F.explode(F.array(*[F.xxhash64(F.lit(r)) for r in range(runs)])).alias("path"), F.lit(1 << 62).alias("above"))
    leaves, level = None, 0
    while nodes is not None:
        level += 1
        found = descend(nodes)
        large = F.col("n") > small
        if level >= depth:
            large = large & (F.col("n").cast("double") * F.col("n") * BRANCH < F.col("above").cast("double") * F.col("above"))
        done = found.filter(~large)
        leaves = done if leaves is None else leaves.unionByName(done)
        on = found.filter(large).select("sid", "path", F.col("n").alias("above")).distinct()
        nodes = None if on.isEmpty() else on.join(sets.select("sid", "sketch"), "sid")
    return leaves.select("sid", "path", "n").distinct()


def _overlaps(rows: list[np.ndarray], block: int = 1024) -> np.ndarray:
    """Sizes of all pairwise intersections, by products of incidence matrices over the shared elements."""
    m = len(rows)
    owner = np.repeat(np.arange(m), [len(r) for r in rows])
    flat = np.concatenate(rows) if m else np.zeros(0, np.uint64)
    out = np.zeros((m, m), np.float32)
    if not len(flat):
        return out
    _, place, count = np.unique(flat, return_inverse=True, return_counts=True)
    place = place.ravel()
    shared = count > 1
    number = np.cumsum(shared) - 1
    keep = shared[place]
    owner, place = owner[keep], number[place[keep]]
    order = np.argsort(place, kind="stable")
    owner, place = owner[order], place[order]
    for a in range(0, int(shared.sum()), block):
        lo, hi = np.searchsorted(place, [a, a + block])
        x = np.zeros((m, block), np.float32)
        x[owner[lo:hi], place[lo:hi] - a] = 1
        out += x @ x.T
    return out


def _own_pairs(rows: pa.Table, first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Pairs of this block that have no smaller path in common; each pair once."""
    path = rows["path"][0].as_py()
    lists = [np.array([p for p in x if p < path], np.int64) for x in rows["paths"].to_pylist()]
    own = _overlaps(lists) == 0
    own &= (first[:, None] & second[None, :]) | (second[:, None] & first[None, :])
    np.fill_diagonal(own, False)
    return own


def _sides(rows: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    part = rows["part"].to_numpy()
    return part == rows["low"][0].as_py(), part == rows["high"][0].as_py()


def _candidates(num: int, den: int):
    """Sets of a block that have a pair to compare exactly."""

    def run(rows: pa.Table) -> pa.Table:
        sketch = np.stack(rows["sketch"].combine_chunks().flatten().to_numpy().reshape(-1, SKETCH).T)
        own = _own_pairs(rows, *_sides(rows))
        agree = np.zeros(own.shape, np.int16)
        for s in sketch:
            agree += s[:, None] == s[None, :]
        own &= agree >= (num / den - SKETCH_SLACK) * SKETCH
        give_back()
        rows = rows.filter(pa.array(own.any(axis=1))).select(["path", "low", "high", "part", "sid", "paths", "copies"])
        return rows.set_column(5, "paths", rows["paths"].cast(pa.list_(pa.int64())))

    return run


def _links(num: int, den: int):
    def run(rows: pa.Table) -> pa.Table:
        sets = [np.frombuffer(x.as_buffer(), "<u8") for x in rows["shingles"]]
        sid, copies = rows["sid"].to_pylist(), rows["copies"].to_numpy()
        size = np.array([len(s) for s in sets], np.float64)
        kind = np.float32 if len(size) and size.max() * 2 * (num + den) < 1 << 24 else np.float64  # whole numbers stay exact
        near = _overlaps(sets).astype(kind) * kind(num + den) >= (num * (size[:, None] + size[None, :])).astype(kind)
        first, second = _sides(rows)
        near &= (first[:, None] & second[None, :]) | (second[:, None] & first[None, :])
        np.fill_diagonal(near, False)
        links = (near & _own_pairs(rows, first, second)) @ copies.astype(np.int64)
        # one edge a set, to the least set of its part of the block
        order = sorted(range(len(sid)), key=lambda i: sid[i])
        root, todo = [-1] * len(sid), []
        for i in order:
            if root[i] < 0:
                todo = [i]
                root[i] = i
                while todo:
                    for j in np.flatnonzero(near[todo.pop()]).tolist():
                        if root[j] < 0:
                            root[j] = i
                            todo.append(j)
        keep = pa.array(near.any(axis=1))
        give_back()
        return pa.table({"sid": rows["sid"], "n_links": pa.array(links, pa.int64()), "root": pa.array([sid[r] for r in root], pa.binary())}).filter(keep)

    return run


def similarity_groups(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD, words: int = WORDS, recall: float = RECALL) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, class_id, n_links), a row for each row.

    class_id: the least document number of the group. n_links: other rows whose similarity reaches the threshold.
    """
    docs = docs.select("doc_id", "text")
    members = settled(docs.mapInArrow(_sketches(words), SETS_DDL))
    sets = settled(members.groupBy("sid").agg(F.min(F.coalesce("doc_id", F.lit(-(2**63)))).alias("least"), F.count("*").alias("copies"), F.first("sketch").alias("sketch")))
    leaves = settled(leaf_buckets(sets, runs_for(recall, min(threshold[0] / threshold[1], THRESHOLD[0] / THRESHOLD[1]))))
    paths = leaves.groupBy("sid").agg(F.array_sort(F.collect_list("path")).alias("paths"))  # at most runs * BRANCH ** levels of them
    parts = F.ceil(F.col("n") / BLOCK).cast("int")
    placed = (
        leaves.withColumn("parts", parts)
        .withColumn("part", F.pmod(F.xxhash64("sid"), F.col("parts")).cast("int"))
        .select("sid", "path", "part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
        .select("sid", "path", "part", F.least("part", "other").alias("low"), F.greatest("part", "other").alias("high"))
    )
    known = sets.select("sid", "copies", "sketch").join(paths, "sid")
    asked = placed.join(known, "sid")
    ddl = "path long, low int, high int, part int, sid binary, paths array<long>, copies long"
    wanted = settled(asked.groupBy("path", "low", "high").applyInArrow(_candidates(*threshold), ddl))
    # the whole sets of those only: a document of each, by its number; the set's name tells it from others of that number
    of = sets.select("sid", "least").join(wanted.select("sid").distinct(), "sid")
    texts = docs.join(of, F.coalesce(docs.doc_id, F.lit(-(2**63))) == of.least).select("sid", "text")
    shingles = texts.mapInArrow(_whole_sets(words), "sid binary, shingles binary")
    shingles = shingles.groupBy("sid").agg(F.first("shingles").alias("shingles"))  # rows may repeat
    found = settled(wanted.join(shingles, "sid").groupBy("path", "low", "high").applyInArrow(_links(*threshold), "sid binary, n_links long, root binary"))
    links = found.groupBy("sid").agg(F.sum("n_links").alias("links"))
    roots = components(found.select(F.col("sid").alias("a"), F.col("root").alias("b")))
    labelled = settled(sets.select("sid", "least", "copies").join(links, "sid", "left").join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid")))
    least = settled(labelled.groupBy("root").agg(F.min("least").alias("class_id"), F.count("*").alias("n")))
    # exact copies of one set, or sets of one group, may be a third of all rows
    verdict = looked_up(labelled, least, ["root"]).select("sid", F.when(F.col("class_id") > -(2**63), F.col("class_id")).alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.col("copies").alias("n"))
    grouped = looked_up(members.select("doc_id", "sid"), settled(verdict), ["sid"]).select("doc_id", "class_id", "n_links")
    alone = docs.filter(F.length(F.translate(F.coalesce("text", F.lit("")), " \t\n\x0b\x0c\r", "")) == 0)
    return grouped.unionByName(alone.select("doc_id", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links")))


def drop_near_copies(docs: DataFrame, threshold: tuple[int, int] = THRESHOLD, words: int = WORDS, recall: float = RECALL) -> DataFrame:
    """docs without all but one document of each group: that with the least number, once."""
    groups = similarity_groups(docs, threshold, words, recall)
    stay = groups.filter(F.col("doc_id").eqNullSafe(F.col("class_id"))).select(F.col("doc_id").alias("__stay")).distinct()
    kept = docs.join(stay, F.col("doc_id").eqNullSafe(F.col("__stay")), "left_semi")
    # rows that repeat number and text
    again = W.partitionBy("doc_id", F.xxhash64("text")).orderBy("doc_id")
    return kept.withColumn("__again", F.row_number().over(again)).filter("__again = 1").drop("__again")


def op1_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))


QUERIES = {"op1_jaccard_join": op1_jaccard_join}
SQL: dict[str, str] = {}
