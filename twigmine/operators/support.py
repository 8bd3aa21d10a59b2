"""Counting the transactions that hold candidate subtrees, in three physical forms.

`tidlist` keeps rows (nodes, pid, weight) and intersects by an equi-join: exact and simple, its shuffle grows with the
lists. `bitmap` keeps the lists as 4 KB bitmaps a bucket and intersects by `bitmap_and_agg`: a fixed size a list and
bucket; weights are bit planes. `recount` keeps no lists: candidates, which are few, meet every distinct pattern in a
broadcast join and only (candidate, count) is shuffled; this is the form for very large logs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidates of one level that may be broadcast; beyond, they go by blocks.
BROADCAST_ROWS = 200_000


def by_recount(candidates: DataFrame, dictionary: DataFrame) -> DataFrame:
    """candidates(nodes, ...) and dictionary(covered, weight) -> (nodes, freq).

    Only distinct last nodes are exploded: a pattern meets the candidates that end in one of its nodes, not all.
    """
    c = candidates.select("nodes", F.element_at("nodes", -1).alias("last"))
    small = candidates.sparkSession.conf.get("spark.sql.autoBroadcastJoinThreshold") != "-1"
    rows = dictionary.select("covered", "weight", F.explode("covered").alias("last"))
    joined = rows.join(c.hint("broadcast") if small and c.count() <= BROADCAST_ROWS else c, "last")
    hits = joined.filter(F.size(F.array_except("nodes", "covered")) == 0)
    return hits.groupBy("nodes").agg(F.sum("weight").alias("freq"))


def first_lists(chains: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Lists (nodes, pid, weight) of single-branch candidates, by testing the dictionary's patterns."""
    c = chains.select("nodes", F.element_at("nodes", -1).alias("last"))
    rows = dictionary.select("pid", "weight", F.explode("covered").alias("last"))
    return rows.join(c, "last").select("nodes", "pid", "weight")


def by_tidlist(candidates: DataFrame, lists: DataFrame) -> DataFrame:
    """candidates(nodes, left, right) and lists of their parts -> lists of the candidates."""
    left = lists.withColumnRenamed("nodes", "left")
    right = lists.select(F.col("nodes").alias("right"), "pid")
    return candidates.select("nodes", "left", "right").join(left, "left").join(right, ["right", "pid"]).select("nodes", "pid", "weight")


def to_bitmaps(lists: DataFrame) -> DataFrame:
    """(nodes, pid) -> (nodes, bucket, bits)."""
    place = lists.select("nodes", F.bitmap_bucket_number("pid").alias("bucket"), F.bitmap_bit_position("pid").alias("at"))
    return place.groupBy("nodes", "bucket").agg(F.bitmap_construct_agg("at").alias("bits"))


def weight_planes(dictionary: DataFrame) -> DataFrame:
    """(plane, bucket, bits): the pids whose weight has each binary digit; as many planes as the largest weight has digits."""
    planes = F.sequence(F.lit(0), F.length(F.bin("weight")) - 1)
    rows = dictionary.select("pid", "weight", F.explode(planes).alias("plane")).filter(F.expr("shiftright(weight, plane) & 1 = 1"))
    place = rows.select("plane", F.bitmap_bucket_number("pid").alias("bucket"), F.bitmap_bit_position("pid").alias("at"))
    return place.groupBy("plane", "bucket").agg(F.bitmap_construct_agg("at").alias("bits"))


def by_bitmap(candidates: DataFrame, bitmaps: DataFrame) -> DataFrame:
    """candidates(nodes, left, right) -> bitmaps of the candidates."""
    sides = candidates.select("nodes", F.explode(F.array("left", "right")).alias("part"))
    both = sides.join(bitmaps.withColumnRenamed("nodes", "part"), "part").groupBy("nodes", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("sides"))
    return both.filter("sides = 2 AND bitmap_count(bits) > 0").select("nodes", "bucket", "bits")


def bitmap_counts(bitmaps: DataFrame, planes: DataFrame) -> DataFrame:
    """(nodes, freq): each plane's common bits count for its power of two."""
    a = bitmaps.join(planes.withColumnRenamed("bits", "mask"), "bucket")
    both = a.select("nodes", "bucket", "plane", F.explode(F.array("bits", "mask")).alias("bits")).groupBy("nodes", "bucket", "plane").agg(F.bitmap_and_agg("bits").alias("bits"))
    return both.groupBy("nodes").agg(F.sum(F.bitmap_count("bits") * F.expr("shiftleft(1L, plane)")).alias("freq"))
