"""Candidate subtrees of one more edge: joins within classes, deepenings, and pruning.

Frequent subtrees of k edges come as (nodes, freq). A class is what shares the first k nodes. Every candidate is made
once, so no step needs a distinct.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.encoding import drop_each_leaf, is_chain, leaves
from ..guides import Guide


def guide_edges(spark: SparkSession, guide: Guide) -> DataFrame:
    """(node, parent) below the root: at most guides.MAX_NODES rows, so it may be broadcast."""
    return F.broadcast(spark.createDataFrame([(i, guide.parent(i)) for i in range(2, guide.size + 1)], "node int, parent int"))


def tail_append(subtrees: DataFrame, guide: Guide) -> DataFrame:
    """All ways to add a node after the last: (nodes, generator)."""
    edges = guide_edges(subtrees.sparkSession, guide)
    grown = subtrees.select(F.col("nodes").alias("generator")).join(edges, F.expr("array_contains(generator, parent) AND node > element_at(generator, -1)"))
    return grown.select(F.array_append("generator", F.col("node")).alias("nodes"), "generator")


def tail_deepen(subtrees: DataFrame, guide: Guide) -> DataFrame:
    """All children of the last node: (nodes, generator)."""
    edges = guide_edges(subtrees.sparkSession, guide)
    grown = subtrees.select(F.col("nodes").alias("generator"), F.element_at("nodes", -1).alias("parent")).join(edges, "parent")
    return grown.select(F.array_append("generator", F.col("node")).alias("nodes"), "generator")


def sibling_join(subtrees: DataFrame) -> DataFrame:
    """Members of a class with each later member: (nodes, left, right).

    An equi-join on the class; `a.last < b.last` lets each pair through once.
    """
    n = F.size("nodes")
    rows = subtrees.select("nodes", F.slice("nodes", F.lit(1), n - 1).alias("prefix"), F.element_at("nodes", -1).alias("last"))
    a = rows.withColumnsRenamed({"nodes": "left", "last": "a"})
    b = rows.withColumnsRenamed({"nodes": "right", "last": "b"})
    return a.join(b, "prefix").filter("a < b").select(F.array_append("left", F.col("b")).alias("nodes"), "left", "right")


def kind(nodes: Column, joined: Column, guide: Guide) -> Column:
    """join, chain (tested against the log) or bushy (a deepening with several leaves)."""
    return F.when(joined, "join").when(is_chain(nodes, guide), "chain").otherwise("bushy")


def with_other_part(deepened: DataFrame, frequent: DataFrame, guide: Guide, prune: str = "one") -> DataFrame:
    """Bushy deepenings (nodes, generator) -> (nodes, left, right): another frequent subtree that makes them with the generator.

    It drops a leaf other than the last. Candidates without any are pruned.
    """
    last = F.element_at("nodes", -1)
    others = deepened.select("nodes", "generator", F.explode(F.filter(leaves(F.col("nodes"), guide), lambda x: x != last)).alias("leaf"))
    probes = others.select("nodes", "generator", F.array_except("nodes", F.array("leaf")).alias("part"))
    hits = probes.join(frequent.select(F.col("nodes").alias("part")), "part").groupBy("nodes", "generator").agg(F.min("part").alias("part"))
    return hits.select("nodes", F.col("generator").alias("left"), F.col("part").alias("right"))


def all_parts_frequent(candidates: DataFrame, frequent: DataFrame, guide: Guide) -> DataFrame:
    """Candidates all of whose subtrees with one edge less are frequent; their columns."""
    parts = candidates.select("nodes", F.size(drop_each_leaf(F.col("nodes"), guide)).alias("need"), F.explode(drop_each_leaf(F.col("nodes"), guide)).alias("part"))
    full = parts.join(frequent.select(F.col("nodes").alias("part")), "part").groupBy("nodes", "need").agg(F.count("*").alias("got")).filter("got = need").select("nodes")
    return candidates.join(full, "nodes", "left_semi")


def candidates(frequent: DataFrame, guide: Guide, prune: str = "one") -> DataFrame:
    """(nodes, kind, left, right) for a level's frequent subtrees; right is null for chains.

    prune: `one` looks for one other part of bushy deepenings, `all` asks for every part of every candidate, `none`
    keeps bushy deepenings whatever their parts (their support then comes from counting).
    """
    joined = sibling_join(frequent).select("nodes", F.lit("join").alias("kind"), "left", "right")
    deep = tail_deepen(frequent, guide)
    chain = deep.filter(is_chain(F.col("nodes"), guide)).select("nodes", F.lit("chain").alias("kind"), F.col("generator").alias("left"), F.lit(None).cast("array<int>").alias("right"))
    bushy = deep.filter(~is_chain(F.col("nodes"), guide))
    if prune == "none":
        found = bushy.select("nodes", F.lit("bushy").alias("kind"), F.col("generator").alias("left"), F.lit(None).cast("array<int>").alias("right"))
    else:
        found = with_other_part(bushy, frequent, guide).select("nodes", F.lit("bushy").alias("kind"), "left", "right")
    out = joined.unionByName(chain).unionByName(found)
    return all_parts_frequent(out, frequent, guide) if prune == "all" else out


def level_one(spark: SparkSession, guide: Guide) -> DataFrame:
    return spark.createDataFrame([([1, c],) for c in guide.children[1]], "nodes array<int>")
