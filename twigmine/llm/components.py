"""Connected components by contraction, on edges that stay distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .state import written


def _straight(edges: DataFrame) -> DataFrame:
    return edges.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """edges(a, b), of any orderable type -> (node, root): the least node of each node's component.

    Each round every node of the contracted graph hangs under its least neighbour; pointers are doubled until they
    reach the tops of these trees; edges move to the tops, and loops go. Both loops take a logarithmic number of
    steps, and steps go through written tables, so estimates of plan sizes don't multiply.
    """
    edges = written(_straight(edges))
    roots = written(edges.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("root", F.col("node")))
    while not edges.isEmpty():
        up = written(edges.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("top")))  # a node without a smaller neighbour is a top
        while True:
            over = up.select(F.col("node").alias("top"), F.col("top").alias("higher"))
            jumped = written(up.join(over, "top", "left").select("node", F.coalesce("higher", "top").alias("top"), F.col("higher").isNotNull().alias("moved")))
            up = jumped.select("node", "top")
            if jumped.filter("moved").isEmpty():
                break
        roots = written(roots.join(up.select(F.col("node").alias("root"), "top"), "root", "left").select("node", F.coalesce("top", "root").alias("root")))
        for end in ("a", "b"):
            edges = edges.join(up.select(F.col("node").alias(end), F.col("top").alias("__top")), end, "left").withColumn(end, F.coalesce("__top", end)).drop("__top")
        edges = written(_straight(edges))
    return roots
