"""Rewriting queries towards frequent patterns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..state import small


def distance(a: Column, b: Column, kind: str = "sym") -> Column:
    """sym: nodes in one of the two only; missing: nodes of b that a lacks; jaccard: share not in common, in thousandths."""
    if kind == "sym":
        return F.size(F.array_except(a, b)) + F.size(F.array_except(b, a))
    if kind == "missing":
        return F.size(F.array_except(b, a))
    if kind == "jaccard":
        return (1000 - F.floor(1000 * F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b)))).cast("int")
    raise ValueError(kind)


def merge_patterns(a: Column, b: Column) -> Column:
    return F.array_sort(F.array_union(a, b))


def nearest_frequent(queries: DataFrame, frequent: DataFrame, kind: str = "sym") -> DataFrame:
    """Distinct query patterns with their nearest frequent one: ties by larger support, then smaller nodes.

    The frequent set of a cache is what may be kept; it is broadcast if it is counted to be small, and meets distinct
    patterns only.
    """
    distinct = queries.select("nodes").distinct()
    f = frequent.select(F.col("nodes").alias("near"), "freq")
    pairs = distinct.crossJoin(small(f)).select("nodes", F.struct(distance(F.col("nodes"), F.col("near"), kind).alias("d"), (-F.col("freq")).alias("f"), F.col("near").alias("near")).alias("x"))
    best = pairs.groupBy("nodes").agg(F.min("x").alias("x"))
    return best.select("nodes", F.col("x.near").alias("near"), F.col("x.d").alias("distance"), (-F.col("x.f")).alias("freq"))


def rewrite_queries(queries: DataFrame, frequent: DataFrame, tau: int = 2, kind: str = "sym") -> DataFrame:
    """queries with `cached_nodes`: merged with the nearest frequent pattern where that is within tau, else as asked."""
    near = nearest_frequent(queries, frequent, kind)
    rows = queries.join(near, "nodes", "left")
    return rows.withColumn("cached_nodes", F.when(F.col("distance") <= tau, merge_patterns(F.col("nodes"), F.col("near"))).otherwise(F.col("nodes")))


def is_frequent(queries: DataFrame, frequent: DataFrame, column: str = "cached_nodes") -> DataFrame:
    """queries with `frequent`: the pattern is a frequent one, or was merged with one."""
    member = frequent.select(F.col("nodes").alias(column), F.lit(True).alias("__m"))
    return queries.join(small(member), column, "left").withColumn("frequent", F.coalesce("__m", F.lit(False))).drop("__m")


def contains_frequent(queries: DataFrame, frequent: DataFrame, least: int = 1, column: str = "nodes") -> DataFrame:
    """queries with `frequent`: the pattern holds a frequent one of at least `least` edges. Distinct patterns meet them."""
    large = frequent.filter(F.size("nodes") > least).select(F.col("nodes").alias("__f"))
    pairs = queries.select(column).distinct().crossJoin(small(large)).filter(F.size(F.array_except("__f", column)) == 0)
    return queries.join(pairs.select(column, F.lit(True).alias("__m")).distinct(), column, "left").withColumn("frequent", F.coalesce("__m", F.lit(False))).drop("__m")


def select_views(queries: DataFrame, views: DataFrame, budget: int) -> DataFrame:
    """Views to keep within a budget of bytes: by cost saved a byte, densest first, up to the first that does not fit.

    queries(nodes, pred, cost): the history; views(nodes, pred, size): candidates. A view saves the cost of the queries
    that it answers alone. Distinct queries meet the views of their predicate; views are few (a frequent set's).
    """
    from pyspark.sql import Window as W

    weighed = queries.groupBy(F.col("nodes").alias("q"), "pred").agg(F.sum("cost").alias("cost"))
    saved = views.join(weighed, "pred").filter(F.size(F.array_except("q", "nodes")) == 0).groupBy("nodes", "pred", "size").agg(F.sum("cost").cast("long").alias("saved"))
    order = W.orderBy(F.desc(F.col("saved") / F.greatest("size", F.lit(1))), "nodes", "pred").rowsBetween(W.unboundedPreceding, 0)
    return saved.withColumn("upto", F.sum("size").over(order)).filter(F.col("upto") <= budget).select("nodes", "pred", "size", "saved")


def answerable(q_nodes: Column, q_pred: Column, e_nodes: Column, e_pred: Column) -> Column:
    return (F.size(F.array_except(q_nodes, e_nodes)) == 0) & q_pred.eqNullSafe(e_pred)


def benefit(p: Column, cost: Column, size: Column) -> Column:
    return p * cost / F.greatest(size, F.lit(1))
