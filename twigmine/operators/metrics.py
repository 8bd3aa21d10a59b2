"""Measures of mining runs and of cache traces."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RUN = ("policy", "capacity", "n_queries")


def cost_saving_ratio(trace: DataFrame) -> DataFrame:
    """Over distinct queries: times answered by the cache, weighted by cost, against times issued."""
    return trace.groupBy(*RUN).agg(F.round(F.sum(F.when(F.col("hit"), F.col("cost")).otherwise(0)) / F.sum("cost"), 6).alias("csr"))


def average_response(trace: DataFrame, per_hit: int = 0) -> DataFrame:
    """Mean of what answering took: `per_hit` on a hit, else the cost of the query that ran."""
    return trace.groupBy(*RUN).agg(F.round(F.avg(F.when(F.col("hit"), F.lit(per_hit)).otherwise(F.col("paid"))), 3).alias("avg_response"))


def partial_use(trace: DataFrame) -> DataFrame:
    """Queries answered in full, those of which a cached result has a part only, and the mean share that is cached."""
    some = (~F.col("hit") & (F.col("part") > 0)).cast("int")
    return trace.groupBy(*RUN).agg(F.round(F.avg(F.col("hit").cast("int")), 6).alias("full"), F.round(F.avg(some), 6).alias("in_part"), F.round(F.avg("part"), 6).alias("share"))


def hit_rate(trace: DataFrame) -> DataFrame:
    return trace.groupBy(*RUN).agg(F.round(F.avg(F.col("hit").cast("int")), 6).alias("hit_rate"))


def policy_gap(trace: DataFrame, aware: str = "pattern_lru", plain: str = "lru") -> DataFrame:
    """Mean response of two policies by capacity and query count, and their difference."""
    by = average_response(trace).filter(F.col("policy").isin(aware, plain)).groupBy("capacity", "n_queries").pivot("policy", [aware, plain]).agg(F.first("avg_response"))
    return by.select("capacity", "n_queries", F.col(aware).alias("aware"), F.col(plain).alias("plain"), F.round(F.col(plain) - F.col(aware), 3).alias("gap"))


def test_saving(ours: list[tuple], baseline: list[tuple]) -> tuple[int, int, float]:
    """Logical tests of both runs, and the share saved."""
    a, b = sum(x[4] for x in ours), sum(x[4] for x in baseline)
    return a, b, 1 - a / b if b else 0.0


def over_count(path: DataFrame, tree: DataFrame) -> DataFrame:
    """By size: subtrees frequent by leaf chains, those of them not frequent as a whole, and the support that is too much."""
    both = path.select("k", "nodes", F.col("freq").alias("p")).join(tree.select("nodes", F.col("freq").alias("t")), "nodes", "left")
    return both.groupBy("k").agg(F.count("*").alias("n"), F.sum(F.col("t").isNull().cast("long")).alias("n_false"), F.sum(F.col("p") - F.coalesce("t", F.lit(0))).alias("excess"))
