"""The cache workload: one query an event, drawn by hashes, over the record store."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..state import settled, small
from .logs import HASH_SQL, draw_hash
from .tables import table
from .xmlstore import FIELD_NODE

#: Chances in tenths of each field in an infrequent query (fixed values); the year is always there, as the predicate.
RARE = {"key": 1, "author": 7, "title": 9, "year": 10, "pages": 5, "crossref": 4, "booktitle": 7, "ee": 5, "url": 2, "review": 9, "comments": 3}
#: Templates of the frequent groups: fields that are always there, and one that is there nine times in ten.
GROUPS = (
    (("key", "title", "year", "crossref"), "ee"),
    (("key", "title", "year", "url"), "ee"),
    (("key", "author", "title", "year"), "booktitle"),
    (("author", "title", "year", "pages"), "ee"),
    (("title", "year", "booktitle", "url"), "ee"),
    (("key", "title", "year", "review"), "ee"),
)
HISTORY_SIGMA = "0.06"


def cache_queries(spark: SparkSession, sf_dir: str, upto: int | None = None) -> DataFrame:
    """(qid, seq, grp, nodes, pred): group 0 is infrequent; seq is the order of arrival. upto: the first so many alone."""
    from pyspark.sql import Window as W

    # numbered hour by hour: only the hours' counts, not the stream, are added up in one place, and only keys move
    rows = table(spark, sf_dir, "events").select(F.col("event_id").alias("qid"), "ts").withColumn("hour", F.date_trunc("hour", "ts"))
    before = W.orderBy("hour_").rowsBetween(W.unboundedPreceding, -1)
    hours = rows.groupBy(F.col("hour").alias("hour_")).agg(F.count("*").alias("n")).select("hour_", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    if upto is not None:  # they are in the hours that start below it: no other is dealt
        hours = settled(hours.filter(F.col("start") < upto))
        rows = rows.join(F.broadcast(hours.select("hour_")), F.col("hour").eqNullSafe(F.col("hour_")), "left_semi")
    placed = rows.withColumn("place", F.row_number().over(W.partitionBy("hour").orderBy("ts", "qid")))
    numbered = placed.join(F.broadcast(hours), F.col("hour").eqNullSafe(F.col("hour_"))).select("qid", (F.col("start") + F.col("place")).cast("long").alias("seq"))
    if upto is not None:
        numbered = numbered.filter(F.col("seq") <= upto)

    id_ = F.col("qid").cast("string")
    grp = (1 + F.floor((draw_hash(F.concat(F.lit("c"), id_)) % 100 - 4) / 16)).cast("int")
    # the group's fields with their chances, looked up once: a filter that Spark puts on `nodes` repeats this, hashes and all
    chances = [RARE, *[dict.fromkeys(always, 10) | {often: 9} for always, often in GROUPS]]
    field = lambda f, tenths: F.struct(F.lit(FIELD_NODE[f]).alias("node"), F.lit(f).alias("field"), F.lit(tenths).alias("tenths"))
    own = F.get(F.array(*[F.array(*[field(f, c[f]) for f in FIELD_NODE if f in c]) for c in chances]), F.col("grp"))
    own = F.coalesce(own, F.array().cast("array<struct<node:int,field:string,tenths:int>>"))
    drawn = F.filter(own, lambda x: (x["tenths"] >= 10) | (draw_hash(F.concat(id_, x["field"])) % 10 < x["tenths"]))
    nodes = F.concat(F.array(F.lit(1), F.lit(2)), F.transform(drawn, lambda x: x["node"]))
    pred = (1995 + draw_hash(F.concat(F.lit("y"), id_)) % 7).cast("string")
    return numbered.withColumn("grp", grp).select("qid", "grp", nodes.alias("nodes"), pred.alias("pred"), "seq")


def _has_sql(field: str) -> str:
    t = f"{HASH_SQL.format(f"CAST(event_id AS VARCHAR) || '{field}'")} % 10"
    parts = [f"(grp = 0 AND {t} < {RARE[field]})"]
    for i, (always, often) in enumerate(GROUPS, 1):
        if field in always:
            parts.append(f"grp = {i}")
        elif field == often:
            parts.append(f"(grp = {i} AND {t} < 9)")
    return " OR ".join(parts)


QUERIES_SQL = f"""
    q0 AS (SELECT event_id, ts, CAST(CASE WHEN u < 4 THEN 0 ELSE 1 + (u - 4) // 16 END AS INTEGER) AS grp FROM (SELECT event_id, ts, {HASH_SQL.format("'c' || event_id")} % 100 AS u FROM events)),
    q AS (SELECT event_id AS qid, row_number() OVER (ORDER BY ts, event_id) AS seq, grp,
            list_filter([1, 2, {", ".join(f"CASE WHEN {_has_sql(f)} THEN {i} END" for f, i in FIELD_NODE.items())}], lambda x: x IS NOT NULL) AS nodes,
            CAST(1995 + {HASH_SQL.format("'y' || event_id")} % 7 AS VARCHAR) AS pred FROM q0)"""


def costed(queries: DataFrame, hist: DataFrame) -> DataFrame:
    """queries with cost and size from the per-year histogram.

    cost: over the pattern's edges, rows of both ends and of the result; size: bytes of the fields asked for. Only
    distinct (nodes, pred) meet the histogram, which has one row a tag and year; where they are few, the queries stay in
    place and only what is distinct moves. They are settled, or else the explode below puts its filters on `nodes` into the
    stream.
    """
    distinct = settled(queries.select("nodes", "pred").distinct())
    total = hist.groupBy("node").agg(F.sum("n").alias("all"))
    nodes = distinct.select("nodes", "pred", F.explode("nodes").alias("node"))
    rows = nodes.join(F.broadcast(hist.select("node", F.col("year").alias("pred"), "n", "bytes")), ["node", "pred"], "left").join(F.broadcast(total), "node")
    # an edge reads its parent's rows and its own, in all years, and gives those of the year
    edge = F.when(F.col("node") > 1, 2 * F.col("all") + F.coalesce("n", F.lit(0))).otherwise(0)
    each = rows.groupBy("nodes", "pred").agg(F.sum(edge).cast("long").alias("cost"), F.sum(F.coalesce("bytes", F.lit(0))).cast("long").alias("size"))
    return queries.join(small(settled(each)), ["nodes", "pred"])
