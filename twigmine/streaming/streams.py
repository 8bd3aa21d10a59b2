"""The log as a stream of events: windowed supports, sessions, joins, a stateful cache, and re-mining.

Each query runs over the table's files with `availableNow` and equals its batch twin, which carries the SQL.
"""

from __future__ import annotations

from array import array
from bisect import bisect_left
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import cache as C
from ..operators import mining
from ..sources.tables import table
from ..state import own_folder, settled

LATE = "1 hour"


def event_stream(spark: SparkSession, d: str, files: int = 4) -> DataFrame:
    """events as a file stream with an explicit schema and event time."""
    schema = table(spark, d, "events").schema
    folder, name = d, "events.parquet"
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files)
    # a table may be one file or a folder of files
    rows = stream.option("pathGlobFilter", name).parquet(folder) if _single_file(spark, d) else stream.parquet(f"{folder}/{name}")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def _single_file(spark: SparkSession, d: str) -> bool:
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{d}/events.parquet")
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isFile()


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a streaming query gives until its source is read, by way of a folder."""
    spark = stream.sparkSession
    at = own_folder(spark, "stream")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/batch={number}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/log").trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    schema = T.StructType([*stream.schema, T.StructField("batch", T.IntegerType())])
    return spark.read.schema(schema).option("basePath", f"{at}/out").parquet(f"{at}/out")


def tumbling(events: DataFrame) -> DataFrame:
    w = F.window("ts", "1 day")
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame) -> DataFrame:
    w = F.window("ts", "2 days", "1 day")
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame) -> DataFrame:
    """A user's events with gaps under two hours, as one pattern of types."""
    w = F.session_window("ts", "2 hours")
    rows = events.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), F.array_sort(F.collect_set("event_type")).alias("types"))
    return rows.select("user_id", F.unix_micros("w.start").alias("start"), "n", F.array_join("types", ".").alias("types"))


def deduplicated(events: DataFrame, streaming: bool) -> DataFrame:
    rows = events.dropDuplicatesWithinWatermark(["event_id"]) if streaming else events.dropDuplicates(["event_id"])
    return rows.select("event_id", "event_type")


def with_priorities(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream and static table: each event with its user's market segment, if the user is a customer."""
    static = customers.select("c_custkey", "c_mktsegment")
    return events.join(static, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment")


def purchases_after_clicks(events: DataFrame, other: DataFrame) -> DataFrame:
    """Stream and stream: purchases with the user's clicks in the hour before."""
    a = events.filter("event_type = 'purchase'").select(F.col("event_id").alias("p"), F.col("user_id").alias("u"), F.col("ts").alias("pt"))
    b = other.filter("event_type = 'click'").select(F.col("event_id").alias("c"), F.col("user_id").alias("v"), F.col("ts").alias("ct"))
    return a.join(b, F.expr("u = v AND ct <= pt AND ct >= pt - INTERVAL 1 HOUR")).select("p", "c")


#: Event types whose results the pattern-aware caches hold on to.
WANTED = ("purchase", "view")


def _served(cache: C.Cache, event_type: str) -> bool:
    return cache.ask([event_type], None, [event_type], 1, 1, event_type in WANTED)[0]


def stateful_cache(events: DataFrame, capacity: int = 2, policy: str = "lru") -> DataFrame:
    """One cache of unit entries a user over the events' types, under any policy: hits by event, in order of event time.

    Rows are (user_id, place, event_id, hit), for the mode `update`. Events may arrive in any order: what lies at and
    behind a late one is answered anew, and the last row of a place holds. So the state is the user's events besides
    the entries in order of use; where all new events come after all old ones, the entries alone are gone on from.
    """
    import pandas as pd

    def step(key, frames, state):
        new = pd.concat(list(frames)).sort_values(["ts", "event_id"])  # a user's rows may come in several frames
        fresh = list(zip(new["ts"].astype("datetime64[us]").astype("int64").tolist(), new["event_id"].tolist(), new["event_type"].tolist(), strict=True))
        cache = C.Cache(policy, capacity)
        old, held = [], ""
        if state.exists:
            times, ids, types, held = state.get
            old = list(zip(array("q", times), array("q", ids), types.split(","), strict=True))
        start = bisect_left(old, fresh[0][:2], key=lambda r: r[:2]) if old else 0
        rows = sorted(old + fresh, key=lambda r: r[:2]) if start < len(old) else old + fresh
        for x in held.split(",") if start == len(old) and held else [r[2] for r in rows[:start]] if start < len(old) else []:
            _served(cache, x)
        out = [(key[0], place, r[1], _served(cache, r[2])) for place, r in enumerate(rows[start:], start)]
        times, ids, types = zip(*rows, strict=True)
        state.update((array("q", times).tobytes(), array("q", ids).tobytes(), ",".join(types), ",".join(x for (nodes, _) in cache.entries for x in nodes)))
        yield pd.DataFrame(out, columns=["user_id", "place", "event_id", "hit"])

    rows = "user_id long, place long, event_id long, hit boolean"
    return events.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(step, rows, "times binary, ids binary, types string, held string", "update", "NoTimeout")


def last_answers(rows: DataFrame) -> DataFrame:
    """(event_id, hit) from the drained rows of `stateful_cache`: of each place, the row of the last batch."""
    last = rows.groupBy("user_id", "place").agg(F.max_by(F.struct("event_id", "hit"), "batch").alias("x"))
    return last.select("x.event_id", "x.hit")


def cache_by_user(events: DataFrame, capacity: int = 2, policy: str = "lru") -> DataFrame:
    """The batch twin of `stateful_cache`, one user's events a group."""
    import pyarrow as pa

    def step(t: pa.Table) -> pa.Table:
        t = t.sort_by([("ts", "ascending"), ("event_id", "ascending")])
        cache = C.Cache(policy, capacity)
        return pa.table({"event_id": t["event_id"], "hit": pa.array([_served(cache, x) for x in t["event_type"].to_pylist()], pa.bool_())})

    return events.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInArrow(step, "event_id long, hit boolean")


def late_events(spark: SparkSession, d: str) -> DataFrame:
    """How many events come too late: errors are replayed after all else, and those behind the watermark are dropped.

    The count is that of the query's progress reports. Lateness goes by the watermark of the batch before, so one event
    makes a batch of its own in between.
    """
    at = own_folder(spark, "stream")
    events = _batch(spark, d)
    first = events.filter("event_type <> 'error'").agg(F.min("event_id")).first()[0]
    good = F.col("event_type") != "error"
    for number, part in enumerate((events.filter(good & (F.col("event_id") != first)), events.filter(good & (F.col("event_id") == first)), events.filter(~good))):
        part.coalesce(1).write.parquet(f"{at}/in/{number}")
    stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
    kept = stream.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/batch={number}")

    query = kept.writeStream.option("checkpointLocation", f"{at}/log").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    late = sum(x["numRowsDroppedByWatermark"] for p in query.recentProgress for x in p["stateOperators"])
    kept_rows = spark.read.schema("event_id long").parquet(f"{at}/out").count()
    return spark.createDataFrame([(kept_rows, late)], "kept bigint, late bigint")


def remine(spark: SparkSession, d: str, sigma: str = "0.1", days_at_once: int = 1) -> DataFrame:
    """Incremental mining: each micro-batch adds to a dictionary of patterns; the frequent set is mined from it.

    Dictionaries add up, so the last result equals mining all at once. Returns the last frequent set.
    """
    from ..guides import Guide

    types = ("click", "error", "purchase", "signup", "view")
    guide = Guide.from_paths(("event", t, b) for t in types for b in ("low", "mid", "high"))
    node = {tuple(guide.path(i)): i for i in range(1, guide.size + 1)}
    held: list[DataFrame] = []
    state: dict[str, DataFrame] = {}

    def number(events: DataFrame) -> DataFrame:
        band = F.when(F.col("value") < 10, "low").when(F.col("value") < 40, "mid").otherwise("high")
        leaf = F.lit(None)
        for (_, t, b), i in ((p, i) for p, i in node.items() if len(p) == 3):
            leaf = F.when((F.col("event_type") == t) & (band == b), F.array(F.lit(1), F.lit(node["event", t]), F.lit(i))).otherwise(leaf)
        return events.select(leaf.alias("nodes"))

    def add(batch: DataFrame, _: int) -> None:
        new = number(batch).groupBy("nodes").agg(F.count("*").alias("weight"))
        both = new if not held else held[-1].unionByName(new).groupBy("nodes").agg(F.sum("weight").alias("weight"))
        held.append(settled(both))
        state["frequent"] = mining.mine_covered(held[-1], guide, sigma).frequent  # a dictionary is a log with weights

    at = own_folder(spark, "stream")
    event_stream(spark, d).writeStream.option("checkpointLocation", at).trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return state["frequent"]


def _batch(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _drain(shape: Callable[[DataFrame], DataFrame], mode: str = "complete") -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, d: str) -> DataFrame:
        out = drained(shape(event_stream(spark, d)), mode)
        last = out.agg(F.max("batch")).first()[0]
        out = out.filter(F.col("batch") == last) if mode == "complete" else out
        return out.drop("batch")

    return run


def _marked(spark: SparkSession, d: str) -> DataFrame:
    return event_stream(spark, d).withWatermark("ts", LATE)


_DAY = "(epoch_us(ts) // 86400000000) * 86400000000"
_SESSION_SQL = """
    WITH e AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 7200000000 THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM e)
    SELECT user_id, min(epoch_us(ts)) AS start, count(*) AS n, string_agg(DISTINCT event_type, '.' ORDER BY event_type) AS types FROM s GROUP BY user_id, g"""

QUERIES = {
    "st_tumbling": _drain(tumbling),
    "st_sliding": _drain(sliding),
    "st_session": _drain(sessions),
    "st_dedup": lambda s, d: drained(deduplicated(_marked(s, d), True)).drop("batch"),
    "st_static_join": lambda s, d: drained(with_priorities(event_stream(s, d), table(s, d, "customer"))).drop("batch"),
    "st_stream_join": lambda s, d: drained(purchases_after_clicks(_marked(s, d), _marked(s, d))).drop("batch"),
    "st_stateful_cache": lambda s, d: last_answers(drained(stateful_cache(event_stream(s, d)), "update")),
    "st_stateful_pattern_cache": lambda s, d: last_answers(drained(stateful_cache(event_stream(s, d), policy="pattern_lru"), "update")),
    "st_late": late_events,
    "st_remine": lambda s, d: remine(s, d).select(F.col("k").cast("long").alias("k"), F.array_join("nodes", ".").alias("nodes"), F.col("freq").cast("long").alias("freq")),
    "st_tumbling_batch": lambda s, d: tumbling(_batch(s, d)),
    "st_sliding_batch": lambda s, d: sliding(_batch(s, d)),
    "st_session_batch": lambda s, d: sessions(_batch(s, d)),
    "st_cache_batch": lambda s, d: cache_by_user(_batch(s, d)),
    "st_pattern_cache_batch": lambda s, d: cache_by_user(_batch(s, d), policy="pattern_lru"),
}
_TUMBLING = f"SELECT {_DAY} AS start, event_type, count(*) AS n FROM events GROUP BY ALL"
_SLIDING = f"SELECT start, event_type, count(*) AS n FROM (SELECT unnest([{_DAY}, {_DAY} - 86400000000]) AS start, event_type FROM events) GROUP BY ALL"
_USERS = f"""SELECT user_id AS who, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS seq, event_id AS qid, nodes, 'any' AS pred, 1 AS cost, 1 AS size, nodes AS kept_nodes, 1 AS kept_size, 1 AS kept_cost, event_type IN {WANTED} AS frequent, 1 AS p
    FROM (SELECT *, [ascii(event_type)] AS nodes FROM events)"""


def _users_sql(policy: str) -> str:
    return f"WITH RECURSIVE {C.trace_sql(_USERS, f"SELECT '{policy}' AS policy, 2 AS capacity, 1000000000 AS n_queries")} SELECT qid AS event_id, hit FROM trace"


def _remine_sql(sigma: str = "0.1") -> str:
    """Frequent subtrees of one-path patterns: a type, or a type with a band."""
    types = "', '".join(("click", "error", "purchase", "signup", "view"))
    return f"""WITH t AS (SELECT 2 + 4 * (list_position(['{types}'], event_type) - 1) AS a, CASE WHEN value < 10 THEN 2 WHEN value < 40 THEN 3 ELSE 1 END AS b FROM events),
      c AS (SELECT 1 AS k, '1.' || a AS nodes, count(*) AS freq FROM t GROUP BY a UNION ALL SELECT 2, '1.' || a || '.' || (a + b), count(*) FROM t GROUP BY a, b)
      SELECT CAST(k AS BIGINT) AS k, nodes, freq FROM c WHERE freq >= ceil(CAST({sigma} AS DECIMAL(10, 6)) * (SELECT count(*) FROM events))"""


SQL = {
    "st_stateful_cache": _users_sql("lru"),
    "st_cache_batch": _users_sql("lru"),
    "st_stateful_pattern_cache": _users_sql("pattern_lru"),
    "st_pattern_cache_batch": _users_sql("pattern_lru"),
    "st_late": "WITH o AS (SELECT min(event_id) AS first FROM events WHERE event_type <> 'error'), m AS (SELECT max(ts) - INTERVAL 1 HOUR AS w FROM events, o WHERE event_type <> 'error' AND event_id <> first) SELECT count(*) FILTER (event_type <> 'error' OR epoch_ms(ts) > epoch_ms(w)) AS kept, count(*) FILTER (event_type = 'error' AND epoch_ms(ts) <= epoch_ms(w)) AS late FROM events, m",
    "st_remine": _remine_sql(),
    "st_tumbling": _TUMBLING,
    "st_tumbling_batch": _TUMBLING,
    "st_sliding": _SLIDING,
    "st_sliding_batch": _SLIDING,
    "st_session": _SESSION_SQL,
    "st_session_batch": _SESSION_SQL,
    "st_dedup": "SELECT DISTINCT event_id, event_type FROM events",
    "st_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
    "st_stream_join": "SELECT a.event_id AS p, b.event_id AS c FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 1 HOUR WHERE a.event_type = 'purchase' AND b.event_type = 'click'",
}
