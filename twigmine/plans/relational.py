"""The relational operators around the methods, each on a given table with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.inclusion import label_le
from ..guides import G11, enumerate_subtrees
from ..sources.logs import HASH_SQL, LINE_KEY, LINE_KEY_SQL, draw_hash
from ..sources.tables import event_props, table, xml_snippets
from ..state import own_folder, settled
from .queries import g_sql, rst_sql

QUERIES: dict = {}
SQL: dict[str, str] = {}


def op(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def _cents(c: str) -> str:
    return f"CAST(round({c} * 100) AS BIGINT)"


LINEITEM, ORDERS = ("lineitem",), ("orders",)


@op("op_scan_project", f"SELECT l_orderkey, l_partkey, l_linenumber, {_cents('l_extendedprice * (1 - l_discount)')} AS net_cents FROM lineitem")
def op_scan_project(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "lineitem")
    return t.select("l_orderkey", "l_partkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long").alias("net_cents"))


@op("op_filter_pred", "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1998-01-01' AND o_orderstatus IN ('O', 'F') AND o_orderpriority LIKE '%H' AND o_custkey IS NOT DISTINCT FROM o_custkey")
def op_filter_pred(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "orders").filter("o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1998-01-01'")
    return t.filter(F.col("o_orderstatus").isin("O", "F") & F.col("o_orderpriority").like("%H") & F.col("o_custkey").eqNullSafe(F.col("o_custkey"))).select("o_orderkey", "o_orderpriority")


@op("op_scan_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events WHERE CAST(json_extract(props, '$.k') AS INTEGER) >= 50")
def op_scan_json(spark: SparkSession, d: str) -> DataFrame:
    return event_props(table(spark, d, "events")).filter("k >= 50").select("event_id", "k")


@op("op_scan_xml", "SELECT page_id, page_id AS id, length(html) AS size, CAST(page_id AS VARCHAR) AS id_by_xpath FROM pages")
def op_scan_xml(spark: SparkSession, d: str) -> DataFrame:
    return xml_snippets(table(spark, d, "pages"))


@op("op_sink_roundtrip", "SELECT CAST(year(o_orderdate) AS INTEGER) AS year, count(*) AS n, min(o_orderkey) AS first FROM orders GROUP BY 1")
def op_sink_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    at = own_folder(spark, "orders")
    table(spark, d, "orders").withColumn("year", F.year("o_orderdate")).write.partitionBy("year").parquet(at)
    return spark.read.parquet(at).groupBy("year").agg(F.count("*").alias("n"), F.min("o_orderkey").alias("first"))


@op("op_join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def op_join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    nations = F.broadcast(table(spark, d, "nation"))  # 25 rows, by the data model
    return table(spark, d, "customer").join(nations, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@op("op_join_hash", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
def op_join_hash(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").join(table(spark, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")


@op("op_join_smj", "SELECT o_orderkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def op_join_smj(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").join(table(spark, d, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@op("op_join_left", "SELECT p_partkey, count(l_orderkey) AS n FROM part LEFT JOIN lineitem ON p_partkey = l_partkey GROUP BY p_partkey")
def op_join_left(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").join(table(spark, d, "lineitem"), F.col("p_partkey") == F.col("l_partkey"), "left").groupBy("p_partkey").agg(F.count("l_orderkey").alias("n"))


@op("op_join_full", "SELECT coalesce(l.doc_id, d.doc_id) AS doc_id, l.doc_id IS NOT NULL AS labelled, d.doc_id IS NOT NULL AS present FROM labels l FULL JOIN documents d ON l.doc_id = d.doc_id")
def op_join_full(spark: SparkSession, d: str) -> DataFrame:
    a, b = table(spark, d, "labels").select(F.col("doc_id").alias("a")), table(spark, d, "documents").select(F.col("doc_id").alias("b"))
    return a.join(b, F.col("a") == F.col("b"), "full").select(F.coalesce("a", "b").alias("doc_id"), F.col("a").isNotNull().alias("labelled"), F.col("b").isNotNull().alias("present"))


@op("op_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
def op_join_cross(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "region").crossJoin(F.broadcast(table(spark, d, "nation"))).select("r_name", "n_name")


@op("op_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def op_semi(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@op("op_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def op_anti(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@op("op_join_theta", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN part ON s_acctbal < p_retailprice GROUP BY s_suppkey")
def op_join_theta(spark: SparkSession, d: str) -> DataFrame:
    """Counting needs no pairs: a running count over the merged orders of both sides answers the theta join.

    Values are cut into bands first, so that no single task sorts everything: counts of whole bands above, and the
    rest within the band.
    """
    s = table(spark, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("x"))
    p = table(spark, d, "part").select(F.col("p_retailprice").alias("y"))
    band = lambda c: F.floor(F.col(c) / 100)
    sizes = p.groupBy(band("y").alias("b")).agg(F.count("*").alias("c"))
    above = sizes.select("b", (F.sum("c").over(W.orderBy(F.desc("b"))) - F.col("c")).alias("above"), "c")
    bands = s.select(band("x").alias("b")).distinct().join(above.select(F.col("b").alias("pb"), "c"), F.col("pb") > F.col("b"), "left").groupBy("b").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("whole"))
    within = s.withColumn("b", band("x")).join(p.withColumn("b", band("y")), "b").filter("x < y").groupBy("s_suppkey").agg(F.count("*").alias("inner"))
    out = s.withColumn("b", band("x")).join(bands, "b").join(within, "s_suppkey", "left")
    return out.select("s_suppkey", (F.col("whole") + F.coalesce("inner", F.lit(0))).alias("n")).filter("n > 0")


_BANDS = [(i, 10.0 * i, 10.0 * i + 15.0) for i in range(10)]


@op("op_join_range", f"WITH b(band, lo, hi) AS (VALUES {', '.join(map(str, _BANDS))}) SELECT band, count(*) AS n FROM b JOIN events ON value >= lo AND value < hi GROUP BY band")
def op_join_range(spark: SparkSession, d: str) -> DataFrame:
    """A band join as an equi-join on a bucket of the value, with the range as a filter."""
    bands = spark.createDataFrame(_BANDS, "band int, lo double, hi double").withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / 5), F.floor(F.col("hi") / 5))))
    e = table(spark, d, "events").select("value", F.floor(F.col("value") / 5).alias("bucket"))
    return e.join(F.broadcast(bands), "bucket").filter("value >= lo AND value < hi").groupBy("band").agg(F.count("*").alias("n"))


@op("op_join_asof", "SELECT event_id, (SELECT max(c.event_id) FROM events c WHERE c.user_id = p.user_id AND c.event_type = 'click' AND (c.ts, c.event_id) < (p.ts, p.event_id) AND c.ts = (SELECT max(x.ts) FROM events x WHERE x.user_id = p.user_id AND x.event_type = 'click' AND (x.ts, x.event_id) < (p.ts, p.event_id))) AS click FROM events p WHERE event_type = 'purchase'")
def op_join_asof(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    last = F.max(F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))).over(w)
    return e.withColumn("c", last).filter("event_type = 'purchase'").select("event_id", F.col("c.event_id").alias("click"))


@op("op_join_interval", "SELECT a.event_id, count(b.event_id) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.event_id")
def op_join_interval(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").select("event_id", "user_id", "ts")
    b = e.select(F.col("user_id").alias("u"), F.col("ts").alias("t"))
    return e.join(b, (F.col("user_id") == F.col("u")) & (F.col("t") > F.col("ts")) & (F.col("t") <= F.col("ts") + F.expr("INTERVAL 1 HOUR"))).groupBy("event_id").agg(F.count("*").alias("n"))


@op("op_lateral", "SELECT doc_id, n, p FROM (SELECT doc_id, n, row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, i) AS p FROM (SELECT doc_id, unnest(list_transform(string_split(text, chr(10)), lambda x: length(x))) AS n, unnest(range(len(string_split(text, chr(10))))) AS i FROM documents)) WHERE p <= 3")
def op_lateral(spark: SparkSession, d: str) -> DataFrame:
    table(spark, d, "documents").createOrReplaceTempView("lateral_documents")
    return spark.sql(r"""
        SELECT doc_id, x.n AS n, CAST(x.p + 1 AS BIGINT) AS p FROM lateral_documents,
        LATERAL (SELECT length(l.line) AS n, l.pos AS p FROM (SELECT posexplode(slice(array_sort(transform(split(text, '\n'), (x, i) -> struct(-length(x) AS m, i AS i, x AS line))), 1, 3)) AS (pos, s)) t, LATERAL (SELECT t.s.line AS line, t.pos AS pos) l) x""")


@op("op_agg_hash", f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity, sum({_cents('l_extendedprice')}) :: BIGINT AS cents FROM lineitem GROUP BY ALL")
def op_agg_hash(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))


@op("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag")
def op_agg_distinct(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"))


@op("op_agg_approx")
def op_agg_approx(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("parts_hll"))


@op("op_agg_conditional", "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS large, bool_or(l_discount > 0.09) AS some, max(l_orderkey) FILTER (l_quantity = mx) AS top FROM (SELECT *, max(l_quantity) OVER (PARTITION BY l_returnflag) AS mx FROM lineitem) GROUP BY l_returnflag")
def op_agg_conditional(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.when(F.col("l_quantity") > 25, 1).otherwise(0)).alias("large"), F.bool_or(F.col("l_discount") > 0.09).alias("some"), F.max_by("l_orderkey", F.struct("l_quantity", "l_orderkey")).alias("top"))


def _sets(kind: str, rows: str) -> str:
    return f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {kind} {rows}"


@op("op_grouping_sets", _sets("GROUPING SETS", "((o_orderstatus, o_orderpriority), (o_orderstatus), ())"))
def op_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupingSets([[F.col("o_orderstatus"), F.col("o_orderpriority")], [F.col("o_orderstatus")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op("op_cube", _sets("CUBE", "(o_orderstatus, o_orderpriority)"))
def op_cube(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op("op_rollup", _sets("ROLLUP", "(o_orderstatus, o_orderpriority)"))
def op_rollup(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


_TYPES = ("click", "error", "purchase", "signup", "view")


@op("op_pivot", f"SELECT CAST(ts AS DATE)::VARCHAR AS day, {', '.join(f"nullif(count(*) FILTER (event_type = '{t}'), 0) AS {t}" for t in _TYPES)} FROM events GROUP BY 1")
def op_pivot(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).pivot("event_type", list(_TYPES)).agg(F.count(F.lit(1)))


@op("op_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 12")
def op_having(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n >= 12")


@op("op_percentile", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY l_returnflag")
def op_percentile(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"), F.percentile("l_quantity", 0.9).alias("p90"))


@op("op_bitmap_and", "SELECT count(*) AS n FROM (SELECT user_id FROM events WHERE CAST(ts AS DATE) = DATE '2024-01-05' INTERSECT SELECT user_id FROM events WHERE CAST(ts AS DATE) = DATE '2024-01-06')")
def op_bitmap_and(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").filter(F.to_date("ts").isin(*[F.lit(x).cast("date") for x in ("2024-01-05", "2024-01-06")]))
    days = e.groupBy(F.to_date("ts").alias("day"), F.bitmap_bucket_number("user_id").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("user_id")).alias("bits"))
    both = days.groupBy("b").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("days")).filter("days = 2")
    return both.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("n"))


_ORDER_WINDOW = "PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"


def _by_customer():
    return W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@op("op_win_rank", f"SELECT o_orderkey, row_number() OVER ({_ORDER_WINDOW}) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM orders")
def op_win_rank(spark: SparkSession, d: str) -> DataFrame:
    p = W.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, d, "orders").select("o_orderkey", F.row_number().over(_by_customer()).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"))


@op("op_win_ntile", f"SELECT o_orderkey, ntile(4) OVER ({_ORDER_WINDOW}) AS tile, round(percent_rank() OVER ({_ORDER_WINDOW}), 6) AS pr FROM orders")
def op_win_ntile(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.ntile(4).over(_by_customer()).alias("tile"), F.round(F.percent_rank().over(_by_customer()), 6).alias("pr"))


@op("op_win_lag", f"SELECT o_orderkey, lag(o_orderkey) OVER ({_ORDER_WINDOW}) AS before, lead(o_orderkey) OVER ({_ORDER_WINDOW}) AS after FROM orders")
def op_win_lag(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(_by_customer()).alias("before"), F.lead("o_orderkey").over(_by_customer()).alias("after"))


@op("op_win_frame_rows", f"SELECT o_orderkey, CAST(sum({_cents('o_totalprice')}) OVER ({_ORDER_WINDOW} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS cents FROM orders")
def op_win_frame_rows(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).over(_by_customer().rowsBetween(-2, 0)).alias("cents"))


@op("op_win_frame_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def op_win_frame_range(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86400000000, 0)
    return table(spark, d, "events").select("event_id", F.count("*").over(w).alias("n"))


@op("op_win_first_last", f"SELECT o_orderkey, first_value(o_orderkey) OVER ({_ORDER_WINDOW}) AS first, last_value(o_orderkey) OVER ({_ORDER_WINDOW} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM orders")
def op_win_first_last(spark: SparkSession, d: str) -> DataFrame:
    whole = _by_customer().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(spark, d, "orders").select("o_orderkey", F.first("o_orderkey").over(_by_customer()).alias("first"), F.last("o_orderkey").over(whole).alias("last"))


_TOTAL = "l_extendedprice DESC, l_orderkey, l_partkey, l_suppkey, l_linenumber"


@op("op_sort_limit", f"SELECT l_orderkey, l_partkey, {_cents('l_extendedprice')} AS cents FROM lineitem ORDER BY {_TOTAL} LIMIT 20")
def op_sort_limit(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").limit(20)
    return t.select("l_orderkey", "l_partkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))


@op("op_offset", f"SELECT l_orderkey, l_partkey, {_cents('l_extendedprice')} AS cents FROM lineitem ORDER BY {_TOTAL} LIMIT 20 OFFSET 30")
def op_offset(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").offset(30).limit(20)
    return t.select("l_orderkey", "l_partkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))


@op("op_topk_group", "SELECT o_custkey, o_orderkey, p FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS p FROM orders) WHERE p <= 3")
def op_topk_group(spark: SparkSession, d: str) -> DataFrame:
    w = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, d, "orders").withColumn("p", F.row_number().over(w)).filter("p <= 3").select("o_custkey", "o_orderkey", "p")


for _name, _word in (("op_union", "UNION"), ("op_union_all", "UNION ALL"), ("op_intersect", "INTERSECT"), ("op_intersect_all", "INTERSECT ALL"), ("op_except", "EXCEPT"), ("op_except_all", "EXCEPT ALL")):

    @op(_name, f"SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 0 {_word} SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
    def _set_op(spark: SparkSession, d: str, word: str = _word) -> DataFrame:
        a = table(spark, d, "customer").filter("c_acctbal > 0").select(F.col("c_nationkey").alias("k"))
        b = table(spark, d, "supplier").filter("s_acctbal > 5000").select(F.col("s_nationkey").alias("k"))
        return {"UNION": a.union(b).distinct(), "UNION ALL": a.union(b), "INTERSECT": a.intersect(b), "INTERSECT ALL": a.intersectAll(b), "EXCEPT": a.subtract(b), "EXCEPT ALL": a.exceptAll(b)}[word]


def _sql(text: str, *names: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        for n in names:
            table(spark, d, n).createOrReplaceTempView(f"v_{n}")
        return spark.sql(text)

    return run


for _name, _text, _names in (
    ("op_subquery_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) FROM {orders})", ("orders",)),
    ("op_exists", "SELECT s_suppkey FROM {supplier} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_suppkey = s_suppkey AND l_returnflag = 'R')", ("supplier", "lineitem")),
    ("op_in", "SELECT n_name FROM {nation} WHERE n_nationkey IN (SELECT s_nationkey FROM {supplier} WHERE s_acctbal > 8000)", ("nation", "supplier")),
    ("op_correlated", "SELECT o_orderkey FROM {orders} a WHERE o_totalprice > (SELECT avg(b.o_totalprice) FROM {orders} b WHERE b.o_custkey = a.o_custkey)", ("orders",)),
):
    op(_name, _text.format(**{n: n for n in _names}))(_sql(_text.format(**{n: f"v_{n}" for n in _names}), *_names))

_GFK = ", ".join(f"('{a}', '{b}')" for a, b in (("order", "customer"), ("customer", "nation"), ("nation", "region"), ("order", "line"), ("line", "part"), ("line", "supplier"), ("supplier", "nation")))


@op("op_cte_recursive", f"WITH RECURSIVE e(a, b) AS (VALUES {_GFK}), t(path, node, depth) AS (SELECT 'order', 'order', 1 UNION ALL SELECT path || '/' || b, b, depth + 1 FROM t JOIN e ON a = node) SELECT path, depth FROM t")
def op_cte_recursive(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(f"WITH RECURSIVE e(a, b) AS (VALUES {_GFK}), t(path, node, depth) AS (SELECT 'order', 'order', 1 UNION ALL SELECT path || '/' || b, b, depth + 1 FROM t JOIN e ON a = node) SELECT path, depth FROM t")


@op("op_string", "SELECT p_partkey, upper(p_name) AS u, string_split(p_name, ' ')[1] AS first, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, md5(p_name) AS h, length(p_name) AS n, lpad(CAST(p_size AS VARCHAR), 4, '0') AS size FROM part")
def op_string(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.get(F.split("p_name", " "), F.lit(0)).alias("first"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.md5("p_name").alias("h"), F.length("p_name").alias("n"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("size"))


@op("op_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_trunc('month', o_orderdate) AS DATE)::VARCHAR AS start, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")
def op_date(spark: SparkSession, d: str) -> DataFrame:
    o = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.date_trunc("month", o).cast("date").cast("string").alias("start"), F.datediff(o, F.lit("1995-01-01").cast("date")).alias("days"))


@op("op_math", "SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(ceil(l_quantity / 7) AS BIGINT) AS c, CAST(floor(l_quantity / 7) AS BIGINT) AS f, CAST(l_quantity AS BIGINT) % 7 AS m, round(log10(l_quantity), 6) AS lg FROM lineitem")
def op_math(spark: SparkSession, d: str) -> DataFrame:
    q = F.col("l_quantity")
    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.ceil(q / 7).alias("c"), F.floor(q / 7).alias("f"), F.pmod(q.cast("long"), F.lit(7)).alias("m"), F.round(F.log10(q), 6).alias("lg"))


@op("op_array", "SELECT vec_id, len(embedding) AS n, round(CAST(list_sum(list_transform(list_zip(embedding, embedding), lambda x: CAST(x[1] AS DOUBLE) * CAST(x[2] AS DOUBLE))) AS DOUBLE), 4) AS dot, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
def op_array(spark: SparkSession, d: str) -> DataFrame:
    v = F.col("embedding")
    dot = F.aggregate(F.zip_with(v, v, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return table(spark, d, "embeddings").select("vec_id", F.size(v).cast("long").alias("n"), F.round(dot, 4).alias("dot"), F.size(F.filter(v, lambda x: x > 0)).cast("long").alias("pos"))


@op("op_map", "SELECT o_orderkey, CASE WHEN o_orderstatus = 'O' THEN 'open' WHEN o_orderstatus = 'F' THEN 'filled' ELSE 'other' END AS word FROM orders")
def op_map(spark: SparkSession, d: str) -> DataFrame:
    words = F.create_map(F.lit("O"), F.lit("open"), F.lit("F"), F.lit("filled"))
    return table(spark, d, "orders").select("o_orderkey", F.coalesce(F.try_element_at(words, F.col("o_orderstatus")), F.lit("other")).alias("word"))


@op("op_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, '{\"id\":' || event_id || ',\"type\":\"' || event_type || '\"}' AS js FROM events")
def op_json(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("type"))).alias("js"))


@op("op_struct", "SELECT l_returnflag AS flag, min(l_orderkey) AS low, max(l_orderkey) AS high FROM lineitem GROUP BY 1")
def op_struct(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.struct(F.min("l_orderkey").alias("low"), F.max("l_orderkey").alias("high")).alias("s"))
    return rows.select(F.col("l_returnflag").alias("flag"), "s.low", "s.high")


@op("op_udf_scalar", "SELECT event_type AS a, '*' AS b, true AS le FROM (SELECT DISTINCT event_type FROM events)")
def op_udf_scalar(spark: SparkSession, d: str) -> DataFrame:
    test = F.udf(label_le, "boolean")
    rows = table(spark, d, "events").select(F.col("event_type").alias("a"), F.lit("*").alias("b")).distinct()
    return rows.withColumn("le", test("a", "b"))


@op("op_udf_arrow", "SELECT vec_id, round(list_max(embedding), 4) AS top FROM embeddings")
def op_udf_arrow(spark: SparkSession, d: str) -> DataFrame:
    from collections.abc import Iterator

    import pyarrow as pa
    import pyarrow.compute as pc

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = b.column("embedding")
            owner = pc.list_parent_indices(v)
            top = pa.table({"o": owner, "x": pc.cast(pc.list_flatten(v), pa.float64())}).group_by("o").aggregate([("x", "max")]).sort_by("o")
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), top["x_max"].combine_chunks()], names=["vec_id", "top"])

    return table(spark, d, "embeddings").select("vec_id", "embedding").mapInArrow(run, "vec_id long, top double").select("vec_id", F.round("top", 4).alias("top"))


@op("op_udaf", "SELECT l_returnflag, round(sum(l_quantity * l_extendedprice) / sum(l_extendedprice), 4) AS mean FROM lineitem GROUP BY l_returnflag")
def op_udaf(spark: SparkSession, d: str) -> DataFrame:
    """A weighted mean: sums are combined before the exchange, so it needs no grouped Python function."""
    t = table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_quantity") * F.col("l_extendedprice")).alias("a"), F.sum("l_extendedprice").alias("b"))
    return t.select("l_returnflag", F.round(F.col("a") / F.col("b"), 4).alias("mean"))


@op("op_udtf", f"WITH RECURSIVE {g_sql(G11)}, {rst_sql(11)} SELECT CAST(len(r) - 1 AS INTEGER) AS k, count(*) AS n FROM rst WHERE len(r) > 1 GROUP BY 1")
def op_udtf(spark: SparkSession, d: str) -> DataFrame:
    """Rooted subtrees of a pattern as a table function, counted for the whole small guide."""
    guide = G11

    @F.udtf(returnType="nodes array<int>")
    class RootedSubtrees:
        def eval(self, nodes):
            inside = set(nodes)
            todo = [[1]]
            while todo:
                own = todo.pop()
                if len(own) > 1:
                    yield (own,)
                todo += [[*own, x] for x in nodes if x > own[-1] and guide.parent(x) in own and x in inside]

    rows = RootedSubtrees(F.array(*[F.lit(i) for i in range(1, guide.size + 1)]))
    return rows.groupBy((F.size("nodes") - 1).alias("k")).agg(F.count("*").cast("int").alias("n"))


@op("op_sample_hash", f"SELECT count(*) AS n FROM lineitem WHERE {HASH_SQL.format(f"'s' || {LINE_KEY_SQL}")} % 100 < 10")
def op_sample_hash(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").filter(draw_hash(F.concat(F.lit("s"), F.expr(LINE_KEY))) % 100 < 10).agg(F.count("*").alias("n"))


@op("op_bucketed_join", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def op_bucketed_join(spark: SparkSession, d: str) -> DataFrame:
    """Two tables bucketed alike on the key in the warehouse join without an exchange."""
    from uuid import uuid4

    mark = uuid4().hex
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        table(spark, d, name).select(key, *(["o_orderpriority"] if name == "orders" else [])).write.bucketBy(8, key).sortBy(key).format("parquet").saveAsTable(f"b_{name}_{mark}")
    a, b = spark.table(f"b_orders_{mark}"), spark.table(f"b_lineitem_{mark}")
    out = settled(a.join(b.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")))
    for name in ("orders", "lineitem"):
        spark.sql(f"DROP TABLE b_{name}_{mark}")
    return out


@op("op_subtrees_by_size", f"WITH RECURSIVE {g_sql(G11)}, {rst_sql(3)} SELECT CAST(len(r) - 1 AS INTEGER) AS k, CAST(count(*) AS INTEGER) AS n FROM rst WHERE len(r) > 1 GROUP BY 1")
def op_subtrees_by_size(spark: SparkSession, d: str) -> DataFrame:
    return enumerate_subtrees(spark, G11, 3).groupBy("k").agg(F.count("*").cast("int").alias("n"))
