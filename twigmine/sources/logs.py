"""Pattern logs: from the tables to transactions of numbered patterns, in Spark and as SQL for the oracles.

A path log is (tid, path array<string>), a row for each label path of a transaction. A numbered log is (tid, nodes).
A dictionary is (pid, nodes, weight): distinct patterns and how often each occurs. Mining reads dictionaries, so its
cost follows the number of distinct patterns, not of transactions.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..guides import G11, Guide, collect_guide, guide_from_paths, number_paths
from ..state import settled
from .tables import table

# --- orders under the 11-node guide -------------------------------------------------------------------------------


def order_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_size", "p_type")
    suppliers = table(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", "s_nationkey")
    joined = lines.join(parts, F.col("l_partkey") == F.col("p_partkey"), "left").join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"), "left")
    big, back = F.col("p_size") > 25, F.col("l_returnflag") == "R"
    rich = back & (F.col("s_acctbal") > 5000)
    facts = joined.groupBy("l_orderkey").agg(
        F.bool_or(big).alias("big"),
        F.bool_or(big & F.col("p_type").isin("PROMO", "ECONOMY")).alias("brand"),
        F.bool_or(back).alias("back"),
        F.bool_or(rich).alias("rich"),
        F.bool_or(rich & (F.col("s_nationkey") % 5 == 0)).alias("near"),
    )
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_mktsegment")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    rows = orders.join(customers, F.col("o_custkey") == F.col("c_custkey"), "left").join(facts, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    paid = F.col("c_acctbal") > 0
    nodes = F.array_compact(
        F.array(
            F.lit(1),
            F.when(paid, 2),
            F.when(paid & F.col("c_mktsegment").isin("BUILDING", "MACHINERY"), 3),
            F.when(F.col("l_orderkey").isNotNull(), 4),
            F.when(F.col("big"), 5),
            F.when(F.col("brand"), 6),
            F.when(F.col("back"), 7),
            F.when(F.col("rich"), 8),
            F.when(F.col("near"), 9),
            F.when(F.col("o_orderpriority") <= "2-HIGH", 10),
            F.when(F.col("o_orderstatus") != "O", 11),
        )
    )
    return rows.select(F.col("o_orderkey").alias("tid"), nodes.alias("nodes"))


ORDER_LOG_SQL = """
    SELECT o_orderkey AS tid, list_filter([1, CASE WHEN c_acctbal > 0 THEN 2 END, CASE WHEN c_acctbal > 0 AND c_mktsegment IN ('BUILDING', 'MACHINERY') THEN 3 END,
      CASE WHEN l_orderkey IS NOT NULL THEN 4 END, CASE WHEN big THEN 5 END, CASE WHEN brand THEN 6 END, CASE WHEN back THEN 7 END, CASE WHEN rich THEN 8 END, CASE WHEN near THEN 9 END,
      CASE WHEN o_orderpriority <= '2-HIGH' THEN 10 END, CASE WHEN o_orderstatus <> 'O' THEN 11 END], lambda x: x IS NOT NULL) AS nodes
    FROM orders LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN (
      SELECT l_orderkey, bool_or(p_size > 25) AS big, bool_or(p_size > 25 AND p_type IN ('PROMO', 'ECONOMY')) AS brand, bool_or(l_returnflag = 'R') AS back,
        bool_or(l_returnflag = 'R' AND s_acctbal > 5000) AS rich, bool_or(l_returnflag = 'R' AND s_acctbal > 5000 AND s_nationkey % 5 = 0) AS near
      FROM lineitem LEFT JOIN part ON l_partkey = p_partkey LEFT JOIN supplier ON l_suppkey = s_suppkey GROUP BY l_orderkey) ON o_orderkey = l_orderkey"""

# --- path logs ----------------------------------------------------------------------------------------------------


def _paths(rows: DataFrame, tid: Column, *paths: Column) -> DataFrame:
    """One row for each path that is not null."""
    return rows.select(tid.cast("long").alias("tid"), F.explode(F.array_compact(F.array(*paths))).alias("path"))


def _path(*labels) -> Column:
    return F.array(*[F.lit(x) if isinstance(x, str) else x for x in labels])


def session_paths(spark: SparkSession, sf_dir: str, wild: bool = False) -> DataFrame:
    """A transaction is a user's day; each event is session / type / value band. wild: two types become wildcards."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_type", "value")
    kind = F.when(F.col("event_type") == "error", "//").when(F.col("event_type") == "signup", "*").otherwise(F.col("event_type")) if wild else F.col("event_type")
    band = F.when(F.col("value") < 10, "low").when(F.col("value") < 40, "mid").otherwise("high")
    tid = F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    return _paths(e, tid, _path("session", kind, band)).distinct()


def _session_sql(wild: bool) -> str:
    kind = "CASE event_type WHEN 'error' THEN '//' WHEN 'signup' THEN '*' ELSE event_type END" if wild else "event_type"
    return f"""SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS tid,
      ['session', {kind}, CASE WHEN value < 10 THEN 'low' WHEN value < 40 THEN 'mid' ELSE 'high' END] AS path FROM events"""


def url_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages").select("page_id", "url")
    get = lambda pattern: F.regexp_extract("url", pattern, 1)
    when = lambda value, path: F.when(value != "", path)
    first, tld, lang, frag = get(r"://(www|m|blog)\."), get(r"://[^/?#]*\.(com|net|org)"), get(r"://[^/?#]+/([a-z]+)"), get("#(.+)$")
    html = get(r"(\.html)")
    fixed = _paths(
        p, F.col("page_id"), _path("url", get("^([a-z]+):")), when(first, _path("url", "host", first)), when(tld, _path("url", "host", tld)),
        when(lang, _path("url", "path", lang)), F.when((lang != "") & (html != ""), _path("url", "path", lang, "html")), when(frag, _path("url", "frag")),
    )
    keys = p.select("page_id", F.explode(F.regexp_extract_all("url", F.lit(r"[?&]([a-z]+)="), F.lit(1))).alias("key"))
    return fixed.unionByName(keys.select(F.col("page_id").alias("tid"), _path("url", "query", F.col("key")).alias("path"))).distinct()


_URL_SQL = r"""
    SELECT DISTINCT tid, path FROM (SELECT page_id AS tid, unnest(list_filter([
        ['url', regexp_extract(url, '^([a-z]+):', 1)],
        CASE WHEN regexp_extract(url, '://(www|m|blog)\.', 1) <> '' THEN ['url', 'host', regexp_extract(url, '://(www|m|blog)\.', 1)] END,
        CASE WHEN regexp_extract(url, '://[^/?#]*\.(com|net|org)', 1) <> '' THEN ['url', 'host', regexp_extract(url, '://[^/?#]*\.(com|net|org)', 1)] END,
        CASE WHEN regexp_extract(url, '://[^/?#]+/([a-z]+)', 1) <> '' THEN ['url', 'path', regexp_extract(url, '://[^/?#]+/([a-z]+)', 1)] END,
        CASE WHEN regexp_extract(url, '://[^/?#]+/([a-z]+)', 1) <> '' AND contains(url, '.html') THEN ['url', 'path', regexp_extract(url, '://[^/?#]+/([a-z]+)', 1), 'html'] END,
        CASE WHEN regexp_extract(url, '#(.+)$', 1) <> '' THEN ['url', 'frag'] END], lambda x: x IS NOT NULL)) AS path FROM pages
      UNION ALL SELECT page_id, ['url', 'query', k] FROM (SELECT page_id, unnest(regexp_extract_all(url, '[?&]([a-z]+)=', 1)) AS k FROM pages))"""


def page_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by how often tags occur, since all pages hold the same tags."""
    p = table(spark, sf_dir, "pages").select("page_id", "html")
    n = lambda tag: F.regexp_count("html", F.lit(f"<{tag}[ >]"))
    p = p.select("page_id", n("p").alias("p"), n("li").alias("li"), n("b").alias("b"), F.contains("html", F.lit("</body>")).alias("closed"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"))
    body = ("html", "body")
    return _paths(
        p, F.col("page_id"), _path("html"),
        F.when(F.col("p") >= 4, _path(*body, "article", "p4")), F.when(F.col("p") >= 8, _path(*body, "article", "p4", "p8")), F.when(F.col("p") >= 16, _path(*body, "article", "p4", "p8", "p16")),
        F.when(F.col("li") >= 4, _path(*body, "nav", "li4")), F.when(F.col("li") >= 6, _path(*body, "nav", "li4", "li6")), F.when(F.col("li") >= 8, _path(*body, "nav", "li4", "li6", "li8")),
        F.when(F.col("b") >= 2, _path(*body, "article", "b2")), F.when(F.col("b") >= 3, _path(*body, "article", "b2", "b3")),
        F.when(~F.col("closed"), _path("html", "unclosed")), F.when(F.col("lang") != "", _path("html", "lang", F.col("lang"))),
    ).distinct()


_PAGE_SQL = r"""
    SELECT DISTINCT page_id AS tid, unnest(list_filter([['html'],
        CASE WHEN p >= 4 THEN ['html', 'body', 'article', 'p4'] END, CASE WHEN p >= 8 THEN ['html', 'body', 'article', 'p4', 'p8'] END, CASE WHEN p >= 16 THEN ['html', 'body', 'article', 'p4', 'p8', 'p16'] END,
        CASE WHEN li >= 4 THEN ['html', 'body', 'nav', 'li4'] END, CASE WHEN li >= 6 THEN ['html', 'body', 'nav', 'li4', 'li6'] END, CASE WHEN li >= 8 THEN ['html', 'body', 'nav', 'li4', 'li6', 'li8'] END,
        CASE WHEN b >= 2 THEN ['html', 'body', 'article', 'b2'] END, CASE WHEN b >= 3 THEN ['html', 'body', 'article', 'b2', 'b3'] END,
        CASE WHEN NOT closed THEN ['html', 'unclosed'] END, CASE WHEN lang <> '' THEN ['html', 'lang', lang] END], lambda x: x IS NOT NULL)) AS path
    FROM (SELECT page_id, len(regexp_extract_all(html, '<p[ >]')) AS p, len(regexp_extract_all(html, '<li[ >]')) AS li, len(regexp_extract_all(html, '<b[ >]')) AS b,
            contains(html, '</body>') AS closed, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang FROM pages)"""


def part_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_type", "p_size")
    word = lambda i: F.get(F.split("p_name", " "), F.lit(i))
    band = F.when(F.col("p_size") <= 10, "small").when(F.col("p_size") <= 25, "middle").otherwise("large")
    return _paths(p, F.col("p_partkey"), _path("part", "type", F.col("p_type")), _path("part", "name", word(0), word(1)), _path("part", "size", band))


_PART_SQL = """
    SELECT p_partkey AS tid, unnest([['part', 'type', p_type], ['part', 'name', string_split(p_name, ' ')[1], string_split(p_name, ' ')[2]],
      ['part', 'size', CASE WHEN p_size <= 10 THEN 'small' WHEN p_size <= 25 THEN 'middle' ELSE 'large' END]]) AS path FROM part"""


def conv_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").select("conv_id", "role", F.length("text").alias("n"))
    band = F.when(F.col("n") < 100, "short").when(F.col("n") < 400, "middle").otherwise("long")
    turns = c.groupBy("conv_id").agg(F.count("*").alias("turns")).filter("turns >= 4")
    return _paths(c, F.col("conv_id"), _path("conv", F.col("role"), band)).unionByName(_paths(turns, F.col("conv_id"), _path("conv", "turns4"))).distinct()


_CONV_SQL = """
    SELECT DISTINCT conv_id AS tid, ['conv', role, CASE WHEN length(text) < 100 THEN 'short' WHEN length(text) < 400 THEN 'middle' ELSE 'long' END] AS path FROM conversations
    UNION ALL SELECT conv_id, ['conv', 'turns4'] FROM conversations GROUP BY conv_id HAVING count(*) >= 4"""


def doc_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), "quality", "toxic")
    band = F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 3000, "middle").otherwise("long")
    rows = d.join(labels, F.col("doc_id") == F.col("id"), "left")
    return _paths(
        rows, F.col("doc_id"), _path("doc", F.col("lang"), band), _path("doc", F.col("source")),
        F.when(F.col("quality") == 1, _path("doc", "label", "quality")), F.when(F.col("toxic") == 1, _path("doc", "label", "toxic")),
    ).distinct()


_DOC_SQL = """
    SELECT DISTINCT d.doc_id AS tid, unnest(list_filter([['doc', lang, CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 3000 THEN 'middle' ELSE 'long' END], ['doc', source],
      CASE WHEN quality = 1 THEN ['doc', 'label', 'quality'] END, CASE WHEN toxic = 1 THEN ['doc', 'label', 'toxic'] END], lambda x: x IS NOT NULL)) AS path
    FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id"""

PATH_LOGS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "session": (session_paths, _session_sql(False)),
    "session_wild": (lambda s, d: session_paths(s, d, True), _session_sql(True)),
    "url": (url_paths, _URL_SQL),
    "page": (page_paths, _PAGE_SQL),
    "part": (part_paths, _PART_SQL),
    "conv": (conv_paths, _CONV_SQL),
    "doc": (doc_paths, _DOC_SQL),
}

#: CTEs that turn a path log `p(tid, path)` into `g(node, parent, label, path)` and `log(tid, nodes)`.
NUMBER_SQL = """
    pre AS (SELECT tid, path[1:i] AS path FROM (SELECT tid, path, unnest(range(1, len(path) + 1)) AS i FROM p)),
    dp AS (SELECT path, CAST(row_number() OVER (ORDER BY path) AS INTEGER) AS node FROM (SELECT DISTINCT path FROM pre)),
    g AS (SELECT c.node, u.node AS parent, c.path[-1] AS label, c.path FROM dp c LEFT JOIN dp u ON u.path = c.path[1:len(c.path) - 1] AND len(c.path) > 1),
    log AS (SELECT tid, list_sort(list(DISTINCT node)) AS nodes FROM pre JOIN dp ON pre.path = dp.path GROUP BY tid)"""


def path_log(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, Guide]:
    """A numbered log with the guide that merges its patterns."""
    paths = PATH_LOGS[name][0](spark, sf_dir)
    guide = settled(guide_from_paths(paths))
    return number_paths(paths, guide), collect_guide(guide)


# --- drawn logs ---------------------------------------------------------------------------------------------------

POOL = 5000
LINE_KEY = "concat_ws('-', CAST(l_orderkey AS STRING), CAST(l_partkey AS STRING), CAST(l_suppkey AS STRING), CAST(l_linenumber AS STRING), CAST(CAST(l_quantity AS INT) AS STRING))"
LINE_KEY_SQL = "concat_ws('-', l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(l_quantity AS INTEGER))"


def draw_hash(text: Column) -> Column:
    """A number below 2**28 that every engine computes alike."""
    return F.conv(F.substring(F.md5(text), 1, 7), 16, 10).cast("long")


HASH_SQL = "(('0x' || substr(md5({}), 1, 7))::BIGINT)"


def draw_pool(spark: SparkSession, guide: Guide, uniform: bool = False) -> DataFrame:
    """POOL patterns (g, nodes, lo, hi): ancestor closures of a few hashed nodes, with their draw intervals."""
    from pyspark.sql import Window as W

    above = F.expr(guide.array_literal(f"array({', '.join(map(str, guide.ancestors(i)))})" for i in range(1, guide.size + 1)))
    g = F.col("id")
    pool = spark.range(POOL).select(g.alias("g"), F.explode(F.sequence(F.lit(0), (g % 3).cast("int"))).alias("i"))
    node = 2 + draw_hash(F.concat(F.col("g").cast("string"), F.lit("-"), F.col("i").cast("string"))) % (guide.size - 1)
    pool = pool.groupBy("g").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.get(above, (node - 1).cast("int")))))).alias("nodes"))
    weight = F.lit(1).cast("long") if uniform else F.floor(F.lit(1_000_000) / (F.col("g") + 1)).cast("long")
    pool = pool.withColumn("w", weight).withColumn("hi", F.sum("w").over(W.orderBy("g")))
    return pool.select("g", "nodes", (F.col("hi") - F.col("w")).alias("lo"), "hi")


def drawn_log(spark: SparkSession, sf_dir: str, guide: Guide, uniform: bool = False, share: int = 100) -> DataFrame:
    """A pattern for each line item (key), drawn from the pool: by Zipf's law, or uniformly; share percent of the lines.

    The draw falls into an interval: intervals are cut at multiples of a width, so the join is an equi-join on the
    piece with a range filter; the pool is of fixed size and broadcast.
    """
    pool = settled(draw_pool(spark, guide, uniform))
    total = pool.agg(F.max("hi")).first()[0]
    width = max(1, total // 4096)
    pieces = pool.withColumn("piece", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    key = F.expr(LINE_KEY)
    lines = table(spark, sf_dir, "lineitem").select(key.alias("key"))
    if share < 100:
        lines = lines.filter(draw_hash(F.concat(F.lit("s"), F.col("key"))) % 100 < share)
    draws = lines.select("key", (draw_hash(F.concat(F.lit("q"), F.col("key"))) % total).alias("u")).withColumn("piece", F.floor(F.col("u") / width))
    return draws.join(F.broadcast(pieces), "piece").filter("u >= lo AND u < hi").select("key", "g", "nodes")


def draw_sql(guide: Guide, uniform: bool = False, share: int = 100) -> str:
    """CTEs `pool(g, nodes, lo, hi)` and `log(key, g, nodes)`."""
    above = ", ".join(f"{guide.ancestors(i)}" for i in range(1, guide.size + 1))
    h = HASH_SQL.format
    keep = f"WHERE {h(f"'s' || {LINE_KEY_SQL}")} % 100 < {share}" if share < 100 else ""
    return f"""
    pool0 AS (SELECT g, list_sort(list_distinct(flatten(list(([{above}])[1 + {h("g || '-' || i")} % {guide.size - 1} + 1])))) AS nodes
              FROM (SELECT g, unnest(range(0, g % 3 + 1)) AS i FROM range({POOL}) t(g)) GROUP BY g),
    pool AS (SELECT g, nodes, hi - w AS lo, hi FROM (SELECT *, sum(w) OVER (ORDER BY g) AS hi FROM (SELECT *, {"1" if uniform else "1000000 // (g + 1)"} AS w FROM pool0))),
    draws AS (SELECT {LINE_KEY_SQL} AS key, {h(f"'q' || {LINE_KEY_SQL}")} % (SELECT max(hi) FROM pool) AS u FROM lineitem {keep}),
    log AS (SELECT key, g, nodes FROM draws ASOF JOIN pool ON draws.u >= pool.lo)"""


# --- dictionaries -------------------------------------------------------------------------------------------------


def dictionary(log: DataFrame) -> DataFrame:
    """(pid, nodes, weight), settled: patterns numbered once they are counted."""
    n = F.sum("weight") if "weight" in log.columns else F.count("*")  # a dictionary is a log too
    counted = settled(log.groupBy("nodes").agg(n.alias("weight")))
    return settled(counted.select(F.monotonically_increasing_id().alias("pid"), "nodes", "weight"))


def order_guide() -> Guide:
    return G11
