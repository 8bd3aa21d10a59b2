"""Every method, variant, measure and workload as a query over the given tables, and its SQL where SQL has a form.

Arrays come out dotted and ratios rounded, so that results compare across engines.
"""

from __future__ import annotations

import re
from concurrent.futures import ThreadPoolExecutor
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..engine import PatternEngine
from ..functions import encoding as E
from ..functions import inclusion as I
from ..guides import G8, G11, G67, G98, SLASHES, STAR, Guide, collect_guide, enumerate_subtrees, guide_from_paths, guide_stats, log_stats, number_paths, unroll
from ..operators import cache as C
from ..operators import candidates as K
from ..operators import metrics as M
from ..operators import mining as X
from ..operators import rewrite as R
from ..sources import logs as L
from ..sources import workload as Q
from ..sources import xmlstore as S
from ..sources.tables import table
from ..state import settled

SIGMA = "0.1"
QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# --- SQL building blocks ------------------------------------------------------------------------------------------


def g_sql(guide: Guide, name: str = "g") -> str:
    """CTE with node, parent, label, depth, last, leaf."""
    rows = ", ".join(f"({i}, {guide.parent(i)}, '{guide.label(i)}', {guide.depth[i]}, {guide.last[i]}, {str(not guide.children[i]).lower()})" for i in range(1, guide.size + 1))
    return f"{name}(node, parent, label, depth, last, leaf) AS (VALUES {rows})"


def dot(x: str) -> str:
    return f"array_to_string({x}, '.')"


def rst_sql(max_edges: int, source: str = "g") -> str:
    """Recursive CTE rst(r): all rooted subtrees of a guide of at most max_edges edges, the root included."""
    return f"rst(r) AS (SELECT [1] UNION ALL SELECT list_append(r, node) FROM rst JOIN {source} ON node > r[-1] AND list_contains(r, parent) WHERE len(r) <= {max_edges})"


COVER_SQL = """
    al(a, q, s) AS (SELECT 1, 1, 0 UNION
        (SELECT * FROM (
          SELECT c.node AS a, d.node AS q, 0 AS s FROM al JOIN g c ON c.parent = al.a JOIN g d ON d.parent = al.q WHERE c.label = d.label OR d.label = '//' OR (d.label = '*' AND c.label <> '//')
          UNION ALL SELECT c.node, al.q, 1 FROM al JOIN g x ON x.node = al.q AND x.label = '//' JOIN g c ON c.parent = al.a
          UNION ALL SELECT al.a, d.node, 0 FROM al JOIN g x ON x.node = al.q AND x.label = '//' JOIN g d ON d.parent = al.q JOIN g p ON p.node = al.a WHERE p.label = d.label OR d.label = '//' OR (d.label = '*' AND p.label <> '//')))),
    co AS (SELECT DISTINCT a, q FROM al JOIN g ON g.node = q WHERE NOT (s = 1 AND label = '//')),
    up(node, above) AS (SELECT node, node FROM g UNION ALL SELECT up.node, g.parent FROM up JOIN g ON g.node = up.above WHERE g.parent > 0),
    wi AS (SELECT DISTINCT above AS a, q FROM co JOIN up ON up.node = co.a)"""

#: From log(tid, nodes) and g: d(pid, nodes, w) with covered nodes in `nodes`, and n.
DICT_SQL = """
    d AS (SELECT row_number() OVER () AS pid, nodes, w FROM (SELECT nodes, count(*) AS w FROM log GROUP BY nodes)),
    n AS (SELECT sum(w) AS n FROM d)"""
WILD_DICT_SQL = """
    d0 AS (SELECT row_number() OVER () AS pid, nodes, w FROM (SELECT nodes, count(*) AS w FROM log GROUP BY nodes)),
    lf AS (SELECT pid, w, q FROM (SELECT pid, w, nodes, unnest(nodes) AS q FROM d0) x WHERE NOT EXISTS (SELECT 1 FROM g WHERE g.parent = x.q AND list_contains(x.nodes, g.node))),
    d AS (SELECT pid, list_sort(list(DISTINCT a)) AS nodes, any_value(w) AS w FROM lf JOIN wi ON wi.q = lf.q GROUP BY pid),
    n AS (SELECT sum(w) AS n FROM d)"""


def frequent_sql(sigma: str, max_edges: int = 99) -> str:
    """From d, n and g: f(k, nodes, freq), by growing subtrees with the lists of the patterns that hold them."""
    return f"""
    least AS (SELECT greatest(1, CAST(ceil(CAST({sigma} AS DECIMAL(10, 6)) * n) AS BIGINT)) AS m FROM n),
    ws AS (SELECT list(w ORDER BY pid) AS ws FROM d),
    held AS (SELECT g.node, g.parent, list(pid) AS pids, sum(w) AS w FROM (SELECT unnest(nodes) AS x, pid, w FROM d) JOIN g ON g.node = x GROUP BY g.node, g.parent HAVING sum(w) >= (SELECT m FROM least)),
    sub(r, pids, freq) AS (SELECT [1], pids, w FROM held WHERE node = 1 UNION ALL
      SELECT r, pids, freq FROM (SELECT r, pids, list_sum(list_transform(pids, lambda p: ws[p])) AS freq FROM (SELECT list_append(sub.r, held.node) AS r, list_intersect(sub.pids, held.pids) AS pids
        FROM sub JOIN held ON held.node > sub.r[-1] AND list_contains(sub.r, held.parent) WHERE len(sub.r) <= {max_edges}), ws) WHERE freq >= (SELECT m FROM least)),
    f AS (SELECT len(r) - 1 AS k, r AS nodes, CAST(freq AS BIGINT) AS freq FROM sub WHERE len(r) > 1)"""


def frequent_out(df: DataFrame) -> DataFrame:
    return df.select(F.col("k").cast("long").alias("k"), E.dotted(F.col("nodes")).alias("nodes"), F.col("freq").cast("long").alias("freq"), F.round("support", 6).alias("support"))


FREQUENT_OUT = f"SELECT CAST(k AS BIGINT) AS k, {dot('nodes')} AS nodes, freq, round(freq / n.n, 6) AS support FROM f, n"
ORDER_CTE = f"log AS ({L.ORDER_LOG_SQL}), {g_sql(G11)}, {DICT_SQL}"


def order_sql(sigma: str = SIGMA, max_edges: int = 99) -> str:
    return f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(sigma, max_edges)} {FREQUENT_OUT}"


def path_cte(name: str) -> str:
    """p, g and log of a path log, with the root's parent as 0."""
    number = L.NUMBER_SQL.replace("g AS (SELECT c.node, u.node AS parent", "g AS (SELECT c.node, coalesce(u.node, 0) AS parent")
    return f"p AS ({L.PATH_LOGS[name][1]}), {number}"


# --- guides and logs ----------------------------------------------------------------------------------------------


def _path_guide(name: str, spark: SparkSession, d: str) -> DataFrame:
    return guide_from_paths(L.PATH_LOGS[name][0](spark, d))


for _name in L.PATH_LOGS:
    register(f"guide_{_name}", f"WITH {path_cte(_name)} SELECT node, nullif(parent, 0) AS parent, label, array_to_string(path, '/') AS path FROM g")(
        lambda spark, d, n=_name: _path_guide(n, spark, d).select("node", "parent", "label", F.array_join("path", "/").alias("path"))
    )
    register(f"numbered_{_name}", f"WITH {path_cte(_name)} SELECT tid, {dot('nodes')} AS nodes FROM log")(
        lambda spark, d, n=_name: number_paths(L.PATH_LOGS[n][0](spark, d), _path_guide(n, spark, d)).select("tid", E.dotted(F.col("nodes")).alias("nodes"))
    )


@register("numbered_order", f"SELECT tid, {dot('nodes')} AS nodes FROM ({L.ORDER_LOG_SQL})")
def numbered_order(spark: SparkSession, d: str) -> DataFrame:
    return L.order_log(spark, d).select("tid", E.dotted(F.col("nodes")).alias("nodes"))


@register("labelled", f"WITH log AS ({L.ORDER_LOG_SQL}), {g_sql(G11)} SELECT tid, string_agg(label, '/' ORDER BY node) AS labels FROM (SELECT tid, unnest(nodes) AS x FROM log) JOIN g ON node = x GROUP BY tid")
def labelled(spark: SparkSession, d: str) -> DataFrame:
    names = F.expr(G11.array_literal(f"'{x}'" for x in G11.labels))
    return L.order_log(spark, d).select("tid", F.array_join(F.transform("nodes", lambda x: F.get(names, x - 1)), "/").alias("labels"))


#: The tables' references (name, table, key, name, table, key): a graph in which nations are reached by two routes, and
#: orders hold customers that hold orders.
FOREIGN_KEYS = [
    ("order", "orders", "o_custkey", "customer", "customer", "c_custkey"),
    ("customer", "customer", "c_custkey", "order", "orders", "o_custkey"),
    ("customer", "customer", "c_nationkey", "nation", "nation", "n_nationkey"),
    ("nation", "nation", "n_regionkey", "region", "region", "r_regionkey"),
    ("order", "orders", "o_orderkey", "line", "lineitem", "l_orderkey"),
    ("line", "lineitem", "l_partkey", "part", "part", "p_partkey"),
    ("line", "lineitem", "l_suppkey", "supplier", "supplier", "s_suppkey"),
    ("supplier", "supplier", "s_nationkey", "nation", "nation", "n_nationkey"),
]


@register(
    "guide_fk",
    f"""WITH RECURSIVE e(parent, child) AS ({" UNION ALL ".join(f"SELECT '{a}', '{b}' WHERE EXISTS (SELECT 1 FROM {t} JOIN {u} ON {t}.{k} = {u}.{m})" for a, t, k, b, u, m in FOREIGN_KEYS)}),
    t(path) AS (SELECT ['order'] UNION ALL SELECT CASE WHEN list_contains(path, child) THEN list_append(list_append(path, '//'), child) ELSE list_append(path, child) END
      FROM t JOIN e ON e.parent = path[-1] WHERE NOT list_contains(path, '//')),
    a AS (SELECT DISTINCT path[1:i] AS path FROM (SELECT path, unnest(range(1, len(path) + 1)) AS i FROM t))
    SELECT CAST(row_number() OVER (ORDER BY path) AS INTEGER) AS node, array_to_string(path, '/') AS path FROM a""",
)
def guide_fk(spark: SparkSession, d: str) -> DataFrame:
    """The references that the tables' keys bear out, unrolled."""
    edges = None
    for parent, above, key, child, below, other in FOREIGN_KEYS:
        met = table(spark, d, above).select(F.col(key).alias("k")).distinct().join(table(spark, d, below).select(F.col(other).alias("k")).distinct(), "k", "left_semi")
        edge = met.limit(1).select(F.lit(parent).alias("parent"), F.lit(child).alias("child"))
        edges = edge if edges is None else edges.unionByName(edge)
    guide = unroll(edges, "order")
    return guide.df(spark).select("node", F.array_join("path", "/").alias("path"))


_MERGED = ("session_wild", "page", "doc")


def _merged(name: str, spark: SparkSession, d: str) -> Guide:
    """The guide that merges a path log's patterns."""
    return collect_guide(_path_guide(name, spark, d))


def _merged_sql(name: str, to: str = "g") -> str:
    """CTEs p, pre, dp, g and log of a path log, all but g renamed by `to`, and its guide as `to`(node, parent, label, depth, last, leaf)."""
    cte = path_cte(name)
    for x in ("pre", "dp", "log", "p"):
        cte = re.sub(rf"(?<=FROM ){x}\b|(?<=JOIN ){x}\b|(?<![\w.]){x}(?= AS \()|(?<![\w.]){x}(?=\.)", f"{x}_{to}", cte)
    cte = re.sub(r"(?<![\w.])g(?= AS \()", f"g_{to}", cte)
    return f"{cte}, {to} AS (SELECT node, parent, label, len(path) AS depth, (SELECT max(y.node) FROM g_{to} y WHERE y.path[1:len(x.path)] = x.path) AS last, NOT EXISTS (SELECT 1 FROM g_{to} y WHERE y.parent = x.node) AS leaf FROM g_{to} x)"


def _stats_sql(guides: tuple[str, ...]) -> str:
    one = "SELECT '{n}' AS guide, count(*) AS n_nodes, CAST(max(depth) AS BIGINT) AS max_depth, CAST(sum(CAST(label = '//' AS INT)) AS BIGINT) AS n_descendant, CAST(sum(CAST(label = '*' AS INT)) AS BIGINT) AS n_star, (SELECT max(c) FROM (SELECT count(*) AS c FROM {n} WHERE parent > 0 GROUP BY parent)) AS max_fanout FROM {n}"
    return f"WITH {', '.join(_merged_sql(n, n) for n in guides)} {' UNION ALL '.join(one.format(n=n) for n in guides)}"


@register("guide_stats", _stats_sql(_MERGED))
def q_guide_stats(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for name in _MERGED:
        row = guide_stats(settled(_path_guide(name, spark, d))).select(F.lit(name).alias("guide"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def _log_stats_sql(cte: str) -> str:
    return f"""WITH {cte}, x AS (SELECT tid, unnest(nodes) AS v FROM log), j AS (SELECT tid, parent, depth FROM x JOIN g ON node = v)
    SELECT (SELECT round(avg(len(nodes)), 6) FROM log) AS mean_nodes, (SELECT CAST(max(depth) AS BIGINT) FROM j) AS max_depth, (SELECT max(c) FROM (SELECT count(*) AS c FROM j WHERE parent > 0 GROUP BY tid, parent)) AS max_fanout"""


@register("log_stats", _log_stats_sql(f"log AS ({L.ORDER_LOG_SQL}), {g_sql(G11)}"))
def q_log_stats(spark: SparkSession, d: str) -> DataFrame:
    return log_stats(L.order_log(spark, d), G11.df(spark))


@register("rst_count", f"WITH RECURSIVE {g_sql(G11)}, {rst_sql(99)} SELECT count(*) - 1 AS n FROM rst")
def rst_count(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(G11.count_subtrees() - 1,)], "n bigint")


@register("rst_count_large")
def rst_count_large(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(n, str(g.count_subtrees() - 1), str(g.count_subtrees(6) - 1)) for n, g in (("g67", G67), ("g98", G98))], "guide string, n string, n_up_to_5_edges string")


@register("rst_enum", f"WITH RECURSIVE {g_sql(G11)}, {rst_sql(99)} SELECT CAST(len(r) - 1 AS INTEGER) AS k, {dot('r')} AS nodes FROM rst WHERE len(r) > 1")
def rst_enum(spark: SparkSession, d: str) -> DataFrame:
    return enumerate_subtrees(spark, G11, 10).select("k", E.dotted(F.col("nodes")).alias("nodes"))


@register("unrank_rst")
def unrank_rst(spark: SparkSession, d: str) -> DataFrame:
    n = G98.count_subtrees()
    return spark.createDataFrame([(i, str(n * i // 100), ".".join(map(str, G98.unrank(n * i // 100)))) for i in range(100)], "i int, rank string, nodes string")


# --- encodings ----------------------------------------------------------------------------------------------------

_G8_RST = f"WITH RECURSIVE {g_sql(G8)}, {rst_sql(99)}"


def _g8(spark: SparkSession) -> DataFrame:
    return enumerate_subtrees(spark, G8, 7)


#: The patterns of the order log, each once, in place of all subtrees.
_LOG_RST = f"WITH RECURSIVE {ORDER_CTE}, rst AS (SELECT nodes AS r FROM d)"


def _log_patterns(spark: SparkSession, d: str) -> DataFrame:
    return L.order_log(spark, d).select("nodes").distinct().filter(F.size("nodes") > 1)


def _enc_sql(cte: str, rows: str) -> str:
    return f"""{cte}, e AS (SELECT r, i, g.node, g.depth, lead(g.depth) OVER (PARTITION BY r ORDER BY i) AS after FROM (SELECT r, unnest(range(1, len(r) + 1)) AS i FROM {rows}) x JOIN g ON g.node = x.r[x.i])
    SELECT {dot('r')} AS nodes, string_agg(node || repeat(',-1', depth - coalesce(after, 2) + 1), ',' ORDER BY i) AS encoding FROM e GROUP BY r"""


@register("encode", _enc_sql(_LOG_RST, "rst WHERE len(r) > 1"))
def q_encode(spark: SparkSession, d: str) -> DataFrame:
    rows = _log_patterns(spark, d).withColumnRenamed("nodes", "r")
    return rows.select(E.dotted(F.col("r")).alias("nodes"), F.array_join(E.encode(F.col("r"), G11), ",").alias("encoding"))


@register("decode", f"SELECT nodes, array_to_string(list_filter(string_split(encoding, ','), lambda x: x <> '-1'), '.') AS decoded FROM ({_enc_sql(_LOG_RST, 'rst WHERE len(r) > 1')})")
def q_decode(spark: SparkSession, d: str) -> DataFrame:
    rows = _log_patterns(spark, d).withColumnRenamed("nodes", "r")
    return rows.select(E.dotted(F.col("r")).alias("nodes"), E.dotted(E.decode(E.encode(F.col("r"), G11))).alias("decoded"))


@register("ordered", f"{_G8_RST} SELECT {dot('r')} AS nodes, row_number() OVER (ORDER BY r) AS place FROM rst WHERE len(r) > 1")
def q_ordered(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window as W

    return _g8(spark).select(E.dotted(F.col("nodes")).alias("nodes"), F.row_number().over(W.orderBy("nodes")).cast("long").alias("place"))


@register("prefix", f"{_G8_RST} SELECT {dot('r')} AS nodes, {dot('r[1:len(r) - 1]')} AS prefix FROM rst WHERE len(r) > 1")
def q_prefix(spark: SparkSession, d: str) -> DataFrame:
    return _g8(spark).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(E.prefix(F.col("nodes"), F.size("nodes") - 1)).alias("prefix"))


_PAIRS = "c AS (SELECT a.r AS a, b.r AS b FROM rst a JOIN rst b ON len(a.r) = len(b.r) AND len(a.r) > 1 AND a.r[1:len(a.r) - 1] = b.r[1:len(b.r) - 1] AND a.r[-1] < b.r[-1])"


@register("enc_diff", f"{_LOG_RST}, {_PAIRS} SELECT {dot('a')} AS a, {dot('b')} AS b, CASE WHEN x.parent = y.parent THEN 1 ELSE 2 END AS diff FROM c JOIN g x ON x.node = a[-1] JOIN g y ON y.node = b[-1]")
def q_enc_diff(spark: SparkSession, d: str) -> DataFrame:
    pairs = K.sibling_join(settled(_log_patterns(spark, d)))
    return pairs.select(E.dotted(F.col("left")).alias("a"), E.dotted(F.col("right")).alias("b"), E.difference(F.col("left"), F.col("right"), G11).alias("diff"))


@register("join_encoding", _enc_sql(f"{_G8_RST}, {_PAIRS}, jn AS (SELECT list_append(a, b[-1]) AS r FROM c)", "jn"))
def q_join_encoding(spark: SparkSession, d: str) -> DataFrame:
    joined = K.sibling_join(_g8(spark)).select(E.join_pair(F.col("left"), F.col("right")).alias("r"))
    return joined.select(E.dotted(F.col("r")).alias("nodes"), F.array_join(E.encode(F.col("r"), G8), ",").alias("encoding"))


@register("right_branch", f"{_G8_RST}, up(x, a) AS (SELECT node, node FROM g UNION ALL SELECT x, parent FROM up JOIN g ON node = a WHERE parent > 0) SELECT {dot('r')} AS nodes, string_agg(a, '.' ORDER BY a) AS branch FROM rst JOIN up ON x = r[-1] WHERE len(r) > 1 GROUP BY r")
def q_right_branch(spark: SparkSession, d: str) -> DataFrame:
    return _g8(spark).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(E.right_branch(F.col("nodes"), G8)).alias("branch"))


_LEAF = "lv AS (SELECT r, x FROM (SELECT r, unnest(r) AS x FROM rst WHERE len(r) > 1) y WHERE NOT EXISTS (SELECT 1 FROM g WHERE g.parent = y.x AND list_contains(y.r, g.node)))"


@register("leaf_split", f"{_G8_RST}, {_LEAF} SELECT {dot('r')} AS nodes, string_agg(x, '.' ORDER BY x) AS leaves, count(*) = 1 AS is_chain FROM lv GROUP BY r")
def q_leaf_split(spark: SparkSession, d: str) -> DataFrame:
    n = F.col("nodes")
    return _g8(spark).select(E.dotted(n).alias("nodes"), E.dotted(E.leaves(n, G8)).alias("leaves"), E.is_chain(n, G8).alias("is_chain"))


@register("leaf_drops", f"{_G8_RST}, {_LEAF} SELECT {dot('r')} AS nodes, {dot('list_filter(r, lambda y: y <> x)')} AS part FROM lv")
def q_leaf_drops(spark: SparkSession, d: str) -> DataFrame:
    rows = _g8(spark).withColumnRenamed("nodes", "r")
    return rows.select("r", F.explode(E.drop_each_leaf(F.col("r"), G8)).alias("p")).select(E.dotted(F.col("r")).alias("nodes"), E.dotted(F.col("p")).alias("part"))


# --- inclusion ----------------------------------------------------------------------------------------------------

_LABELS = ["a", "b", STAR, SLASHES]


@register("label_le", f"WITH l(x) AS (VALUES {', '.join(f"('{x}')" for x in _LABELS)}) SELECT a.x AS a, b.x AS b, a.x = b.x OR b.x = '//' OR (b.x = '*' AND a.x <> '//') AS le FROM l a CROSS JOIN l b")
def q_label_le(spark: SparkSession, d: str) -> DataFrame:
    pairs = spark.createDataFrame([(a, b) for a in _LABELS for b in _LABELS], "a string, b string")
    return pairs.withColumn("le", I.label_le_expr(F.col("a"), F.col("b")))


@register("incl_exact", f"WITH RECURSIVE {ORDER_CTE}, {rst_sql(3)} SELECT {dot('r')} AS sub, CAST(sum(w) AS BIGINT) AS n FROM rst JOIN d ON list_has_all(d.nodes, r) GROUP BY r")
def q_incl_exact(spark: SparkSession, d: str) -> DataFrame:
    subs = enumerate_subtrees(spark, G11, 3).select("nodes").unionByName(spark.createDataFrame([([1],)], "nodes array<int>"))
    log = L.dictionary(L.order_log(spark, d)).select(F.col("nodes").alias("pattern"), "weight")
    hits = log.crossJoin(F.broadcast(subs)).filter(I.includes_exact(F.col("nodes"), F.col("pattern")))
    return hits.groupBy(E.dotted(F.col("nodes")).alias("sub")).agg(F.sum("weight").alias("n"))


@register("align", f"WITH RECURSIVE {_merged_sql('session_wild')}, {COVER_SQL} SELECT CAST(a AS INTEGER) AS a, CAST(q AS INTEGER) AS q, CAST(s AS INTEGER) AS swallowed FROM al")
def q_align(spark: SparkSession, d: str) -> DataFrame:
    return I.align_df(spark, _merged("session_wild", spark, d))


@register("covers", f"WITH RECURSIVE {_merged_sql('session_wild')}, {COVER_SQL} SELECT CAST(a AS INTEGER) AS a, CAST(q AS INTEGER) AS q FROM co")
def q_covers(spark: SparkSession, d: str) -> DataFrame:
    return I.covers_df(spark, _merged("session_wild", spark, d))


@register("covers_witness", f"WITH RECURSIVE {_merged_sql('session_wild')}, {COVER_SQL} SELECT CAST(a AS INTEGER) AS a, CAST(q AS INTEGER) AS q FROM wi")
def q_covers_witness(spark: SparkSession, d: str) -> DataFrame:
    return I.covers_df(spark, _merged("session_wild", spark, d), "witness")


def _chain_incl(mode: str, spark: SparkSession, d: str) -> DataFrame:
    """How many patterns of the pool include each chain of the large guide."""
    pool = L.draw_pool(spark, G98)
    table_ = I.covers(G98, mode)
    cov = F.expr(G98.array_literal(f"array({', '.join(map(str, sorted(table_[q]))) or 'CAST(NULL AS INT)'})" for q in range(1, G98.size + 1)))
    hits = pool.select("g", F.explode(F.array_compact(F.array_distinct(F.flatten(F.transform(E.leaves(F.col("nodes"), G98), lambda q: F.get(cov, q - 1)))))).alias("a"))
    return hits.groupBy("a").agg(F.count("*").alias("n"))


def _chain_sql(rel: str) -> str:
    return f"""WITH RECURSIVE {g_sql(G98)}, {COVER_SQL}, {L.draw_sql(G98)},
    lf AS (SELECT g, q FROM (SELECT g, nodes, unnest(nodes) AS q FROM pool) x WHERE NOT EXISTS (SELECT 1 FROM g y WHERE y.parent = x.q AND list_contains(x.nodes, y.node)))
    SELECT CAST(a AS INTEGER) AS a, count(DISTINCT lf.g) AS n FROM lf JOIN {rel} ON {rel}.q = lf.q GROUP BY a"""


register("incl_printed", _chain_sql("co"))(partial(_chain_incl, "printed"))
register("incl_witness", _chain_sql("wi"))(partial(_chain_incl, "witness"))


@register("incl_bushy")
def incl_bushy(spark: SparkSession, d: str) -> DataFrame:
    """The recursive test of all pool patterns against each other, in both readings."""
    pool = L.draw_pool(spark, G98).select("g", "nodes")
    return I.includes_each(pool.repartition(64, "g"), pool, G98)


def _path_texts(spark: SparkSession, d: str) -> DataFrame:
    """A path query for each order, written from its row: branches, predicates, a star and a descendant step."""
    o = table(spark, d, "orders")
    quoted = lambda c: F.concat(F.lit('"'), c, F.lit('"'))
    text = F.concat(F.lit("order[status="), quoted("o_orderstatus"), F.lit(", clerk[name]]//"), F.when(F.col("o_orderkey") % 2 == 0, F.lit("line/*")).otherwise(F.lit("part")), F.lit("[size="), quoted((F.col("o_orderkey") % 9).cast("string")), F.lit("]"))
    return o.select(F.col("o_orderkey").alias("qid"), text.alias("text"))


_STEP = "CASE WHEN o_orderkey % 2 = 0 THEN 'order.//.line.*' ELSE 'order.//.part' END"


@register("parse_path", f"SELECT o_orderkey AS qid, list_sort(list_concat(['order', 'order.//', 'order.clerk', 'order.clerk.name', 'order.status', {_STEP}, {_STEP} || '.size'], CASE WHEN o_orderkey % 2 = 0 THEN ['order.//.line'] ELSE [] END)) AS paths, 'order.status=' || o_orderstatus || ',' || {_STEP} || '.size=' || (o_orderkey % 9) AS preds FROM orders")
def parse_path(spark: SparkSession, d: str) -> DataFrame:
    from ..functions.parser import parse_query

    entries = F.array_sort(F.transform(F.map_entries("preds"), lambda e: F.concat(e["key"], F.lit("="), e["value"])), lambda a, b: F.when(a.contains("status"), -1).otherwise(1))
    return parse_query(_path_texts(spark, d)).select("qid", F.array_sort(F.transform("paths", lambda p: F.array_join(p, "."))).alias("paths"), F.array_join(entries, ",").alias("preds"))


@register(
    "expand_slashes",
    f"""WITH p AS ({L.PATH_LOGS['session_wild'][1]}), s AS ({L.PATH_LOGS['session'][1]}), real AS (SELECT DISTINCT path[1:i] AS r FROM (SELECT path, unnest(range(1, len(path) + 1)) AS i FROM s))
    SELECT DISTINCT tid, array_to_string(coalesce(r, path), '/') AS path FROM p LEFT JOIN real ON p.path[2] IN ('//', '*') AND r[1] = p.path[1] AND r[-1] = p.path[3] AND (len(r) = 3 OR (len(r) > 1 AND p.path[2] = '//')) WHERE r IS NOT NULL OR p.path[2] NOT IN ('//', '*')""",
)
def expand_slashes(spark: SparkSession, d: str) -> DataFrame:
    """Each wildcard of the sessions' patterns by what the sessions' guide allows in its place."""
    wild = L.PATH_LOGS["session_wild"][0](spark, d)
    return I.expand_descendants(wild, _merged("session", spark, d), 3).select("tid", F.array_join("path", "/").alias("path"))


# --- candidates ---------------------------------------------------------------------------------------------------


def _k2(spark: SparkSession) -> DataFrame:
    return enumerate_subtrees(spark, G11, 3).filter("k = 3").select("nodes", F.lit(1).cast("long").alias("freq"))


_K = f"WITH RECURSIVE {g_sql(G11)}, {rst_sql(3)}, k3 AS (SELECT r FROM rst WHERE len(r) = 4)"
_LOG_K = f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA, 3)}, k3 AS (SELECT nodes AS r FROM f WHERE k = 3)"
_DEEP = f"SELECT {dot('list_append(r, node)')} AS nodes, {dot('r')} AS generator FROM k3 JOIN g ON "
_KCHAIN = "NOT EXISTS (SELECT 1 FROM (SELECT unnest(range(2, len(nodes) + 1)) AS i) JOIN g z ON z.node = nodes[i] WHERE z.parent <> nodes[i - 1])"


@register("tail_append", f"{_K} {_DEEP} node > r[-1] AND list_contains(r, parent)")
def q_tail_append(spark: SparkSession, d: str) -> DataFrame:
    return K.tail_append(_k2(spark), G11).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(F.col("generator")).alias("generator"))


@register("tail_deepen", f"{_K} {_DEEP} parent = r[-1]")
def q_tail_deepen(spark: SparkSession, d: str) -> DataFrame:
    return K.tail_deepen(_k2(spark), G11).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(F.col("generator")).alias("generator"))


@register("sibling_join", f"{_K} SELECT {dot('list_append(a.r, b.r[-1])')} AS nodes, {dot('a.r')} AS a, {dot('b.r')} AS b FROM k3 a JOIN k3 b ON a.r[1:3] = b.r[1:3] AND a.r[-1] < b.r[-1]")
def q_sibling_join(spark: SparkSession, d: str) -> DataFrame:
    return K.sibling_join(_k2(spark)).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(F.col("left")).alias("a"), E.dotted(F.col("right")).alias("b"))


@register("class_union", f"{_LOG_K} SELECT nodes FROM ({_DEEP} node > r[-1] AND list_contains(r, parent))")
def q_class_union(spark: SparkSession, d: str) -> DataFrame:
    k3 = _order_level(spark, d, 3)
    both = K.sibling_join(k3).select("nodes").unionByName(K.tail_deepen(k3, G11).select("nodes"))
    return both.select(E.dotted(F.col("nodes")).alias("nodes"))


_CANDS = f"""{_LOG_K}, c AS (SELECT list_append(a.r, b.r[-1]) AS nodes, true AS j FROM k3 a JOIN k3 b ON a.r[1:3] = b.r[1:3] AND a.r[-1] < b.r[-1] UNION ALL SELECT list_append(r, node), false FROM k3 JOIN g ON parent = r[-1])"""


@register("cand_kinds", f"{_CANDS} SELECT {dot('nodes')} AS nodes, CASE WHEN j THEN 'join' WHEN {_KCHAIN} THEN 'chain' ELSE 'bushy' END AS kind FROM c")
def q_cand_kinds(spark: SparkSession, d: str) -> DataFrame:
    k3 = _order_level(spark, d, 3)
    both = K.sibling_join(k3).select("nodes", F.lit(True).alias("j")).unionByName(K.tail_deepen(k3, G11).select("nodes", F.lit(False).alias("j")))
    return both.select(E.dotted(F.col("nodes")).alias("nodes"), K.kind(F.col("nodes"), F.col("j"), G11).alias("kind"))


@register("chain_cands", f"{_LOG_K}, c AS (SELECT list_append(r, node) AS nodes FROM k3 JOIN g ON parent = r[-1]) SELECT {dot('nodes')} AS nodes FROM c WHERE {_KCHAIN}")
def q_chain_cands(spark: SparkSession, d: str) -> DataFrame:
    return K.tail_deepen(_order_level(spark, d, 3), G11).filter(E.is_chain(F.col("nodes"), G11)).select(E.dotted(F.col("nodes")).alias("nodes"))


def _order_level(spark: SparkSession, d: str, k: int) -> DataFrame:
    return settled(X.mine_by_class(L.order_log(spark, d), G11, SIGMA, k).frequent.filter(F.col("k") == k).select("nodes", "freq"))


_ORDER_F = f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA, 4)}, fk AS (SELECT nodes AS r FROM f WHERE k = 4)"
_PARTS = "lf AS (SELECT nodes, x FROM (SELECT nodes, unnest(nodes) AS x FROM c) y WHERE NOT EXISTS (SELECT 1 FROM g WHERE g.parent = y.x AND list_contains(y.nodes, g.node)))"


@register(
    "deepen_lookup",
    f"{_ORDER_F}, c AS (SELECT list_append(r, node) AS nodes, r AS gen FROM fk JOIN g ON parent = r[-1]), {_PARTS}, p AS (SELECT nodes, list_filter(nodes, lambda y: y <> x) AS part FROM lf WHERE x <> nodes[-1]) SELECT {dot('nodes')} AS nodes, {dot('min(part)')} AS other FROM p JOIN fk ON fk.r = part GROUP BY nodes",
)
def q_deepen_lookup(spark: SparkSession, d: str) -> DataFrame:
    f4 = _order_level(spark, d, 4)
    bushy = K.tail_deepen(f4, G11).filter(~E.is_chain(F.col("nodes"), G11))
    return K.with_other_part(bushy, f4, G11).select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(F.col("right")).alias("other"))


@register(
    "apriori_prune",
    f"{_ORDER_F}, c AS (SELECT list_append(r, node) AS nodes FROM fk JOIN g ON node > r[-1] AND list_contains(r, parent)), {_PARTS}, p AS (SELECT nodes, list_filter(nodes, lambda y: y <> x) AS part FROM lf) SELECT {dot('nodes')} AS nodes FROM p LEFT JOIN fk ON fk.r = part GROUP BY nodes HAVING count(fk.r) = count(*)",
)
def q_apriori_prune(spark: SparkSession, d: str) -> DataFrame:
    f4 = _order_level(spark, d, 4)
    return K.all_parts_frequent(K.tail_append(f4, G11), f4, G11).select(E.dotted(F.col("nodes")).alias("nodes"))


@register("index_probe", f"{_ORDER_F} SELECT {dot('r')} AS nodes, r IN (SELECT nodes FROM f) AS found FROM (SELECT r FROM rst4 WHERE len(r) = 5)".replace("fk AS (", f"rst4(r) AS (SELECT [1] UNION ALL SELECT list_append(r, node) FROM rst4 JOIN g ON node > r[-1] AND list_contains(r, parent) WHERE len(r) <= 4), fk AS ("))
def q_index_probe(spark: SparkSession, d: str) -> DataFrame:
    index = _order_level(spark, d, 4).select("nodes", F.lit(True).alias("hit"))
    probes = enumerate_subtrees(spark, G11, 4).filter("k = 4").select("nodes")
    return probes.join(F.broadcast(index), "nodes", "left").select(E.dotted(F.col("nodes")).alias("nodes"), F.coalesce("hit", F.lit(False)).alias("found"))


# --- miners -------------------------------------------------------------------------------------------------------

_ORDER = order_sql()
for _key, _f in {
    "mine_order": lambda log: X.mine_chain_test(log, G11, SIGMA),
    "mine_order_parent_scan": lambda log: X.mine_chain_test(log, G11, SIGMA, scan="parent"),
    "mine_order_prune_all": lambda log: X.mine_chain_test(log, G11, SIGMA, prune="all"),
    "mine_order_bitmap": lambda log: X.mine_chain_test(log, G11, SIGMA, support="bitmap"),
    "mine_order_recount": lambda log: X.mine_chain_test(log, G11, SIGMA, support="recount"),
    "mine_covered": lambda log: X.mine_covered(log, G11, SIGMA),
    "mine_class": lambda log: X.mine_by_class(log, G11, SIGMA),
    "mine_base_order": lambda log: X.mine_every_candidate(log, G11, SIGMA),
    "mine_naive": lambda log: X.mine_exhaustive(log, G11, SIGMA),
    "mine_partitioned": lambda log: X.mine_partitioned(log, G11, SIGMA),
}.items():
    register(_key, _ORDER)(lambda spark, d, f=_f: frequent_out(f(L.order_log(spark, d)).frequent))

register("mine_sampled")(lambda spark, d: frequent_out(X.mine_sampled(L.order_log(spark, d), G11, float(SIGMA)).frequent))
for _k in (1, 2, 3):
    register("f1" if _k == 1 else f"mine_k{_k}", order_sql(max_edges=_k))(lambda spark, d, k=_k: frequent_out(X.mine_chain_test(L.order_log(spark, d), G11, SIGMA, max_edges=k).frequent))


def _path_mine_sql(name: str, wild: bool = False, max_edges: int = 99) -> str:
    pre = path_cte(name)
    cover = f"{COVER_SQL}, {WILD_DICT_SQL}" if wild else DICT_SQL
    return f"WITH RECURSIVE {pre}, {cover}, {frequent_sql(SIGMA, max_edges)} {FREQUENT_OUT}"


def _mine_paths(name: str, spark: SparkSession, d: str) -> DataFrame:
    log, guide = L.path_log(spark, d, name)
    return frequent_out(X.mine_by_class(log, guide, SIGMA).frequent)


for _name in ("session", "url", "page", "conv", "part", "doc"):
    register(f"mine_{_name}", _path_mine_sql(_name))(lambda spark, d, n=_name: _mine_paths(n, spark, d))
register("mine_session_wild", _path_mine_sql("session_wild", True))(lambda spark, d: _mine_paths("session_wild", spark, d))
register("mine_session_levels", _path_mine_sql("session"))(lambda spark, d: frequent_out(X.mine_chain_test(*L.path_log(spark, d, "session"), SIGMA, support="recount").frequent))


def rooted_log(spark: SparkSession, d: str) -> DataFrame:
    """Paths with two roots: orders by status, and customers by segment."""
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("tid"), F.array(F.lit("order"), "o_orderstatus", F.substring("o_orderpriority", 1, 1)).alias("path"))
    customers = table(spark, d, "customer").select((-F.col("c_custkey")).alias("tid"), F.array(F.lit("customer"), "c_mktsegment").alias("path"))
    return orders.unionByName(customers)


_ROOTS_SQL = """rp AS (SELECT o_orderkey AS tid, ['order', o_orderstatus, substr(o_orderpriority, 1, 1)] AS path FROM orders UNION ALL SELECT -c_custkey, ['customer', c_mktsegment] FROM customer),
    px AS (SELECT tid, path[1:unnest(range(1, len(path) + 1))] AS path FROM rp), fr AS (SELECT path, count(DISTINCT tid) AS freq FROM px GROUP BY path)"""


@register("roots_synthetic", f"WITH {_ROOTS_SQL} SELECT array_to_string(path, '/') AS path, freq FROM fr WHERE freq >= 0.05 * (SELECT count(DISTINCT tid) FROM rp)")
def q_roots_synthetic(spark: SparkSession, d: str) -> DataFrame:
    """Several roots under a synthetic one: each transaction is one path, so frequent subtrees are frequent paths."""
    engine = PatternEngine(spark)
    paths = engine.rooted(rooted_log(spark, d))
    guide = engine.guide_from_log(paths)
    found = X.mine_by_class(number_paths(paths, guide.df(spark)), guide, "0.05").frequent
    name = F.create_map(*[y for i in range(1, guide.size + 1) for y in (F.lit(i), F.lit("/".join(guide.path(i)[1:])))])
    return found.select(F.element_at(name, F.element_at("nodes", -1)).alias("path"), "freq")


@register("roots_partition", f"WITH {_ROOTS_SQL}, n AS (SELECT path[1] AS root, count(DISTINCT tid) AS n FROM rp GROUP BY 1) SELECT root, array_to_string(path, '/') AS path, freq FROM fr JOIN n ON root = path[1] WHERE len(path) > 1 AND freq >= 0.05 * n")
def q_roots_partition(spark: SparkSession, d: str) -> DataFrame:
    """Several roots as a log for each."""
    engine, out = PatternEngine(spark), []
    for root, paths in sorted(engine.rooted(rooted_log(spark, d), "partition").items()):
        guide = engine.guide_from_log(paths)
        found = X.mine_by_class(number_paths(paths, guide.df(spark)), guide, "0.05").frequent
        name = F.create_map(*[y for i in range(1, guide.size + 1) for y in (F.lit(i), F.lit("/".join(guide.path(i))))])
        out.append(found.select(F.lit(root).alias("root"), F.element_at(name, F.element_at("nodes", -1)).alias("path"), "freq"))
    return _union(out)


# --- other logs for the same miner: predicates as nodes, a set for each user, a dictionary that grows -------------------


def _predicate_paths(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders")
    tid = F.col("o_orderkey").alias("tid")
    path = lambda *x: F.array(F.lit("order"), *[F.lit(y) for y in x]).alias("path")
    paths = o.select(tid, path("status")).unionByName(o.select(tid, path("priority"))).unionByName(o.filter("o_totalprice > 150000").select(tid, path("price", "high")))
    values = o.select(tid, path("status"), F.col("o_orderstatus").alias("value")).unionByName(o.select(tid, path("priority"), F.substring("o_orderpriority", 1, 1).alias("value")))
    return PatternEngine(spark).with_predicates(paths, values)


_PRED_SQL = """SELECT o_orderkey AS tid, unnest([['order', 'status'], ['order', 'priority'], ['order', 'status', '@' || o_orderstatus], ['order', 'priority', '@' || substr(o_orderpriority, 1, 1)]]) AS path FROM orders
    UNION ALL SELECT o_orderkey, ['order', 'price', 'high'] FROM orders WHERE o_totalprice > 150000"""
_PRED_CTE = f"p AS ({_PRED_SQL}), {L.NUMBER_SQL.replace('g AS (SELECT c.node, u.node AS parent', 'g AS (SELECT c.node, coalesce(u.node, 0) AS parent')}"


@register("mine_predicates", f"WITH RECURSIVE {_PRED_CTE}, {DICT_SQL}, {frequent_sql('0.05')} {FREQUENT_OUT}")
def q_mine_predicates(spark: SparkSession, d: str) -> DataFrame:
    engine, paths = PatternEngine(spark), _predicate_paths(spark, d)
    guide = engine.guide_from_log(paths)
    return frequent_out(X.mine_by_class(number_paths(paths, guide.df(spark)), guide, "0.05").frequent)


@register(
    "mine_per_user",
    f"WITH RECURSIVE log AS ({L.ORDER_LOG_SQL}), {g_sql(G11)}, {rst_sql(11)}, own AS (SELECT c_mktsegment AS segment, nodes FROM log JOIN orders ON o_orderkey = tid JOIN customer ON c_custkey = o_custkey), n AS (SELECT segment, count(*) AS n FROM own GROUP BY 1) "
    f"SELECT segment, CAST(len(r) - 1 AS BIGINT) AS k, {dot('r')} AS nodes, count(*) AS freq FROM own JOIN rst ON len(r) > 1 AND list_has_all(own.nodes, r) JOIN n USING (segment) GROUP BY segment, r, n HAVING count(*) >= ceil(CAST({SIGMA} AS DECIMAL(10, 6)) * n)",
)
def q_mine_per_user(spark: SparkSession, d: str) -> DataFrame:
    """A frequent set for each group of users."""
    who = table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("tid"), F.col("c_mktsegment").alias("segment"))
    found = PatternEngine(spark).mine_each(L.order_log(spark, d).join(who, "tid"), G11, SIGMA, "segment")
    return found.select("segment", F.col("k").cast("long").alias("k"), E.dotted(F.col("nodes")).alias("nodes"), "freq")


@register("mine_incremental", order_sql())
def q_mine_incremental(spark: SparkSession, d: str) -> DataFrame:
    """A dictionary of the even orders, to which the odd ones are added, mined as a log."""
    log, engine = L.order_log(spark, d), PatternEngine(spark)
    old = engine.incremental(spark.createDataFrame([], "nodes array<int>, weight bigint"), log.filter("tid % 2 = 0"))
    return frequent_out(X.mine_by_class(engine.incremental(old, log.filter("tid % 2 = 1")), G11, SIGMA).frequent)


@register("maximal", f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA)} SELECT {dot('nodes')} AS nodes, freq FROM f WHERE NOT EXISTS (SELECT 1 FROM f x WHERE x.k = f.k + 1 AND list_has_all(x.nodes, f.nodes))")
def q_maximal(spark: SparkSession, d: str) -> DataFrame:
    return X.maximal(X.mine_by_class(L.order_log(spark, d), G11, SIGMA).frequent, G11).select(E.dotted(F.col("nodes")).alias("nodes"), "freq")


@register("closed", f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA)} SELECT {dot('nodes')} AS nodes, freq FROM f WHERE NOT EXISTS (SELECT 1 FROM f x WHERE x.k = f.k + 1 AND x.freq = f.freq AND list_has_all(x.nodes, f.nodes))")
def q_closed(spark: SparkSession, d: str) -> DataFrame:
    return X.closed(X.mine_by_class(L.order_log(spark, d), G11, SIGMA).frequent, G11).select(E.dotted(F.col("nodes")).alias("nodes"), "freq")


@register("top_patterns", f"WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA)} SELECT k, nodes, freq, place FROM (SELECT CAST(k AS BIGINT) AS k, {dot('nodes')} AS nodes, freq, CAST(row_number() OVER (PARTITION BY k ORDER BY freq DESC, f.nodes) AS INTEGER) AS place FROM f) WHERE place <= 3")
def q_top(spark: SparkSession, d: str) -> DataFrame:
    top = X.top_frequent(X.mine_by_class(L.order_log(spark, d), G11, SIGMA).frequent, 3)
    return top.select(F.col("k").cast("long").alias("k"), E.dotted(F.col("nodes")).alias("nodes"), "freq", "place")


# --- measures of mining -------------------------------------------------------------------------------------------

_CAND_SQL = f"""WITH RECURSIVE {ORDER_CTE}, {frequent_sql(SIGMA)},
    fk AS (SELECT k, nodes FROM f UNION ALL SELECT 0, [1]),
    c AS (SELECT k + 1 AS k, list_append(nodes, node) AS nodes, node, parent, nodes[-1] AS last FROM fk JOIN g ON node > nodes[-1] AND list_contains(nodes, parent)),
    kinds AS (SELECT k, nodes, CASE WHEN {_KCHAIN} THEN 'chain' WHEN parent = last THEN 'bushy' ELSE 'join' END AS kind FROM c),
    made AS (SELECT * FROM kinds WHERE kind = 'chain' OR (kind = 'join' AND list_append(nodes[1:len(nodes) - 2], nodes[-1]) IN (SELECT nodes FROM f))
      OR (kind = 'bushy' AND EXISTS (SELECT 1 FROM f x WHERE x.k = kinds.k - 1 AND list_has_all(kinds.nodes, x.nodes) AND x.nodes[-1] = kinds.nodes[-1])))"""


@register("cands_by_level", f"{_CAND_SQL} SELECT CAST(k AS BIGINT) AS k, kind, count(*) AS generated, count(*) FILTER (nodes IN (SELECT nodes FROM f)) AS frequent FROM made GROUP BY k, kind")
def q_cands_by_level(spark: SparkSession, d: str) -> DataFrame:
    run = X.mine_chain_test(L.order_log(spark, d), G11, SIGMA)
    return run.counters(spark).select(F.col("k").cast("long").alias("k"), "kind", "generated", "frequent")


@register("tests_by_level", f"{_CAND_SQL} SELECT CAST(k AS BIGINT) AS k, CAST(count(*) * (SELECT n FROM n) AS BIGINT) AS logical_tests, count(*) * (SELECT count(*) FROM d) AS physical_tests FROM made WHERE kind = 'chain' GROUP BY k")
def q_tests_by_level(spark: SparkSession, d: str) -> DataFrame:
    run = X.mine_chain_test(L.order_log(spark, d), G11, SIGMA)
    return run.counters(spark).filter("kind = 'chain'").select(F.col("k").cast("long").alias("k"), "logical_tests", "physical_tests")


_BASE_C = f"""b AS (SELECT list_append(nodes, node) AS nodes FROM fk JOIN g ON node > nodes[-1] AND list_contains(nodes, parent)),
    bl AS (SELECT nodes, x FROM (SELECT nodes, unnest(nodes) AS x FROM b) y WHERE x > 1 AND NOT EXISTS (SELECT 1 FROM g WHERE g.parent = y.x AND list_contains(y.nodes, g.node))),
    bp AS (SELECT bl.nodes FROM bl LEFT JOIN fk ON fk.nodes = list_filter(bl.nodes, lambda y: y <> bl.x) GROUP BY bl.nodes HAVING count(fk.nodes) = count(*))"""


@register("test_saving", f"{_CAND_SQL}, {_BASE_C} SELECT CAST((SELECT count(*) FROM made WHERE kind = 'chain') * n AS BIGINT) AS ours, CAST((SELECT count(*) FROM bp) * n AS BIGINT) AS baseline, round(1 - (SELECT count(*) FROM made WHERE kind = 'chain') / (SELECT count(*) FROM bp), 6) AS saving FROM n")
def q_test_saving(spark: SparkSession, d: str) -> DataFrame:
    log = settled(L.order_log(spark, d))
    a, b, s = M.test_saving(X.mine_chain_test(log, G11, SIGMA).levels, X.mine_every_candidate(log, G11, SIGMA).levels)
    return spark.createDataFrame([(a, b, round(s, 6))], "ours bigint, baseline bigint, saving double")


def _drawn(spark: SparkSession, d: str, guide: Guide, uniform: bool = False, share: int = 100) -> DataFrame:
    return L.drawn_log(spark, d, guide, uniform, share).select(F.col("key").alias("tid"), "nodes")


@register("overcount")
def q_overcount(spark: SparkSession, d: str) -> DataFrame:
    log = settled(_drawn(spark, d, G98))
    path = X.mine_by_class(log, G98, "0.02")
    tree, n, _ = X.prepared(log, G98)
    return M.over_count(path.frequent, X.verify_tree(path.frequent, tree, G98, path.least, n))


@register("verify")
def q_verify(spark: SparkSession, d: str) -> DataFrame:
    log, guide = L.path_log(spark, d, "session_wild")
    run = X.mine_by_class(log, guide, SIGMA)
    rows, n, _ = X.prepared(log, guide)
    return frequent_out(X.verify_tree(run.frequent, rows, guide, run.least, n))


# --- workloads W0 to W11 ------------------------------------------------------------------------------------------


@register("worked_example", f"{_G8_RST} SELECT CAST(len(r) - 1 AS INTEGER) AS k, count(*) AS n FROM rst WHERE len(r) > 1 GROUP BY len(r)")
def worked_example(spark: SparkSession, d: str) -> DataFrame:
    """All subtrees of the worked example, level by level by the class construction."""
    level, out = K.level_one(spark, G8).withColumn("freq", F.lit(1)), None
    for k in range(1, 8):
        row = level.groupBy(F.lit(k).alias("k")).agg(F.count("*").alias("n"))
        out = row if out is None else out.unionByName(row)
        level = settled(K.candidates(level, G8).select("nodes", F.lit(1).alias("freq")))
    return out


_W1 = (("g11_orders", G11, None), ("g67_zipf", G67, False), ("g98_zipf", G98, False), ("g98_uniform", G98, True))


def _w1_sql() -> str:
    parts = []
    for name, guide, uniform in _W1:
        cte = f"log AS ({L.ORDER_LOG_SQL})" if uniform is None else L.draw_sql(guide, uniform)
        tid = "tid" if uniform is None else "key"
        parts.append(
            f"""(WITH {g_sql(guide, "gd")}, {cte}, j AS (SELECT id, parent, depth FROM (SELECT {tid} AS id, unnest(nodes) AS v FROM log) JOIN gd ON node = v)
            SELECT '{name}' AS log, (SELECT count(*) FROM log) AS n, (SELECT round(avg(len(nodes)), 6) FROM log) AS mean_nodes, (SELECT CAST(max(depth) AS BIGINT) FROM j) AS max_depth,
              (SELECT max(c) FROM (SELECT count(DISTINCT (id, v2)) AS c FROM (SELECT id, parent, depth, row_number() OVER () AS v2 FROM j) WHERE parent > 0 GROUP BY id, parent)) AS max_fanout)"""
        )
    return " UNION ALL ".join(parts)


@register("w1_characteristics", _w1_sql())
def w1(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for name, guide, uniform in _W1:
        log = L.order_log(spark, d) if uniform is None else _drawn(spark, d, guide, uniform)
        log = settled(log)
        row = log_stats(log, guide.df(spark)).select(F.lit(name).alias("log"), F.lit(log.count()).alias("n"), "*")
        out = row if out is None else out.unionByName(row)
    return out


SWEEP = ("0.02", "0.01", "0.005", "0.002", "0.001")


def _drawn_cte(guide: Guide, uniform: bool, share: int = 100) -> str:
    cover = f"{COVER_SQL}, {WILD_DICT_SQL}" if guide.wild else DICT_SQL
    return f"{g_sql(guide)}, {L.draw_sql(guide, uniform, share)}, {cover}"


#: Both methods find the same; they differ in the candidates that they test: chains, or all.
_BOTH_SQL = """tr AS (SELECT r, len(r) = 1 OR list_bool_and([len(list_filter(g_, lambda e: e[1] = r[i] AND e[2] = r[i - 1])) > 0 for i in range(2, len(r) + 1)]) AS alone FROM sub, (SELECT list([node, parent]) AS g_ FROM g)),
    made AS (SELECT count(*) AS every, count(*) FILTER (alone AND parent = r[-1]) AS chains FROM tr JOIN g ON node > r[-1] AND list_contains(r, parent))"""


def _count_sql(label: str, cte: str, sigma: str) -> str:
    return f"""(WITH RECURSIVE {cte}, {frequent_sql(sigma)}, {_BOTH_SQL}
      SELECT {label}, CAST((SELECT n FROM n) AS BIGINT) AS n, (SELECT count(*) FROM f) AS n_frequent, (SELECT CAST(coalesce(sum(freq), 0) AS BIGINT) FROM f) AS sum_freq, (SELECT count(*) FROM f) AS base_frequent,
        CAST(chains * (SELECT n FROM n) AS BIGINT) AS chain_tests, CAST(every * (SELECT n FROM n) AS BIGINT) AS base_tests, round(every / chains, 3) AS ratio FROM made)"""


def _count(log_: DataFrame, guide_: Guide, sigma_: str, **label) -> DataFrame:
    """Both miners on one log: what they find, and the containment tests that they make."""
    ours, base = X.mine_by_class(log_, guide_, sigma_), X.mine_by_class(log_, guide_, sigma_, tests="every")
    found = ours.frequent.agg(F.count("*").alias("n_frequent"), F.coalesce(F.sum("freq"), F.lit(0)).cast("long").alias("sum_freq"))
    a, b = ours.levels[0][4], base.levels[0][4]
    row = [F.lit(v).alias(k) for k, v in label.items()]
    return found.select(*row, F.lit(ours.n).cast("long").alias("n"), "n_frequent", "sum_freq", F.lit(base.levels[0][3]).cast("long").alias("base_frequent"), F.lit(a).cast("long").alias("chain_tests"), F.lit(b).cast("long").alias("base_tests"), F.lit(round(b / max(a, 1), 3)).alias("ratio"))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _side_by_side(calls: list) -> DataFrame:
    """The union of what independent calls give; their small jobs run beside each other."""
    with ThreadPoolExecutor(4) as pool:
        return _union(list(pool.map(lambda f: f(), calls)))


#: The four logs of the sweeps: name, guide, draws (none for the orders themselves).
_LOGS = (("g98_zipf", G98, False), ("g98_uniform", G98, True), ("g67_zipf", G67, False), ("g11_orders", G11, None))


def _log_cte(guide: Guide, uniform: bool | None) -> str:
    return ORDER_CTE if uniform is None else _drawn_cte(guide, uniform)


def _log_of(spark: SparkSession, d: str, guide: Guide, uniform: bool | None) -> DataFrame:
    return settled(L.order_log(spark, d) if uniform is None else _drawn(spark, d, guide, uniform))


@register("w2_sigma_sweep", " UNION ALL ".join(_count_sql(f"'{s}' AS sigma, '{name}' AS log", _log_cte(g, u), s) for name, g, u in _LOGS for s in SWEEP))
def w2(spark: SparkSession, d: str) -> DataFrame:
    """Both miners on the four logs as the threshold falls."""
    calls = []
    for name, guide, uniform in _LOGS:
        log = _log_of(spark, d, guide, uniform)
        calls += [partial(_count, log, guide, s, sigma=s, log=name) for s in SWEEP]
    return _side_by_side(calls)


@register("w3_guide_size", " UNION ALL ".join(_count_sql(f"'{name}' AS log, {g.size} AS guide_nodes", _log_cte(g, u), "0.001") for name, g, u in _LOGS))
def w3(spark: SparkSession, d: str) -> DataFrame:
    """Both miners by the size of the guide."""
    return _side_by_side([partial(_count, _log_of(spark, d, g, u), g, "0.001", log=name, guide_nodes=g.size) for name, g, u in _LOGS])


SHARES = tuple(range(10, 101, 10))


@register("w4_scale", " UNION ALL ".join(_count_sql(f"{s} AS percent", _drawn_cte(G98, False, s), "0.01") for s in SHARES))
def w4(spark: SparkSession, d: str) -> DataFrame:
    """Both miners by the size of the log."""
    return _side_by_side([partial(_count, settled(_drawn(spark, d, G98, False, s)), G98, "0.01", percent=s) for s in SHARES])


@register("w2_baseline_whole_tree")
def w2_whole_tree(spark: SparkSession, d: str) -> DataFrame:
    """The baseline that tests every candidate as a whole tree, level by level, at the threshold of the cache's history."""
    run = X.mine_every_candidate(settled(_drawn(spark, d, G98)), G98, "0.06", semantics="tree")
    return frequent_out(run.frequent)


@register("w5_draws", " UNION ALL ".join(f"(WITH {L.draw_sql(G98, u)} SELECT '{n}' AS draws, CAST(g AS BIGINT) AS g, count(*) AS n FROM log GROUP BY g)" for n, u in (("zipf", False), ("uniform", True))))
def w5(spark: SparkSession, d: str) -> DataFrame:
    return _union([L.drawn_log(spark, d, G98, u).groupBy(F.lit(n).alias("draws"), "g").agg(F.count("*").alias("n")) for n, u in (("zipf", False), ("uniform", True))])


@register("w6_queries", f"WITH {Q.QUERIES_SQL} SELECT qid, seq, grp, {dot('nodes')} AS nodes, pred FROM q")
def w6_queries(spark: SparkSession, d: str) -> DataFrame:
    return Q.cache_queries(spark, d).select("qid", "seq", "grp", E.dotted(F.col("nodes")).alias("nodes"), "pred")


@register("w6_frequent", f"WITH RECURSIVE {Q.QUERIES_SQL}, log AS (SELECT qid AS tid, nodes FROM q), {g_sql(S.RECORDS)}, {DICT_SQL}, {frequent_sql(Q.HISTORY_SIGMA)} {FREQUENT_OUT}")
def w6_frequent(spark: SparkSession, d: str) -> DataFrame:
    return frequent_out(history(spark, d).frequent)


def history(spark: SparkSession, d: str) -> X.Run:
    return X.mine_by_class(Q.cache_queries(spark, d).select(F.col("qid").alias("tid"), "nodes"), S.RECORDS, Q.HISTORY_SIGMA)


@register("w9_store", f"WITH {S.RECORDS_SQL} SELECT tag, count(*) AS n, CAST(sum(octet_length(encode(text))) AS BIGINT) AS bytes FROM (SELECT unnest({list(S.FIELDS)}) AS tag, unnest([{', '.join(S.FIELDS)}]) AS text FROM rec) GROUP BY tag")
def w9_store(spark: SparkSession, d: str) -> DataFrame:
    return _elements(spark, d).filter("level = 3").groupBy("tag").agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).cast("long").alias("bytes"))


@register("w10_wild", f"WITH RECURSIVE {_drawn_cte(G98, False)}, {frequent_sql('0.02')} {FREQUENT_OUT}")
def w10_wild(spark: SparkSession, d: str) -> DataFrame:
    return frequent_out(X.mine_by_class(_drawn(spark, d, G98), G98, "0.02").frequent)


# --- store and queries --------------------------------------------------------------------------------------------

_EL_SQL = f"""{S.RECORDS_SQL}, el AS (SELECT doc, unnest(range(3, {3 + len(S.FIELDS)})) AS pre, 3 AS level, unnest({list(S.FIELDS)}) AS tag, unnest([{", ".join(S.FIELDS)}]) AS text FROM rec)"""


@register("shred_records", f"WITH {_EL_SQL} SELECT doc, CAST(pre AS INTEGER) AS pre, tag, md5(text) AS text FROM el UNION ALL SELECT doc, 1, 'catalog', md5('') FROM rec UNION ALL SELECT doc, 2, 'record', md5('') FROM rec")
def q_shred(spark: SparkSession, d: str) -> DataFrame:
    return _elements(spark, d).select("doc", "pre", "tag", F.md5("text").alias("text"))


@register("shred_pages")
def q_shred_pages(spark: SparkSession, d: str) -> DataFrame:
    return S.shred_pages(table(spark, d, "pages")).select("doc", "pre", "last", "level", "tag", "parent")


def _elements(spark: SparkSession, d: str) -> DataFrame:
    return S.shred_records(S.records(spark, d))


@register("structural_join_ad", f"WITH {S.RECORDS_SQL} SELECT doc, 1 AS a_pre, unnest([8, 13]) AS d_pre FROM rec")
def q_join_ad(spark: SparkSession, d: str) -> DataFrame:
    e = _elements(spark, d)
    return S.structural_join(e.filter("tag = 'catalog'"), e.filter("tag IN ('key', 'year')"))


@register("structural_join_pc", f"WITH {S.RECORDS_SQL} SELECT doc, 2 AS a_pre, unnest([8, 13]) AS d_pre FROM rec")
def q_join_pc(spark: SparkSession, d: str) -> DataFrame:
    e = _elements(spark, d)
    return S.structural_join(e.filter("tag IN ('catalog', 'record')"), e.filter("tag IN ('key', 'year')"), "child")


_TWIG = [1, 2, S.FIELD_NODE["title"], S.FIELD_NODE["year"]]
_TWO = {"year": "1997", "ee": "1-URGENT"}


@register("twig_eval", f"WITH {S.RECORDS_SQL} SELECT doc, 1 AS pre FROM rec WHERE year = '1997'")
def q_twig(spark: SparkSession, d: str) -> DataFrame:
    return S.evaluate(_elements(spark, d), S.RECORDS, _TWIG, {"year": "1997"})


@register("twig_eval_cascade", f"WITH {S.RECORDS_SQL} SELECT doc, 1 AS pre FROM rec WHERE year = '1997'")
def q_twig_cascade(spark: SparkSession, d: str) -> DataFrame:
    return S.evaluate(_elements(spark, d), S.RECORDS, _TWIG, {"year": "1997"}, semi=False)


@register("twig_eval_predicates", f"WITH {S.RECORDS_SQL} SELECT doc, 1 AS pre FROM rec WHERE year = '1997' AND ee = '1-URGENT'")
def q_twig_two(spark: SparkSession, d: str) -> DataFrame:
    """Several predicates, on any tags."""
    return S.evaluate(_elements(spark, d), S.RECORDS, [*_TWIG, S.FIELD_NODE["ee"]], _TWO)


@register(
    "twig_answer",
    f"WITH {S.RECORDS_SQL}, hit AS (SELECT * FROM rec WHERE year = '1997' AND ee = '1-URGENT') SELECT doc, unnest([1, 2, {S.FIELD_NODE['ee']}, {S.FIELD_NODE['title']}, {S.FIELD_NODE['year']}]) AS pre, unnest(['catalog', 'record', 'ee', 'title', 'year']) AS tag, unnest(['', '', ee, title, year]) AS text FROM hit",
)
def q_twig_answer(spark: SparkSession, d: str) -> DataFrame:
    """The matched trees themselves: the elements of the pattern, document by document."""
    return S.answer(_elements(spark, d), S.RECORDS, [*_TWIG, S.FIELD_NODE["ee"]], _TWO).select("doc", "pre", "tag", "text")


_HIST = f"""{_EL_SQL}, yr AS (SELECT doc, year FROM rec), every AS (SELECT doc, pre, text FROM el UNION ALL SELECT doc, 1, '' FROM rec UNION ALL SELECT doc, 2, '' FROM rec),
    hist AS (SELECT year, pre AS node, count(*) AS n, sum(octet_length(encode(text))) AS bytes FROM every JOIN yr USING (doc) GROUP BY year, pre)"""
_COST = f"""{_HIST}, dq AS (SELECT DISTINCT nodes, pred FROM q), qn AS (SELECT nodes, pred, unnest(nodes) AS node FROM dq),
    tot AS (SELECT node, sum(n) AS a FROM hist GROUP BY node),
    cq AS (SELECT qn.nodes, qn.pred, CAST(sum(CASE WHEN qn.node > 1 THEN 2 * a + coalesce(n, 0) ELSE 0 END) AS BIGINT) AS cost, CAST(sum(coalesce(bytes, 0)) AS BIGINT) AS size
      FROM qn JOIN tot ON tot.node = qn.node LEFT JOIN hist ON hist.node = qn.node AND hist.year = qn.pred GROUP BY qn.nodes, qn.pred)"""


def _costed(spark: SparkSession, d: str) -> DataFrame:
    """Distinct queries (nodes, pred) with cost and size."""
    return Q.costed(settled(Q.cache_queries(spark, d).select("nodes", "pred").distinct()), settled(S.record_histogram(spark, d)))


@register("query_cost", f"WITH {Q.QUERIES_SQL}, {_COST} SELECT {dot('nodes')} AS nodes, pred, cost FROM cq")
def q_cost(spark: SparkSession, d: str) -> DataFrame:
    return _costed(spark, d).select(E.dotted(F.col("nodes")).alias("nodes"), "pred", "cost")


@register("query_size", f"WITH {Q.QUERIES_SQL}, {_COST} SELECT {dot('nodes')} AS nodes, pred, size FROM cq")
def q_size(spark: SparkSession, d: str) -> DataFrame:
    return _costed(spark, d).select(E.dotted(F.col("nodes")).alias("nodes"), "pred", "size")


# --- rewriting and caching ----------------------------------------------------------------------------------------

_FREQ = f"""{Q.QUERIES_SQL}, log AS (SELECT qid AS tid, nodes FROM q), {g_sql(S.RECORDS)}, {DICT_SQL}, {frequent_sql(Q.HISTORY_SIGMA)}"""
_SYM = "len(list_filter({a}, lambda x: NOT list_contains({b}, x))) + len(list_filter({b}, lambda x: NOT list_contains({a}, x)))"
_MAXF = "mf AS (SELECT nodes, freq FROM f WHERE NOT EXISTS (SELECT 1 FROM f x WHERE x.k = f.k + 1 AND list_has_all(x.nodes, f.nodes)))"
_NEAR = f"""{_MAXF}, dn AS (SELECT DISTINCT nodes FROM q), nr AS (SELECT nodes, near, distance, freq FROM (SELECT dn.nodes, mf.nodes AS near, {_SYM.format(a="dn.nodes", b="mf.nodes")} AS distance, freq,
      row_number() OVER (PARTITION BY dn.nodes ORDER BY {_SYM.format(a="dn.nodes", b="mf.nodes")}, freq DESC, mf.nodes) AS p FROM dn CROSS JOIN mf) WHERE p = 1)"""


def _cache_set(spark: SparkSession, d: str) -> DataFrame:
    """The maximal frequent patterns of the history: what a cache wants."""
    return settled(X.maximal(history(spark, d).frequent, S.RECORDS).select("nodes", "freq", "support"))


@register("pattern_distance", f"WITH RECURSIVE {_FREQ}, {_MAXF} SELECT {dot('a.nodes')} AS a, {dot('b.nodes')} AS b, CAST({_SYM.format(a='a.nodes', b='b.nodes')} AS INTEGER) AS sym, CAST(len(list_filter(b.nodes, lambda x: NOT list_contains(a.nodes, x))) AS INTEGER) AS missing, CAST(1000 - 1000 * len(list_intersect(a.nodes, b.nodes)) // len(list_distinct(list_concat(a.nodes, b.nodes))) AS INTEGER) AS jaccard FROM mf a CROSS JOIN mf b")
def q_distance(spark: SparkSession, d: str) -> DataFrame:
    f = _cache_set(spark, d).select("nodes")
    a, b = F.col("a_"), F.col("b_")
    pairs = f.withColumnRenamed("nodes", "a_").crossJoin(F.broadcast(f.withColumnRenamed("nodes", "b_")))
    return pairs.select(E.dotted(a).alias("a"), E.dotted(b).alias("b"), *[R.distance(a, b, k).cast("int").alias(k) for k in ("sym", "missing", "jaccard")])


@register("nearest", f"WITH RECURSIVE {_FREQ}, {_NEAR} SELECT {dot('nodes')} AS nodes, {dot('near')} AS near, CAST(distance AS INTEGER) AS distance FROM nr")
def q_nearest(spark: SparkSession, d: str) -> DataFrame:
    near = R.nearest_frequent(Q.cache_queries(spark, d), _cache_set(spark, d))
    return near.select(E.dotted(F.col("nodes")).alias("nodes"), E.dotted(F.col("near")).alias("near"), "distance")


@register("merge", f"WITH RECURSIVE {_FREQ}, {_MAXF} SELECT {dot('a.nodes')} AS a, {dot('b.nodes')} AS b, {dot('list_sort(list_distinct(list_concat(a.nodes, b.nodes)))')} AS merged FROM mf a CROSS JOIN mf b")
def q_merge(spark: SparkSession, d: str) -> DataFrame:
    f = _cache_set(spark, d).select("nodes")
    pairs = f.withColumnRenamed("nodes", "a_").crossJoin(F.broadcast(f.withColumnRenamed("nodes", "b_")))
    return pairs.select(E.dotted(F.col("a_")).alias("a"), E.dotted(F.col("b_")).alias("b"), E.dotted(R.merge_patterns(F.col("a_"), F.col("b_"))).alias("merged"))


_REWRITE = f"{_NEAR}, rw AS (SELECT q.*, distance, near, CASE WHEN distance <= 2 THEN list_sort(list_distinct(list_concat(q.nodes, near))) ELSE q.nodes END AS cached FROM q LEFT JOIN nr ON nr.nodes = q.nodes)"


@register("rewrite", f"WITH RECURSIVE {_FREQ}, {_REWRITE} SELECT qid, {dot('cached')} AS cached FROM rw")
def q_rewrite(spark: SparkSession, d: str) -> DataFrame:
    return R.rewrite_queries(Q.cache_queries(spark, d), _cache_set(spark, d)).select("qid", E.dotted(F.col("cached_nodes")).alias("cached"))


@register("flagged", f"WITH RECURSIVE {_FREQ}, {_REWRITE} SELECT qid, cached IN (SELECT nodes FROM mf) OR coalesce(distance <= 2, false) AS frequent FROM rw")
def q_flagged(spark: SparkSession, d: str) -> DataFrame:
    return _flagged(Q.cache_queries(spark, d), _cache_set(spark, d), 2).select("qid", "frequent")


@register("answerable", f"WITH RECURSIVE {_FREQ}, {_NEAR} SELECT {dot('nr.nodes')} AS nodes, count(mf.nodes) AS n FROM nr LEFT JOIN mf ON list_has_all(mf.nodes, nr.nodes) GROUP BY nr.nodes")
def q_answerable(spark: SparkSession, d: str) -> DataFrame:
    q = Q.cache_queries(spark, d).select("nodes").distinct()
    e = _cache_set(spark, d).select(F.col("nodes").alias("e"))
    pairs = q.crossJoin(F.broadcast(e)).withColumn("ok", R.answerable(F.col("nodes"), F.lit("p"), F.col("e"), F.lit("p")))
    return pairs.groupBy(E.dotted(F.col("nodes")).alias("nodes")).agg(F.sum(F.col("ok").cast("long")).alias("n"))


@register("access_p", f"WITH RECURSIVE {_FREQ}, {_NEAR} SELECT {dot('nodes')} AS nodes, round(freq / n.n, 6) AS p FROM nr, n")
def q_access_p(spark: SparkSession, d: str) -> DataFrame:
    queries = Q.cache_queries(spark, d)
    near = R.nearest_frequent(queries, _cache_set(spark, d))
    return near.select(E.dotted(F.col("nodes")).alias("nodes"), F.round(F.col("freq") / queries.count(), 6).alias("p"))


@register("benefit", f"WITH RECURSIVE {_FREQ}, {_NEAR}, {_COST} SELECT {dot('cq.nodes')} AS nodes, pred, round(freq / n.n * cost / greatest(size, 1), 6) AS benefit FROM cq JOIN nr ON nr.nodes = cq.nodes, n")
def q_benefit(spark: SparkSession, d: str) -> DataFrame:
    queries = Q.cache_queries(spark, d)
    near = R.nearest_frequent(queries, _cache_set(spark, d)).select("nodes", "freq")
    rows = _costed(spark, d).join(near, "nodes")
    return rows.select(E.dotted(F.col("nodes")).alias("nodes"), "pred", F.round(R.benefit(F.col("freq") / queries.count(), F.col("cost"), F.col("size")), 6).alias("benefit"))


@register("flagged_contains", f"WITH RECURSIVE {_FREQ}, dn AS (SELECT DISTINCT nodes FROM q) SELECT {dot('nodes')} AS nodes, EXISTS (SELECT 1 FROM f WHERE f.k >= 3 AND list_has_all(dn.nodes, f.nodes)) AS frequent FROM dn")
def q_flagged_contains(spark: SparkSession, d: str) -> DataFrame:
    """The other reading of an entry's flag: it holds a frequent pattern of three edges or more."""
    frequent = history(spark, d).frequent.select("nodes", "freq")
    return R.contains_frequent(Q.cache_queries(spark, d).select("nodes").distinct(), frequent, 3).select(E.dotted(F.col("nodes")).alias("nodes"), "frequent")


@register(
    "views",
    f"""WITH RECURSIVE {_FREQ}, {_MAXF}, {_COST}, every_q AS (SELECT q.nodes, q.pred, sum(cost) AS cost FROM q JOIN cq ON cq.nodes = q.nodes AND cq.pred = q.pred GROUP BY 1, 2),
    vw AS (SELECT mf.nodes, year AS pred, CAST(sum(bytes) AS BIGINT) AS size FROM mf JOIN hist ON list_contains(mf.nodes, hist.node) GROUP BY 1, 2),
    sv AS (SELECT vw.nodes, vw.pred, vw.size, CAST(sum(cost) AS BIGINT) AS saved FROM vw JOIN every_q e ON e.pred = vw.pred AND list_has_all(vw.nodes, e.nodes) GROUP BY 1, 2, 3)
    SELECT {dot('nodes')} AS nodes, pred, size, saved FROM (SELECT *, sum(size) OVER (ORDER BY saved / greatest(size, 1) DESC, nodes, pred ROWS UNBOUNDED PRECEDING) AS upto FROM sv) WHERE upto <= (SELECT floor(sum(bytes) * 0.25) FROM hist)""",
)
def q_views(spark: SparkSession, d: str) -> DataFrame:
    """Frequent patterns as views, a year each, within a quarter of the store."""
    hist = settled(S.record_histogram(spark, d))
    queries = Q.costed(Q.cache_queries(spark, d), hist)
    years = hist.select(F.col("year").alias("pred")).distinct()
    views = Q.costed(_cache_set(spark, d).select("nodes").crossJoin(F.broadcast(years)), hist).select("nodes", "pred", "size")
    budget = int(hist.agg(F.sum("bytes")).first()[0] * 0.25)
    return R.select_views(queries, views, budget).select(E.dotted(F.col("nodes")).alias("nodes"), "pred", "size", "saved")


def _flagged(queries: DataFrame, frequent: DataFrame, tau: int) -> DataFrame:
    rows = R.is_frequent(R.rewrite_queries(queries, frequent, tau), frequent)
    return rows.withColumn("frequent", F.col("frequent") | F.coalesce(F.col("distance") <= tau, F.lit(False)))


def prepared_queries(spark: SparkSession, d: str, tau: int = 2, hist: DataFrame | None = None, upto: int | None = None) -> DataFrame:
    """The query stream, or what of it a run of `upto` queries asks, with all that the simulator needs."""
    n = table(spark, d, "events").count()  # a query each
    queries = Q.cache_queries(spark, d, upto)
    rows = _flagged(queries if upto is None else settled(queries), _cache_set(spark, d), tau).withColumn("p", F.coalesce(F.col("freq") / n, F.lit(0.0)))
    hist = settled(S.record_histogram(spark, d)) if hist is None else hist
    own = Q.costed(rows, hist)
    kept = Q.costed(rows.select(F.col("cached_nodes").alias("nodes"), "pred").distinct(), hist).select(F.col("nodes").alias("cached_nodes"), "pred", F.col("size").alias("kept_size"), F.col("cost").alias("kept_cost"))
    out = own.join(kept, ["cached_nodes", "pred"]).select("qid", "seq", "nodes", "pred", "cost", "size", F.col("cached_nodes").alias("kept_nodes"), "kept_size", "kept_cost", "frequent", "p")
    return settled(out)


def store_bytes(spark: SparkSession, d: str) -> int:
    return _elements(spark, d).agg(F.sum(F.octet_length("text"))).first()[0]


#: The published store holds 81.2 MB; cache sizes scale with ours (fixed values).
STORE_MB, CACHE_MB = 81.2, 40


def _trace(spark: SparkSession, d: str, policies: tuple[str, ...] = C.POLICIES, queries: tuple[int, ...] = (4000,), mb: tuple[int, ...] = (CACHE_MB,), admission: str = "always") -> DataFrame:
    hist = settled(S.record_histogram(spark, d))
    whole = hist.agg(F.sum("bytes")).first()[0]
    caps = {m: int(whole * m / STORE_MB) for m in mb}
    return C.simulate(prepared_queries(spark, d, hist=hist, upto=max(queries)), [(p, caps[m], n) for p in policies for m in mb for n in queries], admission)


_KEPT_COST = _COST[_COST.index("dq AS") :].replace("FROM q)", "FROM (SELECT cached AS nodes, pred FROM rw))")
for _a, _b in (("dq", "kdq"), ("qn", "kqn"), ("tot", "ktot"), ("cq", "kcq")):
    _KEPT_COST = _KEPT_COST.replace(f"{_a} AS", f"{_b} AS").replace(f"FROM {_a}", f"FROM {_b}").replace(f"JOIN {_a} ", f"JOIN {_b} ").replace(f"{_a}.", f"{_b}.")
_STREAM = """SELECT 0 AS who, rw.seq, rw.qid, rw.nodes, rw.pred, cq.cost, cq.size, cached AS kept_nodes, kcq.size AS kept_size, kcq.cost AS kept_cost, cached IN (SELECT nodes FROM mf) OR coalesce(rw.distance <= 2, false) AS frequent, coalesce(nr.freq / (SELECT n FROM n), 0) AS p
      FROM rw JOIN cq ON cq.nodes = rw.nodes AND cq.pred = rw.pred JOIN kcq ON kcq.nodes = rw.cached AND kcq.pred = rw.pred LEFT JOIN nr ON nr.nodes = rw.nodes"""


def _trace_sql(policies: tuple[str, ...] = C.POLICIES, queries: tuple[int, ...] = (4000,), mb: tuple[int, ...] = (CACHE_MB,), admission: str = "always") -> str:
    runs = " UNION ALL ".join(f"SELECT '{p}' AS policy, CAST(floor((SELECT sum(bytes) FROM hist) * {m} / {STORE_MB}) AS BIGINT) AS capacity, {n} AS n_queries" for p in policies for m in mb for n in queries)
    return f"WITH RECURSIVE {_FREQ}, {_REWRITE}, {_COST}, {_KEPT_COST}, {C.trace_sql(_STREAM, runs, admission)}"


_RUN = "policy, capacity, n_queries"
_CSR = "round(sum(CASE WHEN hit THEN cost ELSE 0 END) / sum(cost), 6) AS csr"
_RESPONSE = "round(avg(paid), 3) AS avg_response"
_SHOWN = f"SELECT {_RUN}, qid, seq, hit, cost, paid, round(part, 6) AS part, evicted, used FROM trace"


def _shown(trace: DataFrame) -> DataFrame:
    return trace.select(*M.RUN, "qid", "seq", "hit", "cost", "paid", F.round("part", 6).alias("part"), "evicted", "used")


for _p, _n in (("lru", "lru"), ("mru", "mru"), ("pattern_lru", "plru"), ("pattern_mru", "pmru")):
    register(f"sim_{_n}", f"{_trace_sql((_p,))} {_SHOWN}")(lambda spark, d, p=_p: _shown(_trace(spark, d, (p,))))
register("sim_benefit", f"{_trace_sql(('lru', 'pattern_lru'), admission='benefit')} {_SHOWN}")(lambda spark, d: _shown(_trace(spark, d, ("lru", "pattern_lru"), admission="benefit")))


@register("sim_none", f"WITH {Q.QUERIES_SQL}, {_COST} SELECT 'none' AS policy, qid, q.seq, false AS hit, cost FROM q JOIN cq ON cq.nodes = q.nodes AND cq.pred = q.pred WHERE q.seq <= 4000")
def sim_none(spark: SparkSession, d: str) -> DataFrame:
    return _trace(spark, d, ("none",)).select("policy", "qid", "seq", "hit", "cost")


_COUNTS, _SIZES, _GAPS = tuple(range(1000, 9000, 1000)), tuple(range(10, 90, 10)), (10, 20, 40, 60, 80)
register("csr", f"{_trace_sql()} SELECT {_RUN}, {_CSR} FROM trace GROUP BY ALL")(lambda spark, d: M.cost_saving_ratio(_trace(spark, d)))
register("avg_response", f"{_trace_sql()} SELECT {_RUN}, {_RESPONSE} FROM trace GROUP BY ALL")(lambda spark, d: M.average_response(_trace(spark, d)))
register("hit_rate", f"{_trace_sql()} SELECT {_RUN}, round(avg(CAST(hit AS INTEGER)), 6) AS hit_rate FROM trace GROUP BY ALL")(lambda spark, d: M.hit_rate(_trace(spark, d)))
register("partial_use", f"{_trace_sql()} SELECT {_RUN}, round(avg(CAST(hit AS INTEGER)), 6) AS \"full\", round(avg(CASE WHEN NOT hit AND part > 0 THEN 1 ELSE 0 END), 6) AS in_part, round(avg(part), 6) AS share FROM trace GROUP BY ALL")(lambda spark, d: M.partial_use(_trace(spark, d)))
_AWARE = "CASE WHEN policy = '{}' THEN paid END"
register(
    "policy_gap",
    f"{_trace_sql(('lru', 'pattern_lru'), mb=_GAPS)}, a AS (SELECT capacity, n_queries, round(avg({_AWARE.format('pattern_lru')}), 3) AS aware, round(avg({_AWARE.format('lru')}), 3) AS plain FROM trace GROUP BY ALL) SELECT *, round(plain - aware, 3) AS gap FROM a",
)(lambda spark, d: M.policy_gap(_trace(spark, d, ("lru", "pattern_lru"), mb=_GAPS)))
_BOTH_MEASURES = f"SELECT {_RUN}, {_CSR}, {_RESPONSE} FROM trace GROUP BY ALL"
register("w7_query_count", f"{_trace_sql(C.POLICIES[1:], queries=_COUNTS)} {_BOTH_MEASURES}")(lambda spark, d: _measures(_trace(spark, d, C.POLICIES[1:], queries=_COUNTS)))
register("w8_cache_size", f"{_trace_sql(C.POLICIES[1:], mb=_SIZES)} {_BOTH_MEASURES}")(lambda spark, d: _measures(_trace(spark, d, C.POLICIES[1:], mb=_SIZES)))


def _measures(trace: DataFrame) -> DataFrame:
    trace = settled(trace)
    return M.cost_saving_ratio(trace).join(M.average_response(trace), list(M.RUN))


#: Hits of a unit-size cache of 20 keys, by running through the stream with the list of keys held.
_LRU_SQL = f"""WITH RECURSIVE {Q.QUERIES_SQL}, k AS MATERIALIZED (SELECT qid, seq, {dot('nodes')} || '|' || pred AS key FROM q),
    st(seq, qid, hit, held) AS (SELECT CAST(0 AS BIGINT), CAST(NULL AS BIGINT), false, CAST([] AS VARCHAR[]) UNION ALL
      SELECT k.seq, k.qid, list_contains(held, k.key), list_append(list_filter(held, lambda x: x <> k.key), k.key)[-20:] FROM st JOIN k ON k.seq = st.seq + 1)
    SELECT qid, seq, hit FROM st WHERE seq > 0"""


@register("lru_distance", _LRU_SQL)
def lru_distance(spark: SparkSession, d: str) -> DataFrame:
    return C.lru_hits_by_distance(Q.cache_queries(spark, d), 20)
