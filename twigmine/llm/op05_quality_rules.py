"""Quality rules with adaptive thresholds. DataFrame functions only.

Each document gets counts from its whole text. For each language and source a mergeable quantile sketch of each
measure is kept: integer values fall into buckets of a relative width of 1/32 (exact below 64), and a sketch is
its bucket counts, so sketches merge by addition and one grouped sum builds them all, in any order, with the same
result. A group's threshold is its upper quantile plus a multiple of the spread above its median, at least a fixed
slack; groups of few documents use the merged sketch of their language, languages of few that of everything.
Joined back, a document is kept if it passes the base rules and no measure exceeds its group's threshold.

Defined cases: a null text has no words and fails the base rules; null language or source is a group of its own;
repeated rows count each; no rows give no rows; of columns that clash with a result's name, the operator's stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .state import settled

#: Measures in thousandths: symbols and repeated lines per word, repeated words per word, characters per word.
MEASURES = ("symbols", "lines", "repeats", "length")
SLACK = {"symbols": 200, "lines": 120, "repeats": 150, "length": 4000}
UPPER, MIDDLE, TIMES = 900, 500, 3
#: Documents below which a group takes the thresholds of the next wider one.
FEW = 200

SPACE = r"[\x20\x09-\x0D]+"
WINDOW = 5


def _has_word(x: Column) -> Column:
    return F.length(F.translate(x, " \t\n\x0b\x0c\r", "")) > 0


def with_counts(docs: DataFrame) -> DataFrame:
    """docs with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    text = F.coalesce("text", F.lit(""))
    solid = F.translate(text, " \t\n\x0b\x0c\r", "")
    lines = F.filter(F.split(text, "\n"), _has_word)
    step = docs.drop(*names).select(
        "*",
        F.filter(F.split(text, SPACE), lambda x: x != "").alias("__w"),
        F.length(solid).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        lines.alias("__l"),
    )
    step = step.select(*[c for c in step.columns if c != "__l"], (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"))
    many = F.size("__w") >= WINDOW
    grams = F.transform(F.sequence(F.lit(0), F.size("__w") - WINDOW), lambda i: F.xxhash64(*[F.get("__w", i + j) for j in range(WINDOW)]))
    step = step.withColumn("__h", F.when(many, grams)).withColumn("n_words", F.size("__w").cast("long")).drop("__w")
    # only a text in which some window comes back is looked at closely
    step = step.withColumn("__d", F.size("__h") > F.size(F.array_distinct("__h")))
    step = step.withColumn("__s", F.when(F.col("__d"), F.sort_array(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))).drop("__h", "__d")
    twice = F.zip_with("__s", F.slice("__s", F.lit(2), F.greatest(F.size("__s") - 1, F.lit(0))), lambda a, b: F.when(a.h == b.h, F.array(a.i, b.i)))
    step = step.withColumn("__p", F.sort_array(F.array_distinct(F.flatten(F.filter(twice, lambda x: x.isNotNull()))))).drop("__s")
    covered = F.aggregate("__p", F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last")), lambda a, p: F.struct((a.n + F.least(F.lit(WINDOW), p - a.last)).alias("n"), p.alias("last")), lambda a: a.n)
    return step.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("__p")


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def _measures() -> dict[str, Column]:
    n = F.greatest("n_words", F.lit(1))
    return {
        "symbols": F.floor(1000 * F.col("n_symbols") / n),
        "lines": F.floor(1000 * F.col("n_dup_lines") / n),
        "repeats": F.floor(1000 * F.col("n_repeat_words") / n),
        "length": F.floor(1000 * F.col("word_chars") / n),
    }


def bucket(x: Column) -> Column:
    """The smallest value of x's bucket: its six leading bits."""
    low = F.greatest(F.length(F.bin(x)) - 6, F.lit(0))
    width = F.expr("1L") * F.pow(F.lit(2), low).cast("long")
    return (F.floor(x / width) * width).cast("long")


def sketches(counted: DataFrame) -> DataFrame:
    """lang, source, measure, bucket, n: of documents that pass the base rules."""
    rows = counted.filter(~base_failed()).select(
        "lang", "source", F.explode(F.array(*[F.struct(F.lit(k).alias("measure"), bucket(v).alias("bucket")) for k, v in _measures().items()])).alias("x")
    )
    return rows.groupBy("lang", "source", "x.measure", "x.bucket").agg(F.count("*").alias("n"))


def _fences(sketch: DataFrame, by: list[str], name: str) -> DataFrame:
    """One row a group: documents, and the threshold of each measure."""
    merged = sketch.groupBy(*by, "measure", "bucket").agg(F.sum("n").alias("n"))
    key = [*by, "measure"]
    run = W.partitionBy(*key).orderBy("bucket").rowsBetween(W.unboundedPreceding, 0)
    merged = merged.withColumn("upto", F.sum("n").over(run)).withColumn("total", F.sum("n").over(W.partitionBy(*key)))
    at = {q: F.min(F.when(F.col("upto") * 1000 >= F.col("total") * q, F.col("bucket"))) for q in (UPPER, MIDDLE)}
    q = merged.groupBy(*key).agg(at[UPPER].alias("hi"), at[MIDDLE].alias("mid"), F.max("total").alias("total"))
    slack = F.create_map(*[x for k, v in SLACK.items() for x in (F.lit(k), F.lit(v))])
    fence = F.col("hi") + F.greatest(TIMES * (F.col("hi") - F.col("mid")), F.element_at(slack, F.col("measure")).cast("long"))
    return q.groupBy(*by).agg(F.max("total").alias(f"{name}_n"), *[F.max(F.when(F.col("measure") == k, fence)).alias(f"{name}_{k}") for k in MEASURES])


def judge(counted: DataFrame, few: int = FEW) -> DataFrame:
    """counted with base_failed, kept and the thresholds that were applied."""
    counted = settled(counted.drop("base_failed", "kept"))
    sketch = settled(sketches(counted))
    own, lang, every = (_fences(sketch, by, name) for by, name in ((["lang", "source"], "own"), (["lang"], "lang"), ([], "all")))
    own, lang = own.withColumnsRenamed({"lang": "__a", "source": "__b"}), lang.withColumnRenamed("lang", "__c")
    wide = own.join(lang, F.col("__a").eqNullSafe(F.col("__c")), "left").crossJoin(every)  # one row: the sketch of everything
    pick = [
        F.when(F.col("own_n") >= few, F.col(f"own_{k}")).when(F.col("lang_n") >= few, F.col(f"lang_{k}")).otherwise(F.col(f"all_{k}")).alias(f"max_{k}")
        for k in MEASURES
    ]
    limits = wide.select("__a", "__b", *pick)
    joined = counted.drop(*[f"max_{k}" for k in MEASURES]).join(limits, F.col("lang").eqNullSafe(F.col("__a")) & F.col("source").eqNullSafe(F.col("__b")), "left").drop("__a", "__b")
    over = F.lit(False)
    for k, v in _measures().items():
        over = over | F.coalesce(v > F.col(f"max_{k}"), F.lit(False))
    return joined.withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & ~over)


def filter_quality(docs: DataFrame, few: int = FEW) -> DataFrame:
    """The rows of docs(text, lang, source, ...) that are kept, with their counts."""
    return judge(with_counts(docs), few).filter("kept")


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang", "source")
    verdicts = judge(with_counts(docs).drop("text"))
    return verdicts.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", *[f"max_{k}" for k in MEASURES])


def _sql() -> str:
    fence = " ".join(f"WHEN '{k}' THEN {v}" for k, v in SLACK.items())

    def fences(by: str, name: str) -> str:
        keys = f"{by}, " if by else ""
        cols = ", ".join(f"max(CASE WHEN measure = '{k}' THEN fence END) AS {name}_{k}" for k in MEASURES)
        grouped = f"GROUP BY {by}" if by else ""
        return f"""
        (SELECT {keys} max(total) AS {name}_n, {cols} FROM (
           SELECT {keys} measure, max(total) AS total,
             min(CASE WHEN upto * 1000 >= total * {UPPER} THEN bucket END) + greatest({TIMES} * (min(CASE WHEN upto * 1000 >= total * {UPPER} THEN bucket END) - min(CASE WHEN upto * 1000 >= total * {MIDDLE} THEN bucket END)), CASE measure {fence} END) AS fence
           FROM (SELECT *, sum(n) OVER (PARTITION BY {keys} measure ORDER BY bucket) AS upto, sum(n) OVER (PARTITION BY {keys} measure) AS total
                 FROM (SELECT {keys} measure, bucket, count(*) AS n FROM sketch GROUP BY {keys} measure, bucket))
           GROUP BY {keys} measure) {grouped})"""

    picked = ", ".join(f"CASE WHEN own_n >= {FEW} THEN own_{k} WHEN lang_n >= {FEW} THEN lang_{k} ELSE all_{k} END AS max_{k}" for k in MEASURES)
    over = " OR ".join(f"coalesce({k} > max_{k}, false)" for k in MEASURES)
    return rf"""
    WITH d AS (SELECT doc_id, coalesce(text, '') AS text, lang, source FROM documents),
    w AS (SELECT *, list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
            list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
    win AS (SELECT doc_id, i, words[i:i + 4] AS g FROM (SELECT doc_id, words, unnest(range(1, len(words) - 3)) AS i FROM w WHERE len(words) >= 5)),
    rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1),
    cov AS (SELECT doc_id, sum(least(5, i - coalesce(before, -5))) AS n FROM (SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM rep) GROUP BY doc_id),
    c AS (SELECT w.doc_id, lang, source, CAST(len(words) AS BIGINT) AS n_words, CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
            CAST(length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols, CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
            CAST(coalesce(n, 0) AS BIGINT) AS n_repeat_words FROM w LEFT JOIN cov ON w.doc_id = cov.doc_id),
    m AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed, 1000 * n_symbols // greatest(n_words, 1) AS symbols, 1000 * n_dup_lines // greatest(n_words, 1) AS lines,
            1000 * n_repeat_words // greatest(n_words, 1) AS repeats, 1000 * word_chars // greatest(n_words, 1) AS length FROM c),
    sketch AS (SELECT lang, source, measure, x // (1::BIGINT << greatest(length(bin(x)) - 6, 0)) * (1::BIGINT << greatest(length(bin(x)) - 6, 0)) AS bucket
               FROM (SELECT lang, source, unnest(['symbols', 'lines', 'repeats', 'length']) AS measure, unnest([symbols, lines, repeats, length]) AS x FROM m WHERE NOT base_failed)),
    own AS {fences("lang, source", "own")}, bylang AS {fences("lang", "lang")}, every AS {fences("", "all")},
    lim AS (SELECT own.lang, own.source, {picked} FROM own LEFT JOIN bylang ON own.lang IS NOT DISTINCT FROM bylang.lang CROSS JOIN every)
    SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT ({over}) AS kept,
      {", ".join(f"CAST(max_{k} AS BIGINT) AS max_{k}" for k in MEASURES)}
    FROM m LEFT JOIN lim ON m.lang IS NOT DISTINCT FROM lim.lang AND m.source IS NOT DISTINCT FROM lim.source"""


QUERIES = {"op5_quality_rules": op5_quality_rules}
SQL = {"op5_quality_rules": _sql()}
