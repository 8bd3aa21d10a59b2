"""Language identification by Bayesian fusion of text, declared language, address suffix and host.

Text: a naive Bayes model of byte trigrams of the letters, fitted on a bounded sample of rows that declare a language
(SAMPLE_ROWS, a parameter), drawn for each language. Which languages there are is counted over all rows. A row of the
sample is scored without its own trigrams, so that its declaration, which is evidence of its own below, counts once.
The log likelihood is tempered: trigrams overlap, so a text counts as at most TRIGRAMS independent ones. Declared markup
language: true with probability DECLARED_TRUST, else any other. Suffix and host: how often the text model's choice was
each language there, by grouped counts over all rows, smoothed downwards: the corpus prior backs the suffix's, which
backs the host's, with KAPPA pseudo-rows at each step. The posterior is the normalised product. A row is accepted if it
has letters, its best language has at least MIN_POSTERIOR, and that language is among those asked for. Equal posteriors
go to the first language by name.

Only small rows (no texts) meet the host and suffix counts, so a host that holds a third of all rows costs one
number a row; the counts themselves are combined before they are exchanged. Host tables of up to SMALL_ROWS rows (fewer with over four languages) are
broadcast; of larger ones each row is copied SALTS times and a host's rows are dealt over the copies.

Defined cases: a null text, or one without letters, is no evidence: the other evidence decides the language, but the
row is not accepted; null or unknown declarations, suffixes and hosts are left out of the product; rows repeat
freely; if no row declares a language, no row is accepted; a language that fewer than MIN_ROWS rows declare is not
modelled (unless all are so rare), and more than MAX_LANGUAGES raise an error; no rows give no rows; other columns pass
in `accept_languages`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernels import ODD, U, give_back
from .shingles import chunks
from .state import SMALL_ROWS, settled, written

SAMPLE_ROWS = 20_000
#: Languages with fewer rows are not modelled; more than MAX_LANGUAGES are refused.
MIN_ROWS, MAX_LANGUAGES = 3, 400
#: Hashes of rows fall on so many places; a language's sample is its rows on the first ones.
PLACES = 1 << 40
BITS = 15
#: Copies of a host table that is too large to broadcast.
SALTS = 32
TRIGRAMS = 150
DECLARED_TRUST = 0.85
KAPPA = 30.0
MIN_POSTERIOR = 0.5
SMOOTH = 0.5

#: Lower-case letters and bytes above 127 stay, all else is a space.
_LETTERS = bytes(b if b > 127 or 97 <= b <= 122 else 32 for b in range(256))


def _trigrams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all trigrams that have a letter in the middle, and the text of each."""
    kept = [b" " + (t or "").lower().encode().translate(_LETTERS) + b"  " for t in texts]
    buf = np.frombuffer(b"".join(kept), np.uint8)
    size = np.array([len(k) for k in kept], np.int64)
    middle = np.flatnonzero(buf[1:-1] != 32) if len(buf) > 2 else np.zeros(0, np.int64)
    value = (buf[middle].astype(np.uint64) << U(16)) | (buf[middle + 1].astype(np.uint64) << U(8)) | buf[middle + 2].astype(np.uint64)
    bucket = ((value * ODD[60]) >> U(64 - BITS)).astype(np.int64)
    return bucket, np.searchsorted(np.cumsum(size), middle + 1, side="right")


def _feature_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for batch in chunks(whole):
            langs = batch.column("declared").to_pylist()
            names = sorted(set(langs))
            number = np.array([names.index(x) for x in langs])
            bucket, text = _trigrams(batch.column("text").to_pylist())
            key, n = np.unique((number[text] << BITS) | bucket, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array([names[i] for i in (key >> BITS).tolist()], pa.string()), pa.array(key & ((1 << BITS) - 1), pa.int32()), pa.array(n, pa.int64())], names=["declared", "bucket", "n"])


class TextModel:
    """Languages and their trigram counts; limits: the places up to which a language's rows are in the sample."""

    def __init__(self, languages: list[str], counts: np.ndarray, limits: dict[str, int] | None = None):
        self.languages, self.counts, self.limits = languages, counts.astype(np.float32), limits or {}
        smooth = counts + SMOOTH
        self.log = np.log(smooth / smooth.sum(axis=1, keepdims=True)).astype(np.float32)

    def score(self, texts: list[str | None], own: list[str | None] | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Tempered log likelihoods, and the trigrams of each text.

        own: the language that a text was counted under, for texts of the sample; it is scored without itself there.
        """
        bucket, text = _trigrams(texts)
        n = np.bincount(text, minlength=len(texts))
        out = np.zeros((len(texts), len(self.languages)))
        some = np.flatnonzero(n)
        first = (np.cumsum(n) - n)[some]
        number = {x: k for k, x in enumerate(self.languages)}
        under = np.array([number.get(x, -1) for x in own] if own is not None else [-1] * len(texts))
        if len(some):
            for k, row in enumerate(self.log):
                out[some, k] = np.add.reduceat(row[bucket].astype(np.float64), first)
            mine = np.flatnonzero(under[text] >= 0)
            if len(mine):
                key, back, times = np.unique((text[mine] << BITS) | bucket[mine], return_inverse=True, return_counts=True)
                k = under[text[mine]]
                total = self.counts.sum(axis=1, dtype=np.float64)[k] - n[text[mine]] + SMOOTH * (1 << BITS)
                alone = np.log((np.maximum(self.counts[k, bucket[mine]] - times[back], 0) + SMOOTH) / np.maximum(total, SMOOTH))
                rows = np.flatnonzero(under >= 0)
                out[rows, under[rows]] = np.bincount(text[mine], alone, minlength=len(texts))[rows]
        return out * np.minimum(1.0, TRIGRAMS / np.maximum(n, 1))[:, None], n


def rows_for_each(rows: dict[str, int], sample_rows: int) -> int:
    """The most rows of one language in a sample of sample_rows: small languages are taken whole."""
    left = sample_rows
    for k, n in enumerate(sorted(rows.values())):
        if n * (len(rows) - k) > left:
            return max(MIN_ROWS, left // (len(rows) - k))
        left -= n
    return max(rows.values(), default=0)


def _place(key: list[str] | None) -> Column:
    return F.pmod(F.xxhash64("text", *(key or []), F.lit(1)), F.lit(PLACES))


def fit(rows: DataFrame, sample_rows: int = SAMPLE_ROWS, key: list[str] | None = None) -> TextModel:
    """rows(text, declared, *key): the model of about sample_rows of them, chosen for each language by a hash of text and key."""
    labelled = rows.filter("declared IS NOT NULL").select("text", "declared", _place(key).alias("place"))
    held = labelled.groupBy("declared").agg(F.count("*").alias("n"), F.min("place").alias("least")).limit(MAX_LANGUAGES + 1).collect()
    if len(held) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} declared languages")
    most = max((r["n"] for r in held), default=0)
    number = {r["declared"]: r["n"] for r in held if r["n"] >= min(MIN_ROWS, most)}
    languages = sorted(number)
    each = rows_for_each(number, sample_rows)
    # the first place counts in any case: rows that are all alike share one
    last = {r["declared"]: max(r["least"], PLACES * each // r["n"]) for r in held if r["n"] > each and r["declared"] in number}
    if last:
        limit = F.try_element_at(F.create_map(*[F.lit(v) for x in last.items() for v in x]), F.col("declared"))
        labelled = labelled.filter(F.col("place") <= F.coalesce(limit, F.lit(PLACES)))
    labelled = settled(labelled.select("text", "declared"))
    counts = np.zeros((len(languages), 1 << BITS))
    features = labelled.mapInArrow(_feature_counts, "declared string, bucket int, n long").groupBy("declared", "bucket").agg(F.sum("n").alias("n"))
    for r in features.toLocalIterator():  # at most MAX_LANGUAGES * 2**BITS numbers
        if r["declared"] in languages:
            counts[languages.index(r["declared"]), r["bucket"]] = r["n"]
    return TextModel(languages, counts, {x: last.get(x, PLACES) for x in languages})


def _scored(model: TextModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in chunks(whole):
                place, said = batch.column("__place").to_pylist(), batch.column("declared").to_pylist()
                own = [x if p <= model.limits.get(x, -1) else None for x, p in zip(said, place, strict=True)]
                score, n = model.score(batch.column("text").to_pylist(), own)
                k = len(model.languages)
                best = pa.array([model.languages[i] for i in score.argmax(axis=1)] if k else [None] * len(n), pa.string())
                values = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * k, pa.int32()), pa.array(score.ravel()))
                names = [x for x in batch.schema.names if x not in ("text", "__place")]
                yield pa.RecordBatch.from_arrays([*[batch.column(x) for x in names], pa.array(n > 0), best, values], names=[*names, "letters", "best", "score"])
            give_back()

    return run


def _prior(counts: DataFrame, by: str, languages: list[str], above: Column) -> DataFrame:
    """by -> array of smoothed probabilities in order of `languages`; above: the array that backs them."""
    n = F.array(*[F.coalesce(F.sum(F.when(F.col("best") == x, F.col("n"))), F.lit(0)) for x in languages])
    grouped = counts.groupBy(by).agg(n.alias("ns"), F.sum("n").alias("all"), F.first("above").alias("above") if above is None else F.lit(0).alias("__"))
    base = F.col("above") if above is None else above
    return grouped.select(by, F.zip_with("ns", base, lambda c, p: (c + KAPPA * p) / (F.col("all") + KAPPA)).alias("prior"))


def _with_prior(rows: DataFrame, prior: DataFrame, by: str, languages: int) -> DataFrame:
    """rows with the prior of their `by`; the rows of one value never meet in one task."""
    name, most = f"__{by}", SMALL_ROWS * 4 // max(4, languages)
    if prior.limit(most + 1).count() <= most:
        return rows.join(F.broadcast(prior), F.col(by) == F.col(name), "left").drop(name)
    salted = prior.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    dealt = rows.withColumn("__deal", F.pmod(F.xxhash64("score", "declared", F.monotonically_increasing_id()), F.lit(SALTS)).cast("int"))
    return dealt.join(salted, (F.col(by) == F.col(name)) & (F.col("__deal") == F.col("__salt")), "left").drop(name, "__salt", "__deal")


def identify(rows: DataFrame, key: list[str], model: TextModel | None = None, wanted: list[str] | None = None) -> DataFrame:
    """rows(*key, text, declared, suffix, host) -> *key, language, posterior, text_language, accepted.

    declared, suffix and host are texts, or null where a table has no such evidence.
    """
    rows = rows.select(*key, "text", "declared", "suffix", "host")
    # a model of other rows has none of these in its sample
    place = F.lit(PLACES + 1) if model else _place(key)
    model = model or fit(rows, key=key)
    languages = model.languages
    types = {f.name: f.dataType.simpleString() for f in rows.schema}
    ddl = ", ".join(f"`{k}` {types[k]}" for k in [*key, "declared", "suffix", "host"])
    if not languages:
        return rows.select(*key, F.lit(None).cast("string").alias("language"), F.lit(0.0).alias("posterior"), F.lit(None).cast("string").alias("text_language"), F.lit(False).alias("accepted"))
    scored = settled(rows.withColumn("__place", place.cast("long")).mapInArrow(_scored(model), f"{ddl}, letters boolean, best string, score array<double>"))
    counts = settled(scored.filter("letters").groupBy("host", "suffix", "best").agg(F.count("*").alias("n")))
    k = len(languages)
    overall = {r["best"]: r["n"] for r in counts.groupBy("best").agg(F.sum("n").alias("n")).collect()}
    total = sum(overall.values())
    corpus = F.array(*[F.lit((overall.get(x, 0) + 1.0) / (total + k)) for x in languages])
    suffix = settled(_prior(counts.filter("suffix IS NOT NULL"), "suffix", languages, corpus).withColumnsRenamed({"suffix": "__suffix", "prior": "__by_suffix"}))
    # a host lies under one suffix; its counts are backed by that suffix's
    backed = counts.filter("host IS NOT NULL").join(suffix, F.col("suffix") == F.col("__suffix"), "left").withColumn("above", F.coalesce("__by_suffix", corpus))
    host = settled(_prior(backed, "host", languages, None).withColumnsRenamed({"host": "__host", "prior": "__by_host"}))
    joined = _with_prior(_with_prior(scored, host, "host", k), suffix, "suffix", k)
    prior = F.coalesce("__by_host", "__by_suffix", corpus)
    known = F.array_contains(F.array(*[F.lit(x) for x in languages]), F.col("declared"))
    other = (1 - DECLARED_TRUST) / max(1, k - 1)
    declared = F.array(*[F.when(known & (F.col("declared") == x), F.lit(DECLARED_TRUST)).when(known, F.lit(other)).otherwise(F.lit(1.0)) for x in languages])
    joined = joined.withColumn("__log", F.zip_with("score", F.zip_with(prior, declared, lambda a, b: F.log(a) + F.log(b)), lambda a, b: a + b))
    joined = joined.withColumn("__max", F.array_max("__log"))
    mass = F.aggregate("__log", F.lit(0.0), lambda a, x: a + F.exp(x - F.col("__max")))
    names = F.array(*[F.lit(x) for x in languages])
    language = F.get(names, (F.array_position("__log", F.col("__max")) - 1).cast("int"))
    out = joined.select(*key, language.alias("language"), (1.0 / mass).alias("posterior"), F.when(F.col("letters"), F.col("best")).alias("text_language"), "letters")
    good = F.col("letters") & (F.col("posterior") >= MIN_POSTERIOR)
    if wanted is not None:
        good = good & F.col("language").isin(wanted)
    return out.withColumn("accepted", F.coalesce(good, F.lit(False))).drop("letters")


def evidence_of_documents(docs: DataFrame, *more: str) -> DataFrame:
    """The documents table's evidence: its lang is the declared language, its source the host."""
    none = F.lit(None).cast("string")
    return docs.select("doc_id", *more, "text", F.lower("lang").alias("declared"), none.alias("suffix"), F.col("source").alias("host"))


def evidence_of_pages(pages: DataFrame) -> DataFrame:
    """Pages: visible text, the lang attribute of the html element, the host and its last label."""
    host = F.lower(F.regexp_extract("url", r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/:?#]+)", 1))
    declared = F.lower(F.regexp_extract("html", r"(?i)<html[^>]*\slang=[\"']?([a-zA-Z]+)", 1))
    blank = lambda c: F.when(c != "", c)
    text = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1>|<!--.*?-->", " "), r"<[^>]*>|&[a-zA-Z0-9#]+;", " ")
    return pages.select("page_id", text.alias("text"), blank(declared).alias("declared"), blank(F.regexp_extract(host, r"\.([a-z]+)$", 1)).alias("suffix"), blank(host).alias("host"))


def accept_languages(docs: DataFrame, wanted: list[str] | None = None) -> DataFrame:
    """docs(doc_id, text, lang, source, ...) without the rows that are not accepted."""
    mark = F.xxhash64("text").alias("__mark")
    verdict = identify(evidence_of_documents(docs, mark), ["doc_id", "__mark"], wanted=wanted)
    # written, so that its size is known: few rejected rows are then broadcast, many are shuffled
    bad = written(verdict.filter(~F.col("accepted")).select(F.col("doc_id").alias("__bad"), F.col("__mark").alias("__bad_mark")).distinct())
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("__bad")) & (F.xxhash64("text") == F.col("__bad_mark")), "left_anti")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = identify(evidence_of_documents(spark.read.parquet(f"{sf_dir}/documents.parquet")), ["doc_id"])
    return rows.select("doc_id", "language", F.round("posterior", 6).alias("posterior"), "text_language", "accepted")


def language_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = identify(evidence_of_pages(spark.read.parquet(f"{sf_dir}/pages.parquet")), ["page_id"])
    return rows.select("page_id", "language", F.round("posterior", 6).alias("posterior"), "text_language", "accepted")


QUERIES = {"op10_language_id": op10_language_id, "language_id_of_pages": language_of_pages}
SQL: dict[str, str] = {}
