"""Stupid-backoff scores of documents, by hash-partitioned n-gram counts.

The count tables of all orders are partitioned by the n-gram's hash. Each shard of documents explodes its texts into
n-grams and sends each distinct one, with its count there, to its partition; a partition adds the counts of all
shards and answers each shard for just the n-grams it asked about; the shard joins the answers to its exploded
n-grams and sums the logarithms per document. Every exchange is a packed equi-join on the hash: a frequent n-gram
is one entry a shard, however often it occurs, and no table leaves its partition. From three words on, orders follow
one another, and only n-grams whose shorter parts leave their count open are sent.

S(w | c) is count(c w) / count(c) where that n-gram was seen, else BACKOFF times the score under a context shorter
by one word; a single word scores count(w) / all words, and a word never seen counts as seen once. Contexts do not
cross documents. Scores are sums of natural logarithms over a document's words.

An n-gram goes by a hash of up to 64 bits. Above some 2**32 distinct n-grams of one order, pairs that share a hash are
expected (n * n / 2**65 of them: about 750 for 1 TB of text), and count together; `relational_scores` has the words
themselves as keys. Shards grow with the root of the corpus, so that a message between a shard and a partition holds at
least about a hundred n-grams at any size.

Defined cases: a null or empty text has no words and scores 0; a null number passes through; repeated rows count
each time they occur; no rows give no rows; other columns are ignored. With `train` given, counts come from it alone.
With `held_out`, a row is scored by the counts of all other rows: its own n-grams and words are taken off first, so
what occurs nowhere else backs off.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernels import ODD, U, give_back, mix, range_hash, spread, word_grams
from .shards import SHARD, deal, table, text_bytes
from .state import settled

ORDER = 3
BACKOFF = 0.4
SHARD_BYTES = 16 << 20
#: A message holds about shard bytes squared / corpus bytes / 2 n-grams; this times the corpus is the least square.
MESSAGE = 200
#: Small inputs are still dealt to so many, of a megabyte at least.
LEAST_SHARDS = 32

ASKED = pa.schema([("bucket", pa.int32()), (SHARD, pa.int32()), ("n", pa.int32()), ("trains", pa.bool_()), ("width", pa.int32()), ("grams", pa.binary()), ("counts", pa.binary())])
ASKED_DDL = f"bucket int, {SHARD} int, n int, trains boolean, width int, grams binary, counts binary"


def squeeze(ascending: np.ndarray) -> tuple[int, bytes]:
    """Sorted numbers as differences of `width` half bytes; larger ones keep their excess in full, after the rest.

    The width is the cheapest near the mean difference: low half bytes, and one for the quotient, of which 15 stands
    for an excess.
    """
    gaps = np.diff(ascending, prepend=np.zeros(1, np.uint64))
    n = len(gaps)
    mean = max(1, int(ascending[-1]) // n) if n else 1
    near = min(56, 4 * (mean.bit_length() // 4))
    low = min((x for x in (near - 4, near, near + 4) if 0 <= x <= 56), key=lambda x: n * (x // 4 + 1) / 2 + 8 * int((gaps >> U(x) >= U(15)).sum()))
    width = low // 4 + 1
    quotient = gaps >> U(low)
    large = quotient >= U(15)
    value = (np.minimum(quotient, U(15)) << U(low)) | (gaps & ((U(1) << U(low)) - U(1)))
    raw = value.astype("<u8").view(np.uint8).reshape(-1, 8)
    out = raw[:, : width // 2].tobytes()
    if width % 2:
        half = np.zeros(n + n % 2, np.uint8)
        half[:n] = raw[:, width // 2]
        out += (half[::2] | (half[1::2] << 4)).tobytes()
    return width, np.array([n], "<u4").tobytes() + out + quotient[large].astype("<u8").tobytes()


def expand(width: int, data: bytes) -> np.ndarray:
    n = int(np.frombuffer(data, "<u4", count=1)[0])
    whole, low = width // 2, 4 * (width - 1)
    raw = np.zeros((n, 8), np.uint8)
    raw[:, :whole] = np.frombuffer(data, np.uint8, offset=4, count=n * whole).reshape(n, whole)
    at = 4 + n * whole
    if width % 2:
        half = np.frombuffer(data, np.uint8, offset=at, count=(n + 1) // 2)
        at += len(half)
        raw[::2, whole] = half[: (n + 1) // 2] & 15
        raw[1::2, whole] = half[: n // 2] >> 4
    value = raw.view("<u8").ravel()
    quotient = value >> U(low)
    quotient[quotient == U(15)] = np.frombuffer(data, "<u8", offset=at)
    return np.cumsum((quotient << U(low)) | (value & ((U(1) << U(low)) - U(1))), dtype=np.uint64)


def small_counts(counts: np.ndarray) -> bytes:
    """One byte a count; those from 255 on follow in full."""
    large = counts >= 255
    return np.where(large, 255, counts).astype("<u1").tobytes() + counts[large].astype("<u8").tobytes()


def large_counts(data: bytes, n: int) -> np.ndarray:
    out = np.frombuffer(data, "<u1", count=n).astype(np.int64)
    out[out == 255] = np.frombuffer(data, "<u8", offset=n)
    return out


class Texts:
    """The words of some texts, and the hashes of their n-grams."""

    def __init__(self, texts: list[str | None], bits: int):
        give_back()
        kept = [b" ".join((x or "").encode().split()) + b" " for x in texts]
        buf = np.frombuffer(b"".join(kept), np.uint8)
        self.size = np.array([x.count(b" ") if len(x) > 1 else 0 for x in kept], np.int64)
        ends = np.flatnonzero(buf == 32)
        begins = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
        real = ends > begins
        self.words = range_hash(buf, begins[real], ends[real])
        self.first = np.cumsum(self.size) - self.size
        self.drop = U(64 - bits)

    def grams(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """First word and hash of each n-gram within one text."""
        at = spread(self.first, np.maximum(self.size - n + 1, 0))
        h = mix(self.words + ODD[20]) if n == 1 else word_grams(self.words + ODD[20 + n], n)
        return at, h[at] >> self.drop if len(at) else np.zeros(0, np.uint64)


def _messages(out: dict[str, list], h: np.ndarray, n: int, shard: int, bits: int, bucket_bits: int, trains: bool) -> None:
    h, counts = np.unique(h, return_counts=True)
    if not trains:
        counts = np.zeros(len(h), np.int64)
    bucket = h >> U(bits - bucket_bits)
    edge = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), len(h)] if len(h) else [0]
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        width, grams = squeeze(h[a:b] - (bucket[a] << U(bits - bucket_bits)))
        for k, v in zip(ASKED.names, (int(bucket[a]), shard, n, trains, width, grams, small_counts(counts[a:b])), strict=True):
            out[k].append(v)


def _ask(orders: range, bits: int, bucket_bits: int, trains: bool, asks: bool):
    """A shard's n-grams of some orders."""

    def run(rows: pa.Table) -> pa.Table:
        shard = rows[SHARD][0].as_py() if asks else -1
        texts = Texts(rows["text"].to_pylist(), bits)
        out: dict[str, list] = {k: [] for k in ASKED.names}
        for n in orders:
            _messages(out, texts.grams(n)[1], n, shard, bits, bucket_bits, trains)
        return table(ASKED, out)

    return run


class Counted(Texts):
    """Texts with the corpus counts of their n-grams, as far as answers have come.

    own: the texts are the corpus. An n-gram with a part of one word less that occurs once occurs once itself (in
    other texts: one with a part that never occurs, never), so only the others are asked about.
    """

    def __init__(self, texts: list[str | None], bits: int, answers: pa.Table, order: int, own: bool):
        super().__init__(texts, bits)
        self.known = 1 if own else 0
        number, bucket = answers["n"].to_numpy(), answers["bucket"].to_numpy()
        self.count: list[np.ndarray] = []  # by order: of the n-gram that starts at each word, 0 where the text ends
        for n in range(1, order + 1):
            at, h = self.open(n)
            full = np.zeros(len(self.words), np.int64)
            full[self.grams(n)[0]] = self.known
            mine = np.flatnonzero(number == n)
            if len(at):
                replies = [large_counts(answers["counts"][i].as_py(), answers["width"][i].as_py()) for i in mine[np.argsort(bucket[mine], kind="stable")].tolist()]
                full[at] = np.concatenate(replies)[np.unique(h, return_inverse=True)[1].ravel()]
            self.count.append(full)

    def open(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """First word and hash of the n-grams of an order that are asked about."""
        at, h = self.grams(n)
        if n > 2:
            below = self.count[n - 2]
            ask = (below[at] > self.known) & (below[at + 1] > self.known)
            at, h = at[ask], h[ask]
        return at, h


def _ask_on(n: int, bits: int, bucket_bits: int, trains: bool):
    """A shard's n-grams of a higher order that are still open."""

    def run(rows: pa.Table, answers: pa.Table) -> pa.Table:
        out: dict[str, list] = {k: [] for k in ASKED.names}
        if rows.num_rows and answers.num_rows:
            texts = Counted(rows["text"].to_pylist(), bits, answers, n - 1, trains)
            _messages(out, texts.open(n)[1], n, rows[SHARD][0].as_py(), bits, bucket_bits, trains)
        return table(ASKED, out)

    return run


def _answer(rows: pa.Table) -> pa.Table:
    """Adds up the counts of a bucket's n-grams and sends each shard those of its own (width: how many)."""
    order = rows["n"].to_numpy()
    out: dict[str, list] = {k: [] for k in ASKED.names}
    for n in np.unique(order).tolist():
        part = rows.filter(pa.array(order == n))
        grams = [expand(w, g.as_buffer()) for w, g in zip(part["width"].to_pylist(), part["grams"], strict=True)]
        counts = [large_counts(c.as_py(), len(g)) for c, g in zip(part["counts"], grams, strict=True)]
        flat, amount = np.concatenate(grams), np.concatenate(counts)
        by = np.argsort(flat)
        flat, amount = flat[by], amount[by]
        first = np.flatnonzero(np.append(True, flat[1:] != flat[:-1]))
        names, total = flat[first], np.add.reduceat(amount, first)
        for shard, own in zip(part[SHARD].to_pylist(), grams, strict=True):
            if shard >= 0:
                for k, v in zip(ASKED.names, (part["bucket"][0].as_py(), shard, n, False, len(own), b"", small_counts(total[np.searchsorted(names, own)])), strict=True):
                    out[k].append(v)
    return table(ASKED, out)


RESULT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("log_score", pa.float64())])


def own_counts(row: np.ndarray, h: np.ndarray) -> np.ndarray:
    """How often each n-gram occurs in its own row; rows ascend."""
    by = np.lexsort((h, row))
    first = np.flatnonzero(np.append(True, (np.diff(row[by]) != 0) | (np.diff(h[by]) != 0))) if len(h) else by
    out = np.empty(len(h), np.int64)
    size = np.diff(np.append(first, len(h)))
    out[by] = np.repeat(size, size)
    return out


def _score(order: int, bits: int, all_words: int, backoff: float, own: bool, held_out: bool):
    def run(rows: pa.Table, answers: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return RESULT.empty_table()
        texts = Counted(rows["text"].to_pylist(), bits, answers, order, own)
        count = texts.count
        place = np.arange(len(texts.words)) - np.repeat(texts.first, texts.size)
        others = max(all_words, 1)
        if held_out:
            row = np.repeat(np.arange(len(texts.size)), texts.size)
            for n in range(1, order + 1):
                at, h = texts.grams(n)
                count[n - 1][at] -= own_counts(row[at], h)
            others = np.repeat(np.maximum(all_words - texts.size, 1), texts.size)
        score = np.log(np.maximum(count[0], 1) / others)
        for n in range(2, order + 1):
            i = np.flatnonzero(place >= n - 1)
            c, context = count[n - 1][i - n + 1], count[n - 2][i - n + 1]
            score[i] = np.where(c > 0, np.log(np.maximum(c, 1) / np.maximum(context, 1)), score[i] + math.log(backoff))
        sums = np.array([score[a : a + s].sum() for a, s in zip(texts.first.tolist(), texts.size.tolist(), strict=True)], np.float64)
        return pa.table({"doc_id": rows["doc_id"].cast(pa.int64()), "n_words": pa.array(texts.size), "log_score": pa.array(sums)}, schema=RESULT)

    return run


def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays([pa.array([sum(len(x.split()) for x in map(lambda s: (s or "").encode(), b.column("text").to_pylist()))], pa.int64())], names=["n"])


def backoff_scores(docs: DataFrame, train: DataFrame | None = None, order: int = ORDER, backoff: float = BACKOFF, shard_bytes: int = SHARD_BYTES, held_out: bool = False) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_words, log_score; counts come from train(text), or from docs themselves.

    held_out: from docs without the row that is scored.
    """
    if held_out and train is not None:
        raise ValueError("rows of docs are held out of docs, not of train")
    docs = docs.select("doc_id", "text")
    corpus = docs if train is None else train.select(F.lit(None).cast("long").alias("doc_id"), "text")
    words = corpus.select("text").mapInArrow(_count_words, "n long").agg(F.sum("n").alias("n")).first()["n"] or 0
    size = text_bytes(docs) + (text_bytes(corpus) if train is not None else 0)
    # wide enough that less than one pair of n-grams is expected to share a hash, as far as 64 bits go
    bits = min(64, max(52, 2 * max(size, 1).bit_length() - 6))
    shard_bytes = max(shard_bytes, math.isqrt(MESSAGE * size) if size > 1 << 40 else 0)
    shards = max(1, -(-size // shard_bytes), min(LEAST_SHARDS, -(-size // (1 << 20))))
    bucket_bits = (shards - 1).bit_length()
    dealt = deal(docs, shards)
    by_shard = dealt.groupBy(SHARD)
    own = train is None
    other = None if own else corpus.withColumn(SHARD, F.pmod(F.xxhash64("text"), F.lit(shards)).cast("int")).groupBy(SHARD)
    answers = None
    for n in range(2, max(2, order) + 1):
        if n == 2:
            asked = by_shard.applyInArrow(_ask(range(1, min(2, order) + 1), bits, bucket_bits, own, True), ASKED_DDL)
            taught = range(1, min(2, order) + 1)
        else:
            asked = by_shard.cogroup(answers.groupBy(SHARD)).applyInArrow(_ask_on(n, bits, bucket_bits, own), ASKED_DDL)
            taught = range(n, n + 1)
        if not own:
            asked = asked.unionByName(other.applyInArrow(_ask(taught, bits, bucket_bits, True, False), ASKED_DDL))
        told = asked.groupBy("bucket").applyInArrow(_answer, ASKED_DDL)
        answers = told if answers is None else answers.unionByName(told)
    return by_shard.cogroup(answers.groupBy(SHARD)).applyInArrow(_score(order, bits, words, backoff, own, held_out), "doc_id long, n_words long, log_score double")


def relational_scores(docs: DataFrame, backoff: float = BACKOFF) -> DataFrame:
    """Held-out scores of order three by joins of DataFrames alone: doc_id, n_words, log_score as `backoff_scores` gives.

    Each row's distinct n-grams, with their places, meet a count table that is partitioned by the n-gram; what comes
    back is summed for each row. The keys are the words, so nothing collides. All n-grams of all rows are shuffled twice.
    """
    word = F.filter(F.split(F.coalesce("text", F.lit("")), r"[\x20\x09-\x0D]+"), lambda x: x != "")
    rows = settled(docs.select("doc_id", word.alias("w")).withColumn("row", F.monotonically_increasing_id()))
    size = F.size("w")
    starts = lambda n: F.when(size >= n, F.sequence(F.lit(1), size - (n - 1))).otherwise(F.array().cast("array<int>"))
    grams = lambda n: F.transform(starts(n), lambda i: F.struct(F.lit(n).alias("n"), i.alias("at"), F.array_join(F.slice("w", i, F.lit(n)), " ").alias("gram")))
    each = rows.select("row", F.inline(F.concat(*[grams(n) for n in range(1, ORDER + 1)])))
    own = each.groupBy("row", "n", "gram").agg(F.count("*").alias("own"), F.collect_list("at").alias("at"))
    counts = own.groupBy("n", "gram").agg(F.sum("own").alias("all"))
    back = own.join(counts, ["n", "gram"]).select("row", "n", F.explode("at").alias("at"), (F.col("all") - F.col("own")).alias("c"))
    held = back.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("n", "at", "c"))).alias("x"))
    words = rows.agg(F.sum(F.size("w"))).first()[0] or 0
    of = lambda n: F.transform(F.filter("x", lambda y: y["n"] == n), lambda y: y["c"])
    wide = rows.select("doc_id", "row", size.cast("long").alias("n_words")).join(held, "row", "left").select("doc_id", "n_words", of(1).alias("u"), of(2).alias("p"), of(3).alias("r"))
    at = lambda c, i: F.get(c, (i - 1).cast("int"))
    less = math.log(backoff)

    def score(i):
        seen3, seen2 = at("r", i - 2), at("p", i - 1)
        one = (F.least(i, F.lit(3)) - 1) * less + F.log(F.greatest(at("u", i), F.lit(1)) / F.greatest(F.lit(words) - F.col("n_words"), F.lit(1)))
        two = (F.least(i, F.lit(3)) - 2) * less + F.log(seen2 / at("u", i - 1))
        return F.when((i > 2) & (seen3 > 0), F.log(seen3 / at("p", i - 2))).when((i > 1) & (seen2 > 0), two).otherwise(one)

    places = F.when(F.col("n_words") > 0, F.sequence(F.lit(1), F.col("n_words").cast("int"))).otherwise(F.array().cast("array<int>"))
    return wide.select("doc_id", "n_words", F.aggregate(places, F.lit(0.0), lambda s, i: s + score(i)).alias("log_score"))


def _rounded(scores: DataFrame) -> DataFrame:
    return scores.select("doc_id", "n_words", F.round("log_score", 4).alias("log_score"))


def op8_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document by the counts of all others."""
    return _rounded(backoff_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"), held_out=True))


def op8_lm_scoring_relational(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(relational_scores(spark.read.parquet(f"{sf_dir}/documents.parquet")))


_SQL = r"""
    WITH d AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
    t AS (SELECT doc_id, len(w) AS m, unnest(w) AS c, unnest(range(1, len(w) + 1)) AS i FROM d),
    l AS (SELECT doc_id, m, i, c, lag(c, 1) OVER o AS b, lag(c, 2) OVER o AS a FROM t WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
    n AS (SELECT *, count(*) OVER (PARTITION BY c) - count(*) OVER (PARTITION BY doc_id, c) AS u, count(*) OVER (PARTITION BY b, c) - count(*) OVER (PARTITION BY doc_id, b, c) AS p,
      count(*) OVER (PARTITION BY a, b, c) - count(*) OVER (PARTITION BY doc_id, a, b, c) AS r FROM l),
    k AS (SELECT *, lag(u) OVER o AS ub, lag(p) OVER o AS pb FROM n WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
    s AS (SELECT doc_id, CASE WHEN i > 2 AND r > 0 THEN ln(r / pb) WHEN i > 1 AND p > 0 THEN (least(i, 3) - 2) * ln(0.4) + ln(p / ub)
          ELSE (least(i, 3) - 1) * ln(0.4) + ln(greatest(u, 1) / greatest((SELECT count(*) FROM t) - m, 1)) END AS x FROM k)
    SELECT d.doc_id, CAST(any_value(len(d.w)) AS BIGINT) AS n_words, round(coalesce(sum(x), 0), 4) AS log_score FROM d LEFT JOIN s ON d.doc_id = s.doc_id GROUP BY d.doc_id"""
QUERIES = {"op8_lm_scoring": op8_lm_scoring, "op8_lm_scoring_relational": op8_lm_scoring_relational}
SQL = {"op8_lm_scoring": _SQL, "op8_lm_scoring_relational": _SQL}
