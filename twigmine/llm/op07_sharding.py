"""Uniform shuffle into shards of exact size by a hypergeometric communication matrix. DataFrame functions only.

Rows lie in source parts by a hash of all their key columns; parts that a repeated row overfills are split by position.
How many rows each part sends to each shard is drawn at once, exactly as a uniform permutation would have it: the parts
form a binary tree, and each node's places are split between its halves by a multivariate hypergeometric draw (the driver
does this on one number a part, never on rows; totals may be of any size). Parts are at most MAX_CELLS / shards, so the
driver's work is bounded; beyond that parts grow. Each part permutes its rows by a seeded hash and cuts them at the drawn
counts; after the exchange each shard permutes again. Shards are permuted in sub-parts, so no task takes a whole shard.

Law `rows`: shard sizes differ by one at most, whatever the draw. Everything follows from the seed and the rows.
Equal texts have no part in this law: they may lie in different shards.

Defined cases: a null text has no bytes (size 1, checksum 0); null and repeated numbers are rows like others;
fully equal rows are interchangeable; fewer rows than shards leave shards empty; no rows give no rows; the
operator's columns replace columns of the same name.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .state import settled

SHARDS = 16
#: Rows of a source part or of a shard's sub-part, on average.
PART_ROWS = 100_000
#: Numbers in the matrix, which the driver draws.
MAX_CELLS = 1 << 20
#: Bytes of the matrix up to which it is broadcast.
BROADCAST_BYTES = 16 << 20
#: A part of so many times the usual rows is split by position.
CROWDED = 8


def _log_error(n: np.ndarray) -> np.ndarray:
    """log n! less Stirling's formula."""
    exact = np.array([0.0] + [math.lgamma(k + 1) - (k + 0.5) * math.log(k) + k - 0.5 * math.log(2 * math.pi) for k in range(1, 16)])
    m = np.maximum(n, 16).astype(np.float64)
    series = (1 / 12 - (1 / 360 - (1 / 1260 - 1 / 1680 / m**2) / m**2) / m**2) / m
    return np.where(n < 16, exact[np.clip(n, 0, 15)], series)


def _deviance(x: np.ndarray, mean: np.ndarray) -> np.ndarray:
    """x log(x / mean) + mean - x, without cancellation near the mean."""
    v = (x - mean) / (x + mean)
    near = np.abs(v) < 0.1
    total, term = (x - mean) * v, 2 * x * np.where(near, v, 0.0)
    for j in range(1, 12):
        term = term * np.where(near, v, 0.0) ** 2
        total = total + term / (2 * j + 1)
    with np.errstate(divide="ignore", invalid="ignore"):
        far = np.where(x > 0, x * np.log(np.maximum(x, 1) / mean), 0.0) + mean - x
    return np.where(near, total, far)


def _log_binomial(x: np.ndarray, n: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Log of the binomial probability by saddle points, so that its differences keep their digits for any n."""
    inner = (x > 0) & (x < n)
    a, b, size = np.where(inner, x, 1), np.where(inner, n - x, 1), np.where(inner, n, 2)
    bulk = _log_error(size) - _log_error(a) - _log_error(b) - _deviance(a, size * p) - _deviance(b, size * (1 - p)) + 0.5 * np.log(size / (2 * math.pi * a.astype(np.float64) * b))
    return np.where(inner, bulk, np.where(x == 0, n * np.log1p(-p), n * np.log(p)))


def hypergeometric(rng: np.random.Generator, good: np.ndarray, bad: np.ndarray, drawn: np.ndarray) -> np.ndarray:
    """Good ones among `drawn` of good + bad, for each element, whatever the totals.

    Two binomial numbers of the same rate that add up to `drawn` are hypergeometric: the smaller group's is drawn and
    kept with a chance in proportion to that of the other, at least about 0.7 of the time.
    """
    total, few, many = good + bad, np.minimum(good, bad), np.maximum(good, bad)
    out = np.where(drawn == total, few, 0)
    todo = np.flatnonzero((drawn > 0) & (drawn < total) & (few > 0))
    while len(todo):
        n, m, k = few[todo], many[todo], drawn[todo]
        p = k / total[todo]
        x = rng.binomial(n, p)
        y = k - x
        fits = (y >= 0) & (y <= m)
        top = np.clip(np.floor((m + 1) * p).astype(np.int64), 0, m)
        chance = _log_binomial(np.clip(y, 0, m), m, p) - _log_binomial(top, m, p)
        kept = fits & (np.log(rng.random(len(todo))) <= chance)
        out[todo[kept]] = x[kept]
        todo = todo[~kept]
    return np.where(good <= bad, out, drawn - out)


def draw_matrix(rows: list[int], shards: int, seed: int) -> np.ndarray:
    """Rows that each part sends to each shard; its sums are the part's rows and the shards' exact sizes."""
    total = sum(rows)
    rng = np.random.Generator(np.random.PCG64(seed))
    levels = [np.array(rows, np.int64)]
    while len(levels[-1]) > 1:
        low = levels[-1]
        low = np.append(low, 0) if len(low) % 2 else low
        levels[-1] = low
        levels.append(low[::2] + low[1::2])
    out = np.array([[total // shards + (j < total % shards) for j in range(shards)]], np.int64)
    for low in reversed(levels[:-1]):
        out = out[: len(low) // 2]
        want, rest = low[::2].copy(), out.sum(axis=1)
        left = np.zeros_like(out)
        for j in range(shards):
            rest = rest - out[:, j]
            left[:, j] = hypergeometric(rng, out[:, j], rest, want)
            want = want - left[:, j]
        both = np.empty((len(low), shards), np.int64)
        both[::2], both[1::2] = left, out - left
        out = both
    return out[: len(rows)]


def _held(placed: DataFrame) -> dict[int, int]:
    """Rows of each part."""
    return {r["__part"]: r["n"] for r in placed.groupBy("__part").agg(F.count("*").alias("n")).collect()}


def uniform_shards(df: DataFrame, key: list[str], shards: int = SHARDS, seed: int = 7, part_rows: int = PART_ROWS) -> DataFrame:
    """df with `shard` and `slot` (gapless from 0 in each shard).

    key: columns that tell rows apart.
    """
    spark = df.sparkSession
    key = [F.col(k) for k in key]
    n = df.count()
    parts = max(1, min(-(-n // part_rows), MAX_CELLS // shards))
    part = F.pmod(F.xxhash64(F.lit(seed), *key), F.lit(parts)).cast("int")
    placed = df.drop("shard", "slot").withColumn("__part", part)
    held = _held(placed)
    often = max(part_rows, n // parts)
    crowded = {p: -(-m // often) for p, m in held.items() if m > CROWDED * often}
    if crowded:
        # only a row that repeats fills a part so; its copies are alike, so their position may deal them
        first, names = parts, sorted(crowded)
        start = dict(zip(names, (first + np.cumsum([0, *[crowded[p] for p in names]])[:-1]).tolist(), strict=True))
        pick = lambda of: F.try_element_at(F.create_map(*[F.lit(v) for p in names for v in (p, of[p])]), F.col("__part"))
        spread = (pick(start) + F.pmod(F.xxhash64(F.monotonically_increasing_id()), pick(crowded))).cast("int")
        placed = settled(placed.withColumn("__part", F.coalesce(spread, F.col("__part"))))
        parts, held = parts + sum(crowded.values()), _held(placed)
    cuts = np.cumsum(draw_matrix([held.get(p, 0) for p in range(parts)], shards, seed), axis=1)
    bounds = spark.createDataFrame([(p, c) for p, c in enumerate(cuts.tolist()) if held.get(p)], "__part int, __cuts array<bigint>")
    bounds = F.broadcast(bounds) if parts * shards * 8 <= BROADCAST_BYTES else bounds
    local = W.partitionBy("__part").orderBy(F.xxhash64(F.lit(seed + 1), *key), *key)
    dealt = (
        placed.withColumn("__rank", F.row_number().over(local) - 1)
        .join(bounds, "__part")
        .withColumn("shard", F.size(F.filter("__cuts", lambda c: c <= F.col("__rank"))))
        .withColumn("__mix", F.xxhash64(F.lit(seed + 2), *key, "__part", "__rank"))
        .drop("__part", "__rank", "__cuts")
    )
    # the high bits of a hash name the sub-part: sub-parts in order, each in order of hash, are the permutation
    bits = max(0, (max(1, -(-n // (shards * part_rows))) - 1).bit_length())
    sub = F.shiftrightunsigned("__mix", 64 - bits).cast("int") if bits else F.lit(0)
    dealt = settled(dealt.withColumn("__sub", sub))
    before = W.partitionBy("shard").orderBy("__sub").rowsBetween(W.unboundedPreceding, -1)
    sizes = dealt.groupBy("shard", "__sub").agg(F.count("*").alias("__n")).withColumn("__from", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    again = W.partitionBy("shard", "__sub").orderBy("__mix", *key)
    return dealt.withColumn("__at", F.row_number().over(again) - 1).join(sizes, ["shard", "__sub"]).withColumn("slot", (F.col("__from") + F.col("__at")).cast("long")).drop("__sub", "__at", "__from", "__mix")


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    rows = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    return uniform_shards(rows, ["doc_id", "size", "text_crc32"]).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


QUERIES = {"op7_sharding": op7_sharding}
SQL: dict[str, str] = {}
