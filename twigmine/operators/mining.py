"""Frequent rooted subtrees of a log of patterns: the miners, the baselines they are compared with, and post-processing.

All miners return the same set on the same semantics; they differ in how many containment tests they make and how
support is counted. `chain_test` tests single-branch candidates only and intersects lists for the rest;
`every_candidate`, the baseline, tests every candidate against every pattern; `exhaustive` lists all subtrees of all
patterns; `covered` makes one pass for all chains, trims patterns to frequent nodes and collapses them before it
counts; `by_class` mines each class of a common three-node prefix in a task of its own; `sampled` and `partitioned` find candidates on a
part of the log and recount them on all of it.

Support semantics (`path` by default): a pattern supports a subtree if it includes each of its leaf chains, which is
what intersecting lists yields; `tree` asks that it includes the subtree as a whole (they differ only with wildcards);
`exact` that its nodes are there. freq is a count of transactions, the threshold is ceil(sigma * N) in decimals.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import ROUND_CEILING, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.encoding import drop_each_leaf
from ..functions.inclusion import covered, includes
from ..guides import Guide
from ..sources.logs import dictionary
from ..state import settled, small
from . import support as S
from .candidates import candidates, level_one, tail_append

FREQUENT = "k int, nodes array<int>, freq bigint"


def min_count(sigma: str | float, n: int) -> int:
    return max(1, int((Decimal(str(sigma)) * n).to_integral_value(ROUND_CEILING)))


@dataclass
class Run:
    """frequent: (k, nodes, freq, support). levels: counters, a row for each level and kind of candidate."""

    frequent: DataFrame
    n: int
    least: int
    distinct: int
    levels: list[tuple] = field(default_factory=list)

    LEVELS = "k int, kind string, generated bigint, frequent bigint, logical_tests bigint, physical_tests bigint"

    def counters(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.levels, self.LEVELS)


def prepared(log: DataFrame, guide: Guide, semantics: str = "path") -> tuple[DataFrame, int, int]:
    """(pid, nodes, covered, weight), transactions, distinct patterns."""
    d = dictionary(log.select("nodes", *(c for c in ("weight",) if c in log.columns)))
    own = F.col("nodes") if semantics == "exact" else covered(F.col("nodes"), guide)
    d = d.withColumn("covered", own)
    n, u = d.agg(F.sum("weight"), F.count("*")).first()
    return d, n or 0, u


def _finish(spark: SparkSession, levels: list[DataFrame], n: int) -> DataFrame:
    out = spark.createDataFrame([], FREQUENT)
    for df in levels:
        out = out.unionByName(df)
    return out.withColumn("support", F.round(F.col("freq") / max(n, 1), 6))


def mine_chain_test(log: DataFrame, guide: Guide, sigma: str | float, semantics: str = "path", prune: str = "one", scan: str = "log", support: str = "tidlist", max_edges: int | None = None) -> Run:
    """Level-wise, with containment tests for single-branch candidates alone.

    scan: `log` tests a chain against every pattern, `parent` only against those that hold its generator. support:
    how joins and bushy deepenings are counted, `tidlist`, `bitmap` or `recount`.
    """
    if prune == "none" and support != "recount":
        raise ValueError("lists and bitmaps need another frequent part of each candidate: prune has to be 'one' or 'all'")
    spark = log.sparkSession
    d, n, u = prepared(log, guide, semantics)
    d = settled(d)
    least = min_count(sigma, n)
    run = Run(None, n, least, u)
    levels, k = [], 1
    cands = level_one(spark, guide).select("nodes", F.lit("chain").alias("kind"), F.lit(None).cast("array<int>").alias("left"), F.lit(None).cast("array<int>").alias("right"))
    lists = bits = planes = None
    if support == "bitmap":
        planes = settled(S.weight_planes(d))
    while max_edges is None or k <= max_edges:
        cands = settled(cands)
        chains, others = cands.filter("kind = 'chain'"), cands.filter("kind <> 'chain'")
        tested = S.first_lists(chains, d)
        if scan == "parent" and lists is not None:
            parents = lists.withColumnRenamed("nodes", "left").select("left", "pid")
            tested = tested.join(chains.select("nodes", "left"), "nodes").join(parents, ["left", "pid"], "left_semi").select("nodes", "pid", "weight")
        if support == "tidlist":
            new = settled(tested if lists is None else tested.unionByName(S.by_tidlist(others, lists)))
            freq = new.groupBy("nodes").agg(F.sum("weight").alias("freq"))
        elif support == "bitmap":
            new = S.to_bitmaps(tested)
            new = settled(new if bits is None else new.unionByName(S.by_bitmap(others, bits)))
            freq = S.bitmap_counts(new, planes)
        elif support == "recount":
            new, freq = None, S.by_recount(cands, d)
        else:
            raise ValueError(support)
        counted = settled(cands.select("nodes", "kind").join(freq, "nodes", "left").withColumn("ok", F.coalesce(F.col("freq") >= least, F.lit(False))))
        kinds = counted.groupBy("kind").agg(F.count("*").alias("n"), F.sum(F.col("ok").cast("long")).alias("f")).collect()  # three at most
        for r in kinds:
            tests = r["n"] if r["kind"] == "chain" else 0
            run.levels.append((k, r["kind"], r["n"], r["f"], tests * n, tests * u))
        if not sum(r["f"] for r in kinds):
            break
        good = counted.filter("ok").select("nodes", "freq")
        levels.append(good.select(F.lit(k).alias("k"), "nodes", "freq"))
        if support == "tidlist":
            lists = new.join(good.select("nodes"), "nodes", "left_semi")
        elif support == "bitmap":
            bits = new.join(good.select("nodes"), "nodes", "left_semi")
        cands = candidates(good, guide, prune)
        k += 1
    run.frequent = _finish(spark, levels, n)
    if semantics == "tree":
        run.frequent = verify_tree(run.frequent, d, guide, least, n)
    return run


def mine_covered(log: DataFrame, guide: Guide, sigma: str | float, max_edges: int | None = None, semantics: str = "path") -> Run:
    """All chains in one pass, then levels over trimmed and collapsed patterns."""
    spark = log.sparkSession
    d, n, u = prepared(log, guide, semantics)
    least = min_count(sigma, n)
    chain = settled(d.select("weight", F.explode("covered").alias("node")).filter("node <> 1").groupBy("node").agg(F.sum("weight").alias("freq")).filter(F.col("freq") >= least))
    often = [1, *(r["node"] for r in chain.select("node").collect())]  # guide-sized
    d = settled(d.select(F.array_intersect("covered", F.expr(f"array({', '.join(map(str, sorted(often)))})")).alias("covered"), "weight").groupBy("covered").agg(F.sum("weight").alias("weight")))
    run = Run(None, n, least, u)
    levels, k = [], 1
    cands = level_one(spark, guide)
    while max_edges is None or k <= max_edges:
        good = settled(S.by_recount(cands, d).filter(F.col("freq") >= least))
        if good.isEmpty():
            break
        levels.append(good.select(F.lit(k).alias("k"), "nodes", "freq"))
        cands = candidates(good, guide, "one")
        k += 1
    run.frequent = _finish(spark, levels, n)
    return run


def mine_every_candidate(log: DataFrame, guide: Guide, sigma: str | float, semantics: str = "path", prune: str = "all", max_edges: int | None = None) -> Run:
    """The baseline: guide-driven levels, every candidate tested against every distinct pattern.

    A level's candidates are broadcast if they are counted to be few; what is tested is left as it is, since that is
    the comparison.
    """
    spark = log.sparkSession
    d, n, u = prepared(log, guide, semantics)
    d = settled(d)
    least = min_count(sigma, n)
    run = Run(None, n, least, u)
    levels, k = [], 1
    cands = level_one(spark, guide)
    while max_edges is None or k <= max_edges:
        cands = settled(cands)
        made = cands.count()
        if not made:
            break
        if semantics == "tree" and guide.wild:
            pairs = small(cands.select(F.col("nodes").alias("sub"))).crossJoin(d.select(F.col("nodes").alias("pattern"), "weight"))
            hits = includes(pairs, guide).filter("included").select(F.col("sub").alias("nodes"), "weight")
        else:
            pairs = d.select("covered", "weight").crossJoin(small(cands.select("nodes")))
            hits = pairs.filter(F.size(F.array_except("nodes", "covered")) == 0).select("nodes", "weight")
        good = settled(hits.groupBy("nodes").agg(F.sum("weight").alias("freq")).filter(F.col("freq") >= least))
        kept = good.count()
        run.levels.append((k, "any", made, kept, made * n, made * u))
        if not kept:
            break
        levels.append(good.select(F.lit(k).alias("k"), "nodes", "freq"))
        cands = tail_append(good, guide)
        if prune == "all" and k > 0:
            from .candidates import all_parts_frequent

            cands = all_parts_frequent(cands, good, guide)
        cands = cands.select("nodes")
        k += 1
    run.frequent = _finish(spark, levels, n)
    return run


def mine_exhaustive(log: DataFrame, guide: Guide, sigma: str | float, max_edges: int | None = None, semantics: str = "path") -> Run:
    """Every subtree of every distinct pattern, listed and counted: only for small guides or patterns."""
    spark = log.sparkSession
    d, n, u = prepared(log, guide, semantics)
    least = min_count(sigma, n)
    edges = F.broadcast(spark.createDataFrame([(i, guide.parent(i)) for i in range(2, guide.size + 1)], "node int, parent int"))
    rows = settled(d.select(F.expr("array(1)").alias("nodes"), "covered", "weight"))
    run = Run(None, n, least, u)
    levels, k = [], 1
    while max_edges is None or k <= max_edges:
        rows = settled(rows.join(edges, F.expr("node > element_at(nodes, -1) AND array_contains(nodes, parent) AND array_contains(covered, node)")).select(F.array_append("nodes", F.col("node")).alias("nodes"), "covered", "weight"))
        if rows.isEmpty():
            break
        levels.append(settled(rows.groupBy("nodes").agg(F.sum("weight").alias("freq")).filter(F.col("freq") >= least)).select(F.lit(k).alias("k"), "nodes", "freq"))
        k += 1
    run.frequent = _finish(spark, levels, n)
    return run


#: Distinct patterns that one class's task takes; beyond, levels are recounted instead, which gathers nothing.
CLASS_ROWS = 4_000_000


def mine_by_class(log: DataFrame, guide: Guide, sigma: str | float, max_edges: int | None = None, semantics: str = "path", tests: str = "chain", class_rows: int | None = None) -> Run:
    """Each class of subtrees with the same first three nodes in one task: depth-first, over vertical bit vectors.

    One pass counts all chains. Patterns are trimmed to frequent nodes, go to a class's task trimmed to its nodes, and
    collapse there and before, so a task holds distinct rows only; if one would hold more than class_rows (CLASS_ROWS),
    the levels are recounted instead. tests: `chain` tests chains alone and intersects the rest; `every` is the baseline
    in the same frame, which tests every candidate anew, chain by chain.

    Run.levels has one row: candidates made, frequent ones, and containment tests, counted where they are made.
    """
    if tests not in ("chain", "every"):
        raise ValueError(tests)
    spark = log.sparkSession
    d, n, u = prepared(log, guide, semantics)
    least = min_count(sigma, n)
    most = max_edges or guide.size
    chain = d.select("weight", F.explode("covered").alias("node")).groupBy("node").agg(F.sum("weight").alias("freq"))
    often = {r["node"]: r["freq"] for r in chain.collect() if r["freq"] >= least}  # guide-sized
    seeds = [c for c in guide.children[1] if c in often]
    ints = lambda xs: F.expr(f"array({', '.join(f'{x}' for x in xs)})").cast("array<int>")
    trimmed = d.select(F.array_intersect("covered", ints(sorted(often))).alias("covered"), "weight").groupBy("covered").agg(F.sum("weight").alias("weight"))
    seeded = trimmed.select("covered", "weight", F.explode(F.array_intersect("covered", ints(seeds))).alias("seed"))
    parent = lambda x: F.element_at(ints([0 if i == 1 else guide.parent(i) for i in range(1, guide.size + 1)]), x)
    seconds = F.filter("covered", lambda x: (x > F.col("seed")) & parent(x).isin(1, F.col("seed")))
    parts = seeded.select("seed", F.explode(seconds).alias("second"), "covered", "weight")
    parts = parts.select("seed", "second", F.filter("covered", lambda x: x >= F.col("second")).alias("nodes"), "weight").groupBy("seed", "second", "nodes").agg(F.sum("weight").alias("weight"))
    parts = settled(parts)
    widest = parts.groupBy("seed", "second").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if widest > (class_rows or CLASS_ROWS):
        return mine_covered(log, guide, sigma, max_edges, semantics)
    parents, children, size = guide.parents, guide.children, guide.size

    def mine(rows: pa.Table) -> pa.Table:
        seed, second = rows["seed"][0].as_py(), rows["second"][0].as_py()
        weight = rows["weight"].to_numpy()
        lists = rows["nodes"].combine_chunks()
        owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
        flat = lists.flatten().to_numpy()
        has: dict[int, np.ndarray] = {}
        for node in np.unique(flat).tolist():
            v = np.zeros(len(lists), bool)
            v[owner[flat == node]] = True
            has[node] = v
        none = np.zeros(len(lists), bool)
        found: list[tuple[list[int], int, int, int]] = []

        def support(nodes: list[int], vector: np.ndarray) -> np.ndarray:
            if tests == "chain":
                return vector & has.get(nodes[-1], none)
            out = ~none
            for x in nodes[2:]:  # every node's chain again: all rows hold the first two
                out = out & has.get(x, none)
            return out

        def grow(nodes: list[int], vector: np.ndarray) -> None:
            inside = set(nodes)
            more = [x for x in range(nodes[-1] + 1, size + 1) if parents[x - 1] in inside] if len(nodes) - 1 < most else []
            alone = all(parents[x - 1] == y for x, y in zip(nodes[1:], nodes[:-1], strict=True))
            tested = sum(parents[x - 1] == nodes[-1] for x in more) if alone else 0
            found.append((nodes, int(weight[vector].sum()), len(more), len(more) if tests == "every" else tested))
            for x in more:
                both = support([*nodes, x], vector)
                if weight[both].sum() >= least:
                    grow([*nodes, x], both)

        if most > 1 and weight[has[second]].sum() >= least:
            grow([1, seed, second], has[second])
        return pa.table({"k": pa.array([len(x) - 1 for x, *_ in found], pa.int32()), "nodes": pa.array([x for x, *_ in found], pa.list_(pa.int32())), "freq": pa.array([x[1] for x in found], pa.int64()), "made": pa.array([x[2] for x in found], pa.int64()), "tested": pa.array([x[3] for x in found], pa.int64())})

    # the root and its frequent children, from the pass over all chains
    later = {c: [x for x in range(c + 1, size + 1) if parents[x - 1] in (1, c)] if most > 1 else [] for c in seeds}
    first = [(1, [1, c], int(often[c]), len(later[c]), len(later[c]) if tests == "every" else len(children[c]) if most > 1 else 0) for c in seeds]
    ddl = f"{FREQUENT}, made bigint, tested bigint"
    mined = settled(spark.createDataFrame(first, ddl).unionByName(parts.groupBy("seed", "second").applyInArrow(mine, ddl)))
    made, kept, tested = mined.agg(F.sum("made"), F.count("*"), F.sum("tested")).first()
    top = len(children[1])
    run = Run(mined.select("k", "nodes", "freq", F.round(F.col("freq") / max(n, 1), 6).alias("support")), n, least, u)
    run.levels.append((0, "any", top + (made or 0), kept, (top + (tested or 0)) * n, (top + (tested or 0)) * u))
    return run


def _recounted(found: DataFrame, log: DataFrame, guide: Guide, sigma: str | float) -> Run:
    d, n, u = prepared(log, guide)
    least = min_count(sigma, n)
    freq = S.by_recount(found.select("nodes").distinct(), settled(d)).filter(F.col("freq") >= least)
    return Run(settled(freq.select((F.size("nodes") - 1).alias("k"), "nodes", "freq", F.round(F.col("freq") / max(n, 1), 6).alias("support"))), n, least, u)


def mine_sampled(log: DataFrame, guide: Guide, sigma: float, percent: int = 25, slack: float = 0.8, key: str = "tid", max_edges: int | None = None) -> Run:
    """Candidates from a hash sample at a lowered threshold, counted exactly on the whole log; may miss some near it."""
    part = log.filter(F.pmod(F.xxhash64(key), F.lit(100)) < percent)
    return _recounted(mine_by_class(part, guide, Decimal(str(sigma)) * Decimal(str(slack)), max_edges).frequent, log, guide, sigma)


def mine_partitioned(log: DataFrame, guide: Guide, sigma: str | float, parts: int = 4, key: str = "tid", max_edges: int | None = None) -> Run:
    """Each part mined at the same threshold, the union counted once on the whole: what is frequent overall is frequent somewhere."""
    found = None
    for p in range(parts):
        own = mine_by_class(log.filter(F.pmod(F.xxhash64(key), F.lit(parts)) == p), guide, sigma, max_edges).frequent.select("nodes")
        found = own if found is None else found.unionByName(own)
    return _recounted(found, log, guide, sigma)


def verify_tree(frequent: DataFrame, d: DataFrame, guide: Guide, least: int, n: int) -> DataFrame:
    """Frequent subtrees with whole-subtree supports: bushy ones are tested again on patterns with wildcards."""
    pairs = small(frequent.select("k", F.col("nodes").alias("sub"))).crossJoin(d.select(F.col("nodes").alias("pattern"), "covered", "weight"))
    pairs = pairs.filter(F.size(F.array_except("sub", "covered")) == 0).drop("covered")
    hits = includes(pairs, guide).filter("included")
    freq = hits.groupBy("k", F.col("sub").alias("nodes")).agg(F.sum("weight").alias("freq")).filter(F.col("freq") >= least)
    return freq.withColumn("support", F.round(F.col("freq") / max(n, 1), 6))


def maximal(frequent: DataFrame, guide: Guide) -> DataFrame:
    """Frequent subtrees that are part of no larger frequent one."""
    parts = frequent.select(F.explode(drop_each_leaf(F.col("nodes"), guide)).alias("nodes")).distinct()
    return frequent.join(parts, "nodes", "left_anti")


def closed(frequent: DataFrame, guide: Guide) -> DataFrame:
    """Frequent subtrees that are part of no larger one of the same frequency."""
    parts = frequent.select(F.explode(drop_each_leaf(F.col("nodes"), guide)).alias("nodes"), "freq").distinct()
    return frequent.join(parts, ["nodes", "freq"], "left_anti")


def top_frequent(frequent: DataFrame, top: int) -> DataFrame:
    """The most frequent of each size, ties by nodes."""
    order = W.partitionBy("k").orderBy(F.desc("freq"), "nodes")
    return frequent.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= top)


ALGORITHMS = {
    "chain_test": mine_chain_test,
    "covered": mine_covered,
    "every_candidate": mine_every_candidate,
    "exhaustive": mine_exhaustive,
    "by_class": mine_by_class,
    "sampled": mine_sampled,
    "partitioned": mine_partitioned,
}

