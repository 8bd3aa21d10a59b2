"""When a pattern includes a rooted subtree, with stars and descendant steps.

For single-branch subtrees the answer depends only on two guide nodes, so it is computed once for the guide
(`align`, `covers`) and is independent of the log. Bushy subtrees in patterns with wildcards need the recursive
test (`includes`); in batches it runs over distinct pairs in an Arrow function.

Two readings: `printed` takes the definition literally, which lets a chain be frequent while its own beginning is
not; `witness` also accepts a subtree if some extension of it within the guide is accepted, the least relaxation
under which subtrees of included subtrees are included. Mining uses `witness`.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..guides import SLASHES, STAR, Guide


def label_le(a: str, b: str) -> bool:
    return a == b or b == SLASHES or (b == STAR and a != SLASHES)


def label_le_expr(a: Column, b: Column) -> Column:
    return (a == b) | (b == SLASHES) | ((b == STAR) & (a != SLASHES))


def includes_exact(sub: Column, pattern: Column) -> Column:
    """The same nodes are there."""
    return F.size(F.array_except(sub, pattern)) == 0


@lru_cache(maxsize=32)
def align(guide: Guide) -> frozenset[tuple[int, int, bool]]:
    """(a, q, swallowed): the path to a can be matched along the path to q, a lying on q.

    Both may step down; at a descendant step q, a may step alone (q swallows it), or q may (it stands for nothing).
    """
    seen: set[tuple[int, int, bool]] = set()
    todo = [(1, 1, False)] if label_le(guide.label(1), guide.label(1)) else []
    while todo:
        state = todo.pop()
        if state in seen:
            continue
        seen.add(state)
        a, q, _ = state
        todo += [(c, d, False) for c in guide.children[a] for d in guide.children[q] if label_le(guide.label(c), guide.label(d))]
        if guide.label(q) == SLASHES:
            todo += [(c, q, True) for c in guide.children[a]]
            todo += [(a, d, False) for d in guide.children[q] if label_le(guide.label(a), guide.label(d))]
    return frozenset(seen)


@lru_cache(maxsize=32)
def covers(guide: Guide, mode: str = "witness") -> dict[int, frozenset[int]]:
    """For each node q: the nodes a whose chain is included in a pattern with leaf q."""
    out: dict[int, set[int]] = {q: set() for q in range(1, guide.size + 1)}
    for a, q, swallowed in align(guide):
        if not (swallowed and guide.label(q) == SLASHES):
            out[q].add(a)
    if mode == "witness":
        out = {q: {x for a in own for x in guide.ancestors(a)} for q, own in out.items()}
    return {q: frozenset(own) for q, own in out.items()}


def align_df(spark: SparkSession, guide: Guide) -> DataFrame:
    return spark.createDataFrame(sorted((a, q, int(s)) for a, q, s in align(guide)), "a int, q int, swallowed int")


def covers_df(spark: SparkSession, guide: Guide, mode: str = "printed") -> DataFrame:
    return spark.createDataFrame(sorted((a, q) for q, own in covers(guide, mode).items() for a in own), "a int, q int")


def covered(nodes: Column, guide: Guide, mode: str = "witness") -> Column:
    """Of a pattern: every node whose chain it includes."""
    from .encoding import leaves

    if not guide.wild:
        identity = all(own == frozenset(guide.ancestors(q)) for q, own in covers(guide, "witness").items())
        if identity and mode == "witness":
            return nodes
    table = F.expr(guide.array_literal(f"array({', '.join(map(str, sorted(covers(guide, mode)[q]))) or 'CAST(NULL AS INT)'})" for q in range(1, guide.size + 1)))
    return F.array_sort(F.array_compact(F.array_distinct(F.flatten(F.transform(leaves(nodes, guide), lambda q: F.get(table, q - 1))))))


class Tester:
    """The recursive test on one guide, memoised on pairs of places."""

    __test__ = False  # its name is not that of a test

    def __init__(self, guide: Guide, mode: str = "witness"):
        if mode not in ("witness", "printed"):
            raise ValueError(mode)
        self.guide, self.mode = guide, mode
        self.steps = 0

    def __call__(self, sub: Iterable[int], pattern: Iterable[int]) -> bool:
        sub, pattern = frozenset(sub), frozenset(pattern)
        memo: dict[tuple[int, int], bool] = {}
        g = self.guide

        def below(node: int, tree: frozenset[int]) -> list[int]:
            return [c for c in g.children[node] if c in tree]

        ends: dict[tuple[int, int], bool] = {}

        def witness_leaf(p: int, q: int) -> bool:
            if (p, q) in ends:
                return ends[p, q]
            ends[p, q] = False
            if not label_le(g.label(p), g.label(q)):
                return False
            kids = below(q, pattern)
            got = not kids
            slashes = g.label(q) == SLASHES
            for d in kids:
                if got:
                    break
                got = (slashes and witness_leaf(p, d)) or any(witness_leaf(c, d) for c in g.children[p])
            if not got and slashes and kids:
                got = any(witness_leaf(c, q) for c in g.children[p])
            ends[p, q] = got
            return got

        def test(p: int, q: int) -> bool:
            key = p, q
            if key not in memo:
                self.steps += 1
                memo[key] = judge(p, q)
            return memo[key]

        def judge(p: int, q: int) -> bool:
            if not label_le(g.label(p), g.label(q)):
                return False
            ps, qs = below(p, sub), below(q, pattern)
            slashes = g.label(q) == SLASHES
            if not ps:
                if self.mode == "witness":
                    return witness_leaf(p, q)
                return not qs or (slashes and any(test(p, d) for d in qs))
            if not qs:
                return False
            if all(any(test(c, d) for d in qs) for c in ps):
                return True
            if slashes and (all(test(c, q) for c in ps) or any(test(p, d) for d in qs)):
                return True
            return False

        return test(1, 1)


def includes(pairs: DataFrame, guide: Guide, mode: str = "witness") -> DataFrame:
    """pairs(sub array<int>, pattern array<int>, ...) with `included`, by the recursive test, batch by batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        test, known = Tester(guide, mode), {}
        for b in batches:
            out = []
            for s, q in zip(b.column("sub").to_pylist(), b.column("pattern").to_pylist(), strict=True):
                key = tuple(s), tuple(q)
                if key not in known:
                    if len(known) > 1 << 18:
                        known.clear()
                    known[key] = test(s, q)
                out.append(known[key])
            yield b.append_column("included", pa.array(out, pa.bool_()))

    from pyspark.sql import types as T

    return pairs.mapInArrow(run, T.StructType([*pairs.schema, T.StructField("included", T.BooleanType())]))


def includes_each(subs: DataFrame, pool: DataFrame, guide: Guide) -> DataFrame:
    """(g, nodes) and a pool of the same that fits a task: p, q and whether p's tree is in q's, in both readings."""
    trees = [(r["g"], list(r["nodes"])) for r in pool.select("g", "nodes").collect()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tests = [Tester(guide, mode) for mode in ("printed", "witness")]
        ids = pa.array([g for g, _ in trees], pa.int64())
        for b in batches:
            for g, s in zip(b.column("g").to_pylist(), b.column("nodes").to_pylist(), strict=True):
                found = [pa.array([bool(test(s, q)) for _, q in trees], pa.bool_()) for test in tests]
                yield pa.RecordBatch.from_arrays([pa.array([g] * len(trees), pa.int64()), ids, *found], names=["p", "q", "printed", "witness"])

    return subs.select("g", "nodes").mapInArrow(run, "p bigint, q bigint, printed boolean, witness boolean")


def expand_descendants(patterns: DataFrame, guide: Guide, max_depth: int) -> DataFrame:
    """patterns(tid, path) -> the concrete label paths of the guide that each may stand for, at most max_depth long.

    For guides of recursive schemas: a step of any length is replaced by what the schema allows there.
    """
    from pyspark.sql import types as T

    concrete = [guide.path(i) for i in range(1, guide.size + 1) if len(guide.path(i)) <= max_depth and not {SLASHES, STAR} & set(guide.path(i))]

    def matches(path: tuple[str, ...], real: list[str]) -> bool:
        @lru_cache(maxsize=None)
        def go(i: int, j: int) -> bool:
            if i == len(path):
                return j == len(real)
            if path[i] == SLASHES:
                return go(i + 1, j) or (j < len(real) and go(i, j + 1))
            return j < len(real) and path[i] in (real[j], STAR) and go(i + 1, j + 1)

        return go(0, 0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple[str, ...], list[list[str]]] = {}
        for b in batches:
            tids, paths = [], []
            for tid, path in zip(b.column("tid").to_pylist(), b.column("path").to_pylist(), strict=True):
                key = tuple(path)
                if key not in known:
                    known[key] = [r for r in concrete if matches(key, r)] if SLASHES in key or STAR in key else [path]
                tids += [tid] * len(known[key])
                paths += known[key]
            yield pa.RecordBatch.from_arrays([pa.array(tids, pa.int64()), pa.array(paths, pa.list_(pa.string()))], names=["tid", "path"])

    schema = T.StructType([T.StructField("tid", T.LongType()), T.StructField("path", T.ArrayType(T.StringType()))])
    return patterns.select(F.col("tid").cast("long").alias("tid"), "path").mapInArrow(run, schema).distinct()
