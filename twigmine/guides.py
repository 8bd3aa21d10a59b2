"""Guide trees: every label path that patterns may use, nodes numbered in pre-order.

A guide is schema-sized (at most MAX_NODES nodes), so it lives on the driver and travels as a literal or a broadcast.
A rooted subtree is a sorted array of node numbers that holds the parent of each of its nodes.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MAX_NODES = 10_000
SLASHES, STAR = "//", "*"

SCHEMA = "node int, parent int, label string, depth int, last int, path array<string>, is_leaf boolean"


@dataclass(frozen=True)
class Guide:
    parents: tuple[int, ...]
    labels: tuple[str, ...]

    def __post_init__(self):
        if len(self.parents) > MAX_NODES:
            raise ValueError(f"a guide of over {MAX_NODES} nodes")
        if self.parents[:1] != (0,) or any(not 0 < p <= i for i, p in enumerate(self.parents[1:], 1)):
            raise ValueError("nodes are numbered from 1 in pre-order, the root's parent is 0")

    @classmethod
    def of(cls, rows: Iterable[tuple[int, int, str]]) -> Guide:
        rows = sorted(rows)
        return cls(tuple(p or 0 for _, p, _ in rows), tuple(x for _, _, x in rows))

    @classmethod
    def from_paths(cls, paths: Iterable[tuple[str, ...]]) -> Guide:
        """All prefixes of label paths, in array order, which is a pre-order."""
        every = sorted({p[:i] for p in paths for i in range(1, len(p) + 1)})
        at = {p: i for i, p in enumerate(every, 1)}
        return cls(tuple(at.get(p[:-1], 0) for p in every), tuple(p[-1] for p in every))

    @property
    def size(self) -> int:
        return len(self.parents)

    @cached_property
    def children(self) -> dict[int, list[int]]:
        out: dict[int, list[int]] = {i: [] for i in range(self.size + 1)}
        for i, p in enumerate(self.parents, 1):
            out[p].append(i)
        return out

    @cached_property
    def depth(self) -> list[int]:
        """From 1 at the root; entry 0 is unused."""
        out = [0]
        for p in self.parents:
            out.append(out[p] + 1)
        return out

    @cached_property
    def last(self) -> list[int]:
        """The largest node under each."""
        out = list(range(self.size + 1))
        for i in range(self.size, 1, -1):
            out[self.parents[i - 1]] = max(out[self.parents[i - 1]], out[i])
        return out

    def label(self, node: int) -> str:
        return self.labels[node - 1]

    def parent(self, node: int) -> int:
        return self.parents[node - 1]

    def ancestors(self, node: int) -> list[int]:
        """The node and all above it, from the root down."""
        out = []
        while node:
            out.append(node)
            node = self.parent(node)
        return out[::-1]

    def path(self, node: int) -> list[str]:
        return [self.label(i) for i in self.ancestors(node)]

    @cached_property
    def wild(self) -> bool:
        return any(x in (SLASHES, STAR) for x in self.labels)

    def rows(self) -> list[tuple]:
        return [(i, self.parent(i) or None, self.label(i), self.depth[i], self.last[i], self.path(i), not self.children[i]) for i in range(1, self.size + 1)]

    def df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows(), SCHEMA)

    def count_subtrees(self, max_nodes: int | None = None) -> int:
        """Rooted subtrees, the root alone included; exact for any size."""
        if max_nodes is None:
            ways = [0] * (self.size + 1)
            for i in range(self.size, 0, -1):
                ways[i] = 1
                for c in self.children[i]:
                    ways[i] *= 1 + ways[c]
            return ways[1]
        return sum(self._by_size(max_nodes)[1])

    def _by_size(self, most: int) -> list[list[int]]:
        """Number of subtrees rooted at each node, by number of nodes."""
        poly: list[list[int]] = [[0] * (most + 1) for _ in range(self.size + 1)]
        for i in range(self.size, 0, -1):
            own = [0, 1] + [0] * (most - 1)
            for c in self.children[i]:
                with_c = [1, *poly[c][1:]]
                own = [sum(own[j] * with_c[s - j] for j in range(s + 1)) for s in range(most + 1)]
            poly[i] = own
        return poly

    def unrank(self, rank: int) -> list[int]:
        """The rooted subtree of a rank below count_subtrees(), without listing others.

        Children are digits of a mixed radix: 0 leaves a child out, others choose below it.
        """
        ways = [0] * (self.size + 1)
        for i in range(self.size, 0, -1):
            ways[i] = 1
            for c in self.children[i]:
                ways[i] *= 1 + ways[c]
        if not 0 <= rank < ways[1]:
            raise ValueError("no such rank")
        out, todo = [], [(1, rank)]
        while todo:
            node, r = todo.pop()
            out.append(node)
            for c in self.children[node]:
                r, digit = divmod(r, 1 + ways[c])
                if digit:
                    todo.append((c, digit - 1))
        return sorted(out)

    def values_sql(self) -> str:
        return ", ".join(f"({i}, {self.parent(i)}, '{self.label(i)}')" for i in range(1, self.size + 1))

    def array_literal(self, of: Iterable) -> str:
        """A SQL array with one entry a node, to be used by element_at."""
        return f"array({', '.join(str(x) for x in of)})"


def _levels(widths: list[int], label) -> Guide:
    """Node j of a level hangs under node j mod (width above); ids follow label paths."""
    paths = [[("root",)]]
    for level, width in enumerate(widths[1:], 2):
        above = paths[-1]
        paths.append([(*above[j % len(above)], label(level, j, len(above))) for j in range(width)])
    out = Guide.from_paths(p for row in paths for p in row)
    if out.size != sum(widths):
        raise ValueError("labels of siblings clash")
    return out


#: The worked example's guide (its shape is fixed; labels are ours).
G8 = Guide((0, 1, 1, 3, 3, 1, 6, 1), ("r", "a", "b", "c", "d", "e", "f", "g"))
#: An order, its customer, lines and their parts and suppliers: 11 nodes, 5 levels, fanout 4.
G11 = Guide((0, 1, 2, 1, 4, 5, 4, 7, 8, 1, 1), ("order", "customer", "segment", "line", "part", "brand", "supplier", "nation", "region", "priority", "status"))
#: 67 nodes, 6 levels, fanout 9, no descendant steps.
G67 = _levels([1, 9, 18, 20, 13, 6], lambda level, j, above: f"e{j}" if level == 2 else f"e{(5 * j + j // above) % 11}")
#: Where the largest guide has descendant steps, by level and place (fixed values).
_DESCENDANT = {(2, 3), (3, 0), (3, 1), (3, 5), (3, 9), (4, 2), (4, 4), (4, 6), (4, 8), (5, 3), (5, 10), (5, 11), (5, 12)}
#: 98 nodes, 8 levels, fanout 12, 13 descendant steps.
G98 = _levels([1, 12, 20, 22, 18, 13, 8, 4], lambda level, j, above: SLASHES if (level, j) in _DESCENDANT else f"e{j}" if level == 2 else f"e{(5 * j + j // above) % 11}")


def guide_from_paths(paths: DataFrame) -> DataFrame:
    """paths(path array<string>) of any size -> the guide's node, parent, label, path.

    Distinct prefixes are combined map-side; only they, schema-sized, are numbered in one place.
    """
    from pyspark.sql import Window as W

    prefixes = paths.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda i: F.slice("path", F.lit(1), i))).alias("path")).distinct()
    numbered = prefixes.withColumn("node", F.row_number().over(W.orderBy("path")))
    up = numbered.select(F.col("path").alias("above"), F.col("node").alias("parent"))
    return (
        numbered.withColumn("above", F.slice("path", F.lit(1), F.greatest(F.size("path") - 1, F.lit(0))))
        .join(F.broadcast(up), "above", "left")
        .select("node", "parent", F.element_at("path", -1).alias("label"), "path")
    )


def collect_guide(guide: DataFrame) -> Guide:
    rows = guide.select("node", "parent", "label").limit(MAX_NODES + 1).collect()
    return Guide.of((r["node"], r["parent"], r["label"]) for r in rows)


def unroll(edges: DataFrame, root: str, any_children: tuple[str, ...] = ()) -> Guide:
    """A schema graph edges(parent, child) unrolled into a tree from root.

    A child that already lies above becomes a descendant step, since its depth is unbounded; a child whose content
    is ANY becomes a star. A shared child is repeated under each parent. The graph is schema-sized.
    """
    below: dict[str, list[str]] = {}
    for r in edges.select("parent", "child").distinct().limit(MAX_NODES + 1).collect():
        below.setdefault(r["parent"], []).append(r["child"])
    paths, todo = [], [(root,)]
    while todo:
        path = todo.pop()
        paths.append(path)
        if len(paths) > MAX_NODES:
            raise ValueError(f"a tree of over {MAX_NODES} nodes")
        for child in below.get(path[-1], []):
            if child in path:
                paths.append((*path, SLASHES))
                paths.append((*path, SLASHES, child))
            elif child in any_children:
                paths.append((*path, STAR))
            else:
                todo.append((*path, child))
    return Guide.from_paths(paths)


def number_paths(paths: DataFrame, guide: DataFrame) -> DataFrame:
    """paths(tid, path) and a guide -> (tid, nodes): each transaction's pattern as sorted node numbers."""
    prefix = F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda i: F.slice("path", F.lit(1), i)))
    found = paths.select("tid", prefix.alias("path")).join(F.broadcast(guide.select("path", "node")), "path")  # guides hold at most MAX_NODES
    return found.groupBy("tid").agg(F.array_sort(F.collect_set("node")).alias("nodes"))


def guide_stats(guide: DataFrame) -> DataFrame:
    """n_nodes, max_depth, n_descendant, n_star, max_fanout of guide(node, parent, label, path)."""
    fanout = guide.filter("parent IS NOT NULL").groupBy("parent").agg(F.count("*").alias("f")).agg(F.max("f").alias("max_fanout"))
    base = guide.agg(
        F.count("*").alias("n_nodes"),
        F.max(F.size("path")).cast("long").alias("max_depth"),
        F.sum((F.col("label") == SLASHES).cast("long")).alias("n_descendant"),
        F.sum((F.col("label") == STAR).cast("long")).alias("n_star"),
    )
    return base.crossJoin(fanout)  # one row each


def log_stats(log: DataFrame, guide: DataFrame) -> DataFrame:
    """mean_nodes, max_depth, max_fanout of a numbered log's patterns."""
    nodes = log.select("tid", F.size("nodes").alias("n"), F.explode("nodes").alias("node"))
    with_parent = nodes.join(F.broadcast(guide.select("node", "parent", F.size("path").alias("depth"))), "node")
    fan = with_parent.filter("parent IS NOT NULL").groupBy("tid", "parent").agg(F.count("*").alias("f")).agg(F.max("f").alias("max_fanout"))
    return log.agg(F.round(F.avg(F.size("nodes")), 6).alias("mean_nodes")).crossJoin(with_parent.agg(F.max("depth").cast("long").alias("max_depth"))).crossJoin(fan)


def enumerate_subtrees(spark: SparkSession, guide: Guide, max_edges: int) -> DataFrame:
    """All rooted subtrees of 1 to max_edges edges, each built once: by its nodes in order (k, nodes)."""
    rows = spark.createDataFrame([([1],)], "nodes array<int>")
    edges = F.broadcast(spark.createDataFrame([(i, guide.parent(i)) for i in range(2, guide.size + 1)] or [(0, 0)], "node int, parent int"))
    out = None
    for k in range(1, max_edges + 1):
        rows = rows.join(edges, F.expr("array_contains(nodes, parent) AND node > element_at(nodes, -1)")).select(F.array_append("nodes", F.col("node")).alias("nodes"))
        level = rows.select(F.lit(k).alias("k"), "nodes")
        out = level if out is None else out.unionByName(level)
    return out
