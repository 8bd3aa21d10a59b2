"""Bracket encodings of rooted subtrees, prefixes, leaves: column expressions over arrays of node numbers."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..guides import Guide


def _at(guide: Guide, values, node: Column) -> Column:
    return F.get(F.expr(guide.array_literal(values)), node - 1)


def parent_of(node: Column, guide: Guide) -> Column:
    return _at(guide, guide.parents, node)


def depth_of(node: Column, guide: Guide) -> Column:
    return _at(guide, guide.depth[1:], node)


def encode(nodes: Column, guide: Guide) -> Column:
    """Node numbers in order with a -1 wherever a node closes; the root's own close is left out."""

    def closes(i: Column) -> Column:
        here = depth_of(F.get(nodes, i), guide)
        after = F.when(i + 1 < F.size(nodes), depth_of(F.get(nodes, i + 1), guide)).otherwise(F.lit(2))
        return F.array_repeat(F.lit(-1), here - after + 1)

    return F.flatten(F.transform(F.sequence(F.lit(0), F.size(nodes) - 1), lambda i: F.concat(F.array(F.get(nodes, i)), closes(i))))


def decode(encoding: Column) -> Column:
    return F.filter(encoding, lambda x: x != -1)


def prefix(nodes: Column, i: int | Column) -> Column:
    return F.slice(nodes, F.lit(1), F.lit(i) if isinstance(i, int) else i)


def leaves(nodes: Column, guide: Guide) -> Column:
    return F.array_except(nodes, F.transform(nodes, lambda x: parent_of(x, guide)))


def is_chain(nodes: Column, guide: Guide) -> Column:
    return F.size(leaves(nodes, guide)) == 1


def right_branch(nodes: Column, guide: Guide) -> Column:
    """The last node and all above it."""
    above = [f"array({', '.join(map(str, guide.ancestors(i)))})" for i in range(1, guide.size + 1)]
    return F.get(F.expr(guide.array_literal(above)), F.element_at(nodes, -1) - 1)


def difference(a: Column, b: Column, guide: Guide) -> Column:
    """For members of one class: 1 if they grew at the same node, else 2."""
    return F.when(parent_of(F.element_at(a, -1), guide) == parent_of(F.element_at(b, -1), guide), 1).otherwise(2)


def join_pair(a: Column, b: Column) -> Column:
    """The union of two subtrees."""
    return F.array_sort(F.array_union(a, b))


def drop_each_leaf(nodes: Column, guide: Guide) -> Column:
    """All subtrees with one edge less, in order of the leaf that goes."""
    return F.transform(F.filter(leaves(nodes, guide), lambda x: x != 1), lambda leaf: F.array_except(nodes, F.array(leaf)))


def dotted(nodes: Column) -> Column:
    return F.array_join(nodes, ".")
