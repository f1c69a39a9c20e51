"""Column functions on node paths and pattern codes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def nth_parent(path: Column, p: int | Column) -> Column:
    """The ancestor ``p`` steps up; 0 is the node itself, null above the root."""
    return F.try_element_at(path, F.lit(-1) - p)


def is_ancestor(pre: Column, last: Column, other: Column) -> Column:
    """Whether a node with this ``pre`` and ``last`` is a proper ancestor of node ``other`` of the same document."""
    return (pre < other) & (other <= last)


def subtree_size(pre: Column, last: Column) -> Column:
    return last - pre + 1


def lca_depth(a: Column, b: Column) -> Column:
    """Depth of the lowest common ancestor of two paths of one document; -1 for different roots."""
    same = F.transform(F.arrays_zip(a.alias("x"), b.alias("y")), lambda z: (z["x"] == z["y"]).cast("int"))
    return F.aggregate(same, F.lit(0), lambda s, x: s + F.coalesce(x, F.lit(0))) - 1


def escaped(label: Column) -> Column:
    return F.replace(F.replace(F.replace(label, F.lit("%"), F.lit("%25")), F.lit(" "), F.lit("%20")), F.lit(":"), F.lit("%3A"))


def code_depths(code: Column) -> Column:
    return F.transform(F.split(code, " "), lambda x: F.split(x, ":")[0].cast("int"))


def code_labels(code: Column) -> Column:
    undo = lambda x: F.replace(F.replace(F.replace(x, F.lit("%3A"), F.lit(":")), F.lit("%20"), F.lit(" ")), F.lit("%25"), F.lit("%"))
    return F.transform(F.split(code, " "), lambda x: undo(F.split(x, ":")[1]))


def pattern_size(code: Column) -> Column:
    return F.size(F.split(code, " "))


def pattern_depth(code: Column) -> Column:
    return F.array_max(code_depths(code))
