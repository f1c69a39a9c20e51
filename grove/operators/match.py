"""Occurrences of a given pattern: by its own growth steps, by full matching joins, and a local reference."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators.expand import VARIANTS, children_of, expand_level
from grove.operators.support import Totals


def update_for_label(occ: DataFrame, p: int, label: str, children: DataFrame) -> DataFrame:
    """The rightmost occurrences ``(doc_id, path)`` after one expansion: a new ``label`` child ``p`` steps up."""
    a = occ.select(F.col("doc_id").alias("a_doc"), F.element_at("path", F.lit(-(p + 1))).alias("anchor"), (F.element_at("path", F.lit(-p)) if p else F.lit(-1)).alias("after"), (F.size("path") - p + 1).alias("keep"))
    a = a.groupBy("a_doc", "anchor", "keep").agg(F.min("after").alias("after"))
    own = children.filter(F.col("label") == label)
    met = a.join(own, (a["a_doc"] == own["doc_id"]) & (a["anchor"] == own["parent"]) & (own["pre"] > a["after"]))
    return met.select("doc_id", F.slice("path", F.size("path") - F.col("keep") + 1, F.col("keep")).alias("path"))


def rightmost_occurrences(nodes: DataFrame, pattern: Pattern) -> DataFrame:
    """``(doc_id, path)``: where the rightmost leaf maps to, with the data path from the root's image to it."""
    children = children_of(nodes)
    occ = nodes.filter(F.col("label") == pattern.nodes[0][1]).select("doc_id", F.array("pre").alias("path"))
    for p, label in pattern.steps():
        occ = update_for_label(occ, p, label, children)
    return occ


def grow_all(nodes: DataFrame, patterns: list[Pattern]) -> Iterator[tuple[dict[int, Pattern], DataFrame]]:
    """Many patterns at once, one level a step: the patterns of that size by number, and ``(pattern_id, doc_id, path)``.

    Patterns that share a predecessor share its list, so a level costs one join however many patterns it has. A level's
    table is kept until the next but one is asked for.
    """
    spark = nodes.sparkSession
    every = {Pattern(t.nodes[:k]) for t in patterns for k in range(1, t.size + 1)}
    by_size: dict[int, list[Pattern]] = {}
    for t in sorted(every, key=lambda t: t.code):
        by_size.setdefault(t.size, []).append(t)
    labels = spark.createDataFrame(sorted({(x,) for t in every for _, x in t.nodes}), "label string")
    children = children_of(nodes).join(F.broadcast(labels), "label", "left_semi").persist(StorageLevel.MEMORY_AND_DISK)
    kept, number = [children], {}
    try:
        for size in sorted(by_size):
            level = by_size[size]
            if size == 1:
                ids = spark.createDataFrame([(i, t.nodes[0][1]) for i, t in enumerate(level)], "pattern_id long, label string")
                occ = nodes.join(F.broadcast(ids), "label").select("pattern_id", "doc_id", F.array("pre").alias("path"))
            else:
                steps = [(i, number[t.predecessor()], *t.steps()[-1]) for i, t in enumerate(level)]
                ids = spark.createDataFrame(steps, "pattern_id long, pred_id long, p int, label string")
                grown = expand_level(occ, children, VARIANTS["full"]).withColumnRenamed("pattern_id", "pred_id")
                occ = grown.join(F.broadcast(ids), ["pred_id", "p", "label"]).select("pattern_id", "doc_id", "path")
            occ = occ.persist(StorageLevel.MEMORY_AND_DISK)
            kept.append(occ)
            number = {t: i for i, t in enumerate(level)}
            yield dict(enumerate(level)), occ
            if len(kept) > 3:
                kept.pop(1).unpersist()
    finally:
        for df in kept:
            df.unpersist()


def count_all(nodes: DataFrame, patterns: list[Pattern]) -> dict[str, tuple[int, int]]:
    """By code, the distinct roots and the documents of each of the patterns."""
    out = {t.code: (0, 0) for t in patterns}
    for level, occ in grow_all(nodes, patterns):
        roots = occ.groupBy("doc_id", "pattern_id", F.col("path")[0].alias("root")).agg(F.count(F.lit(1)).alias("n"))
        docs = roots.groupBy("doc_id", "pattern_id").agg(F.count(F.lit(1)).alias("n"))
        for r in docs.groupBy("pattern_id").agg(F.sum("n").alias("occ"), F.count(F.lit(1)).alias("doc")).collect():
            if (code := level[r["pattern_id"]].code) in out:
                out[code] = (r["occ"], r["doc"])
    return out


def root_occurrences(nodes: DataFrame, pattern: Pattern) -> DataFrame:
    return rightmost_occurrences(nodes, pattern).select("doc_id", F.col("path")[0].alias("root")).distinct()


def document_occurrences(nodes: DataFrame, pattern: Pattern) -> DataFrame:
    return rightmost_occurrences(nodes, pattern).select("doc_id").distinct()


def occ_frequency(nodes: DataFrame, pattern: Pattern, total: Totals) -> float:
    return root_occurrences(nodes, pattern).count() / total.nodes


def doc_frequency(nodes: DataFrame, pattern: Pattern, total: Totals) -> float:
    return document_occurrences(nodes, pattern).count() / max(total.docs, 1)


def match_pattern(nodes: DataFrame, pattern: Pattern) -> DataFrame:
    """Every matching, ``(doc_id, n0, n1, ...)`` in preorder of the pattern, as a chain of joins from scratch."""
    base = nodes.select("doc_id", "pre", "parent", "label")
    up = pattern.parents()
    out = base.filter(F.col("label") == pattern.nodes[0][1]).select("doc_id", F.col("pre").alias("n0"))
    for i in range(1, pattern.size):
        left = max((j for j in range(i) if up[j] == up[i]), default=None)
        new = base.filter(F.col("label") == pattern.nodes[i][1]).select(F.col("doc_id").alias("c_doc"), F.col("parent").alias("c_parent"), F.col("pre").alias(f"n{i}"))
        on = (out["doc_id"] == new["c_doc"]) & (out[f"n{up[i]}"] == new["c_parent"])
        if left is not None:
            on &= new[f"n{i}"] > out[f"n{left}"]
        out = out.join(new, on).drop("c_doc", "c_parent")
    return out


def lists_from_scratch(nodes: DataFrame, pattern: Pattern) -> DataFrame:
    """``(doc_id, node)`` of the rightmost leaf, recomputed from the whole data without any earlier list."""
    return match_pattern(nodes, pattern).select("doc_id", F.col(f"n{pattern.size - 1}").alias("node")).distinct()


def match_local(tree: list[tuple[str, int | None]], pattern: Pattern) -> dict[str, set[int]]:
    """Roots and rightmost places of a pattern in one small tree, by plain search; a reference for tests."""
    kids: dict[int | None, list[int]] = {}
    for i, (_, p) in enumerate(tree):
        kids.setdefault(p, []).append(i)
    up = pattern.parents()
    found: dict[str, set[int]] = {"root": set(), "rightmost": set()}

    def go(i: int, at: list[int]) -> None:
        if i == pattern.size:
            found["root"].add(at[0])
            found["rightmost"].add(at[-1])
            return
        left = max((at[j] for j in range(i) if up[j] == up[i]), default=-1)
        for c in range(len(tree)) if i == 0 else kids.get(at[up[i]], []):
            if c > left and tree[c][0] == pattern.nodes[i][1]:
                go(i + 1, [*at, c])

    go(0, [])
    return found
