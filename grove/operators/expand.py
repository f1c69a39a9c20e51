"""One level of growth: every pattern by every node that can be a new last child on its rightmost branch.

Occurrences are ``(pattern_id, doc_id, path)``, one row for each data node that a pattern's rightmost leaf maps to;
``path`` goes from the node that the pattern's root maps to down to that leaf, and so holds every future anchor.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Variant:
    """Which of the improvements are on."""

    per_label: bool = False
    prune_labels: bool = False
    prune_edges: bool = False
    dedup_anchors: bool = False


VARIANTS = {
    "per_label": Variant(per_label=True),
    "basic": Variant(),
    "middle": Variant(prune_labels=True, prune_edges=True),
    "full": Variant(prune_labels=True, prune_edges=True, dedup_anchors=True),
    "basic+labels": Variant(prune_labels=True),
    "basic+edges": Variant(prune_edges=True),
    "basic+dedup": Variant(dedup_anchors=True),
}


def children_of(nodes: DataFrame) -> DataFrame:
    """``(doc_id, parent, pre, label, parent_label, path)``: the probe side of every expansion."""
    below = nodes.filter("parent IS NOT NULL").select("doc_id", "parent", "pre", "label", "path")
    above = nodes.select("doc_id", F.col("pre").alias("parent"), F.col("label").alias("parent_label"))
    return below.join(above, ["doc_id", "parent"]).select("doc_id", "parent", "pre", "label", "parent_label", "path")


def anchors(occ: DataFrame) -> DataFrame:
    """``(pattern_id, p, doc_id, anchor, after, keep)``: each node of the rightmost branch, ``p`` steps up from the leaf.

    A new node must be a child of ``anchor`` to the right of ``after``, the branch's own child (-1 for the leaf itself);
    its path then has ``keep`` nodes.
    """
    each = occ.select("pattern_id", "doc_id", "path", F.explode(F.sequence(F.lit(0), F.size("path") - 1)).alias("p"))
    after = F.when(F.col("p") == 0, F.lit(-1)).otherwise(F.try_element_at("path", -F.col("p")))
    return each.select("pattern_id", "p", "doc_id", F.element_at("path", -(F.col("p") + 1)).alias("anchor"), after.alias("after"), (F.size("path") - F.col("p") + 1).alias("keep"))


def unique_anchors(found: DataFrame) -> DataFrame:
    """Each anchor once for a pattern and ``p``, with its leftmost branch child: whatever is to the right of another is to
    the right of that one too. Rows of a document stay in its partition."""
    return found.groupBy("doc_id", "anchor", "pattern_id", "p", "keep").agg(F.min("after").alias("after"))


def scan_siblings(found: DataFrame, children: DataFrame, labels: list[str] | None = None) -> DataFrame:
    """``(pattern_id, p, label, doc_id, path)`` for every child of an anchor to the right of its branch."""
    a = found.withColumnRenamed("doc_id", "a_doc")
    on = (a["a_doc"] == children["doc_id"]) & (a["anchor"] == children["parent"]) & (children["pre"] > a["after"])
    if labels is not None:  # one scan for each label
        a = a.withColumn("want", F.explode(F.array(*[F.lit(x) for x in labels])))
        on = (a["a_doc"] == children["doc_id"]) & (a["anchor"] == children["parent"]) & (children["pre"] > a["after"]) & (children["label"] == a["want"])
    met = a.join(children, on)
    path = F.slice("path", F.size("path") - F.col("keep") + 1, F.col("keep"))
    return met.select("pattern_id", "p", "label", "doc_id", path.alias("path"))


def expand_level(occ: DataFrame, children: DataFrame, variant: Variant, labels: list[str] | None = None) -> DataFrame:
    """``(pattern_id, p, label, doc_id, path, visits)``, each occurrence once; ``visits`` counts how often it was scanned."""
    found = anchors(occ)
    if variant.dedup_anchors:
        return scan_siblings(unique_anchors(found), children).withColumn("visits", F.lit(1).cast("long"))
    met = scan_siblings(found, children, labels if variant.per_label else None)
    return met.groupBy("doc_id", "path", "pattern_id", "p", "label").agg(F.count(F.lit(1)).alias("visits"))


def count_level(expanded: DataFrame) -> DataFrame:
    """``(pattern_id, p, label, occ_count, doc_count, occ_rows, visits)``: distinct roots and documents of each candidate.

    Roots are counted inside their document; only one row for each candidate and task crosses the network.
    """
    roots = expanded.groupBy("doc_id", "pattern_id", "p", "label", F.col("path")[0].alias("root")).agg(F.count(F.lit(1)).alias("rows"), F.sum("visits").alias("v"))
    docs = roots.groupBy("doc_id", "pattern_id", "p", "label").agg(F.count(F.lit(1)).alias("roots"), F.sum("rows").alias("rows"), F.sum("v").alias("v"))
    return docs.groupBy("pattern_id", "p", "label").agg(F.sum("roots").alias("occ_count"), F.count(F.lit(1)).alias("doc_count"), F.sum("rows").alias("occ_rows"), F.sum("v").alias("visits"))
