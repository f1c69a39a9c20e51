"""Totals, exact thresholds, frequent labels."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MEASURES = ("occ", "doc")


@dataclass(frozen=True)
class Totals:
    nodes: int
    docs: int

    def of(self, measure: str) -> int:
        if measure not in MEASURES:
            raise ValueError(f"measure must be one of {MEASURES}")
        return self.nodes if measure == "occ" else self.docs


def totals(nodes: DataFrame, count_virtual_root: bool = True) -> Totals:
    """All nodes (with the virtual root above the documents unless told otherwise) and all documents."""
    r = nodes.agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col("parent").isNull(), 1)).alias("d")).first()
    return Totals(r["n"] + bool(count_virtual_root), r["d"])


def largest_document(nodes: DataFrame) -> int:
    """The number of nodes of the largest document; one partial count for each document and task crosses the network."""
    return nodes.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0


def min_count(sigma, total: int) -> int:
    """The least count that is a share ``sigma`` of ``total``, in exact arithmetic on sigma as it is written."""
    share = Fraction(str(sigma))
    if not 0 < share <= 1:
        raise ValueError("sigma must be in (0, 1]")
    return max(1, ceil(share * total))


def label_counts(nodes: DataFrame) -> DataFrame:
    """``(label, occ_count, doc_count)``: of every label its nodes and its documents, as partial sums by document."""
    by_doc = nodes.groupBy("doc_id", "label").agg(F.count(F.lit(1)).alias("n"))
    return by_doc.groupBy("label").agg(F.sum("n").alias("occ_count"), F.count(F.lit(1)).alias("doc_count"))


def frequent_labels(nodes: DataFrame, sigma, measure: str = "occ", count_virtual_root: bool = True) -> DataFrame:
    t = totals(nodes, count_virtual_root)
    return label_counts(nodes).filter(F.col(f"{measure}_count") >= min_count(sigma, t.of(measure)))
