"""The node table: one row for each node of each document tree, whatever the source was.

``doc_id, pre, parent, sib, depth, label, last, path, first_child, next_sibling``: ``pre`` is the 0-based preorder place
in the document, ``sib`` the 0-based place among siblings, ``last`` the largest ``pre`` below, ``path`` the places of the
ancestors from the root and of the node itself, so that every ancestor is one array access away.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

NODE = "doc_id long, pre int, parent int, sib int, depth int, label string, last int, path array<int>, first_child int, next_sibling int"
COLUMNS = [x.split()[0] for x in NODE.split(", ")]
#: Deeper trees are refused, not cut.
PATH_LIMIT = 4096
WRAPPER = "#document"


def number(doc_id: int, opened: list[tuple[str, int | None]]) -> list[tuple]:
    """Node rows of one document from ``(label, parent place)`` in preorder; several roots get a common wrapper."""
    if sum(p is None for _, p in opened) > 1:
        opened = [(WRAPPER, None)] + [(x, 0 if p is None else p + 1) for x, p in opened]
    n = len(opened)
    sib, depth, last, first, follow = [0] * n, [0] * n, list(range(n)), [None] * n, [None] * n
    paths: list[list[int]] = []
    newest: dict[int, int] = {}
    for i, (_, p) in enumerate(opened):
        if p is None:
            paths.append([i])
            continue
        depth[i] = depth[p] + 1
        if depth[i] > PATH_LIMIT:
            raise ValueError(f"document {doc_id} is deeper than {PATH_LIMIT}")
        paths.append([*paths[p], i])
        if p in newest:
            sib[i] = sib[newest[p]] + 1
            follow[newest[p]] = i
        else:
            first[p] = i
        newest[p] = i
    for i in range(n - 1, 0, -1):
        p = opened[i][1]
        if p is not None and last[i] > last[p]:
            last[p] = last[i]
    return [(doc_id, i, p, sib[i], depth[i], x, last[i], paths[i], first[i], follow[i]) for i, (x, p) in enumerate(opened)]


Parser = Callable[..., list[tuple[str, int | None]]]
ERRORS = ("raise", "skip")


def trees_by_row(rows: DataFrame, parse: Parser, id_col: str, *columns: str, errors: str = "raise") -> DataFrame:
    """Node table from a parser of one row; rows are handed over in Arrow batches and never shuffled.

    A row that cannot be parsed, or is deeper than ``PATH_LIMIT``, ends the job, or has no node with ``errors="skip"``;
    ``broken_rows`` lists such rows. Ids travel as text, so that a null one leaves the others exact.
    """
    if errors not in ERRORS:
        raise ValueError(f"errors must be one of {ERRORS}")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out: list[tuple] = []
            for key, *values in batch.itertuples(index=False, name=None):
                try:
                    out += number(None if key is None else int(key), parse(*values))
                except PARSE_ERRORS:
                    if errors == "raise":
                        raise
                if len(out) > 20_000:
                    yield _frame(out)
                    out = []
            yield _frame(out)

    return _by_text_id(rows, id_col, columns).mapInPandas(run, NODE)


#: What parsers raise for a malformed or too deep row.
PARSE_ERRORS = (ValueError, SyntaxError, RecursionError)


def broken_rows(rows: DataFrame, parse: Parser, id_col: str, *columns: str) -> DataFrame:
    """``(doc_id, error)`` of the rows that ``errors="skip"`` leaves without nodes."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for key, *values in batch.itertuples(index=False, name=None):
                try:
                    number(None if key is None else int(key), parse(*values))
                except PARSE_ERRORS as e:
                    out.append((key, f"{type(e).__name__}: {e}"))
            yield pd.DataFrame(out, columns=["doc_id", "error"], dtype=object)

    found = _by_text_id(rows, id_col, columns).mapInPandas(run, "doc_id string, error string")
    return found.select(F.col("doc_id").cast("long").alias("doc_id"), "error")


def _by_text_id(rows: DataFrame, id_col: str, columns: tuple[str, ...]) -> DataFrame:
    return rows.select(F.col(id_col).cast("long").cast("string").alias("_id"), *columns)


def _frame(rows: list[tuple]) -> pd.DataFrame:
    df = pd.DataFrame(rows, columns=COLUMNS, dtype=object)
    df["doc_id"] = df["doc_id"].astype("Int64")
    for c in ("pre", "parent", "sib", "depth", "last", "first_child", "next_sibling"):
        df[c] = df[c].astype("Int32")
    return df


def trees_from_literals(spark: SparkSession, trees: dict[int, object]) -> DataFrame:
    """From ``{doc_id: tree}`` with trees as ``label`` or ``(label, [children])``; a list is a document of several roots."""
    rows: list[tuple] = []
    for key, tree in trees.items():
        opened: list[tuple[str, int | None]] = []

        def walk(t, parent, opened=opened) -> None:
            label, children = (t, ()) if isinstance(t, str) else t
            opened.append((label, parent))
            at = len(opened) - 1
            for c in children:
                walk(c, at)

        for t in tree if isinstance(tree, list) else [tree]:
            walk(t, None)
        rows += number(key, opened)
    return spark.createDataFrame(rows, NODE)


def validate(nodes: DataFrame) -> DataFrame:
    """Rows that break a rule of the node table, with the rule's name; empty for a sound table."""
    kids = Window.partitionBy("doc_id", "parent").orderBy("pre")
    at = nodes.withColumn("want_sib", F.row_number().over(kids) - 1)
    rules = [
        ("path ends at node", F.element_at("path", -1) != F.col("pre")),
        ("path has depth + 1 nodes", F.size("path") != F.col("depth") + 1),
        ("parent is on path", F.col("parent").isNotNull() & (F.try_element_at("path", F.lit(-2)) != F.col("parent"))),
        ("root has depth 0", F.col("parent").isNull() != (F.col("depth") == 0)),
        ("siblings are dense", F.col("parent").isNotNull() & (F.col("sib") != F.col("want_sib"))),
        ("last is not before node", F.col("last") < F.col("pre")),
    ]
    broken = F.array_compact(F.array(*[F.when(test, F.lit(name)) for name, test in rules]))
    return at.withColumn("rule", F.explode(broken)).select("doc_id", "pre", "rule")


def profile(nodes: DataFrame) -> DataFrame:
    """Documents, nodes, labels, and mean, variance and maximum of branching (inner nodes) and depth (leaves, from 1)."""
    kids = nodes.filter("parent IS NOT NULL").groupBy("doc_id", "parent").agg(F.count(F.lit(1)).alias("b"))
    wide = kids.agg(F.round(F.avg("b"), 6).alias("branching_mean"), F.round(F.var_pop("b"), 6).alias("branching_var"), F.max("b").alias("branching_max"))
    leaves = F.when(F.col("last") == F.col("pre"), F.col("depth") + 1)
    deep = nodes.agg(F.count_distinct("doc_id").alias("docs"), F.count(F.lit(1)).alias("nodes"), F.count_distinct("label").alias("labels"), F.round(F.avg(leaves), 6).alias("depth_mean"), F.round(F.var_pop(leaves), 6).alias("depth_var"), F.max(leaves).cast("long").alias("depth_max"))
    return deep.crossJoin(F.broadcast(wide))


def partition_nodes(nodes: DataFrame, partitions: int | None = None) -> DataFrame:
    """The table hash-partitioned by document, which every later step keeps."""
    return nodes.repartition(partitions, "doc_id") if partitions else nodes.repartition("doc_id")


def write_bucketed(nodes: DataFrame, table: str, buckets: int) -> None:
    nodes.write.mode("overwrite").bucketBy(buckets, "doc_id").sortBy("doc_id", "parent", "pre").saveAsTable(table)
