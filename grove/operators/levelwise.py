"""The levelwise miner: all frequent patterns under occurrence or document frequency."""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators.expand import VARIANTS, Variant, children_of, count_level, expand_level
from grove.operators.support import Totals, label_counts, largest_document, min_count, totals
from grove.storage import delete, shared_root

RESULT = "code string, size int, occ_count long, doc_count long, occ_freq double, doc_freq double"
STAGES = "variant string, k int, candidates long, frequent long, occ_rows long, avg_occ double, sibling_visits long, generated long, seconds double"
FREQUENT = "pattern_id long, pred_id long, p int, label string"
LAYOUTS = ("auto", "document", "anchor")
#: Nodes of one document above which it may be split over tasks.
SPLIT_ABOVE = 2_000_000


class TooManyPatterns(RuntimeError):
    """Raised instead of returning part of an answer."""


@dataclass
class Found:
    """A frequent pattern with its counts; ``occ_rows`` is the length of its list of rightmost occurrences."""

    pattern: Pattern
    occ_count: int
    doc_count: int
    occ_rows: int
    pred: str | None = None


@dataclass
class MiningRun:
    spark: SparkSession
    totals: Totals
    least: int
    patterns: list[Found] = field(default_factory=list)
    stages: list[tuple] = field(default_factory=list)
    complete: bool = True
    layout: str = "document"

    @property
    def result(self) -> DataFrame:
        rows = [(f.pattern.code, f.pattern.size, f.occ_count, f.doc_count, f.occ_count / self.totals.nodes, f.doc_count / max(self.totals.docs, 1)) for f in self.patterns]
        return self.spark.createDataFrame(rows, RESULT)

    @property
    def stage_table(self) -> DataFrame:
        return self.spark.createDataFrame(self.stages, STAGES)

    @property
    def max_stage(self) -> int:
        return max((f.pattern.size for f in self.patterns), default=0)


@contextmanager
def settings(spark: SparkSession, **values: str):
    """Session settings for the time of a block."""
    old = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


STORAGE = ("table", "cache")


class _State:
    """Keeps the levels' tables.

    ``table``: Parquet in the shared checkpoint folder, bucketed by document, so that a level has no lineage above its
    files, survives a lost executor, and is read with the partitioning it was written in. ``cache``: executor storage,
    whose plans grow with every level; for a search of few levels.
    """

    def __init__(self, spark: SparkSession, storage: str, buckets: int):
        if storage not in STORAGE:
            raise ValueError(f"storage must be one of {STORAGE}")
        self.spark, self.storage, self.buckets = spark, storage, buckets
        self.kept: list[tuple[DataFrame, str | None, str | None]] = []

    def keep(self, df: DataFrame, spread: bool = False) -> DataFrame:
        """``df`` stored; ``spread`` for rows that are not partitioned by document."""
        if self.storage == "cache":
            return self.cache(df)
        name = f"grove_level_{uuid.uuid4().hex}"
        path = f"{shared_root(self.spark)}/grove/{name}"
        if spread:
            df.write.parquet(path)
            out, name = self.spark.read.schema(df.schema).parquet(path), None
        else:
            df.write.format("parquet").option("path", path).bucketBy(self.buckets, "doc_id").saveAsTable(name)
            out = self.spark.table(name)
        self.kept.append((out, name, path))
        return out

    def cache(self, df: DataFrame) -> DataFrame:
        df = df.persist(StorageLevel.MEMORY_AND_DISK)
        self.kept.append((df, None, None))
        return df

    def drop(self, *but: DataFrame) -> None:
        """Let go of every table but these."""
        for df, name, path in self.kept:
            if any(df is x for x in but):
                continue
            if name:
                self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            if path:
                delete(self.spark, path)
            else:
                df.unpersist()
        self.kept = [x for x in self.kept if any(x[0] is y for y in but)]


def mine(
    nodes: DataFrame, sigma, measure: str = "occ", variant: str | Variant = "full", max_size: int | None = None,
    max_patterns: int = 100_000, count_virtual_root: bool = True, storage: str = "table", partitions: int | None = None,
    n_docs: int | None = None, layout: str = "auto", split_above: int = SPLIT_ABOVE, labels: list[str] | None = None,
) -> MiningRun:
    """Every pattern whose frequency is at least ``sigma``, with its exact counts.

    ``measure`` is ``occ`` (distinct data nodes that the root maps to, over all nodes) or ``doc`` (documents with a
    match, over all documents; ``n_docs`` if some have no node). ``max_size`` bounds the class of patterns; without it
    the search ends when a level has no frequent pattern. More than ``max_patterns`` raise ``TooManyPatterns``.
    ``labels`` bounds the class to patterns over these labels; totals still count every node.

    Nodes are partitioned by document once; anchors, scans and per-document counts keep that partitioning, and what
    crosses the network after it is one partial count for each candidate and task. Each level is stored (``storage``)
    and the one before it deleted once it is counted.

    That is ``layout="document"``, where a document is the unit of work. In ``layout="anchor"`` nodes are spread by
    themselves, unique anchors are aggregated before they move and scans meet in a join on (document, anchor) that may be
    split at run time, so neither a giant document nor a very wide node has to fit a task; each level then costs two
    shuffles. ``auto`` starts by document and goes over to anchors if some document has more than ``split_above`` nodes
    and more than four times a partition's fair share. The answer is the same.
    """
    if layout not in LAYOUTS:
        raise ValueError(f"layout must be one of {LAYOUTS}")
    name = variant if isinstance(variant, str) else "custom"
    how = VARIANTS[variant] if isinstance(variant, str) else variant
    spark = nodes.sparkSession
    keep_doc = {"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.optimizer.canChangeCachedPlanOutputPartitioning": "false"}
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    state = _State(spark, storage, n)
    with settings(spark, **keep_doc):
        slim = nodes.select("doc_id", "pre", "parent", "label", "path")
        slim = state.keep(slim.repartition(n), spread=True) if layout == "anchor" else state.keep(slim.repartition(n, "doc_id"))
        try:
            total = totals(slim, count_virtual_root)
            if layout == "auto":
                giant = max(split_above, 4 * total.nodes // n)
                layout = "anchor" if (largest_document(slim) if total.nodes > giant else 0) > giant else "document"
                if layout == "anchor":
                    slim = state.keep(slim.repartition(n), spread=True)
            total = Totals(total.nodes, n_docs or total.docs)
            run = MiningRun(spark, total, min_count(sigma, total.of(measure)), layout=layout)
            _levels(run, slim, state, how, name, measure, max_size, max_patterns, n, labels)
        finally:
            state.drop()
    return run


def _levels(run: MiningRun, nodes: DataFrame, state: _State, how: Variant, name: str, measure: str, max_size: int | None, max_patterns: int, n: int, only: list[str] | None) -> None:
    spark, began = run.spark, time.monotonic()
    enough = F.col(f"{measure}_count") >= run.least
    if only is not None:
        allowed = F.broadcast(spark.createDataFrame([(x,) for x in sorted(set(only))], "label string"))
    every = label_counts(nodes if only is None else nodes.join(allowed, "label", "left_semi"))
    every = state.cache(every)  # a row for each label
    n_labels = every.count()
    if how.per_label and n_labels > 100_000:
        raise TooManyPatterns(f"{n_labels} labels")
    labels = [r["label"] for r in every.select("label").collect()] if how.per_label else None
    first = _collect(every.filter(enough).withColumn("occ_rows", F.col("occ_count")).withColumn("visits", F.col("occ_count")), max_patterns)
    level = [(i, Found(Pattern(((0, r["label"]),)), r["occ_count"], r["doc_count"], r["occ_rows"])) for i, r in enumerate(sorted(first, key=lambda r: r["label"]))]
    run.patterns += [f for _, f in level]
    run.stages.append(_stage(name, 1, n_labels, level, sum(f.occ_rows for _, f in level), None, began))
    if not level:
        return
    children = children_of(nodes)
    if only is not None:
        children = children.join(allowed, "label", "left_semi")
    if how.prune_labels:
        children = children.join(F.broadcast(_labels(spark, level)), "label", "left_semi")
    # spread by nothing in the anchor layout, so that each level's join shuffles both sides and can split a hot key
    spread = run.layout == "anchor"
    children = state.keep(children.repartition(n) if spread else children.repartition(n, "doc_id"), spread)
    ids = spark.createDataFrame([(i, f.pattern.nodes[0][1]) for i, f in level], "pattern_id long, label string")
    occ = nodes.join(F.broadcast(ids), "label").select("pattern_id", "doc_id", F.array("pre").alias("path"))
    k = 1
    while level and (max_size is None or k < max_size):
        began = time.monotonic()
        expanded = state.keep(expand_level(occ, children, how, labels), spread)
        counted = state.cache(count_level(expanded))  # a row for each candidate, read twice
        both = counted.agg(F.count(F.lit(1)).alias("c"), F.sum("visits").alias("v")).first()
        rows = _collect(counted.filter(enough), max_patterns - len(run.patterns))
        state.drop(children, expanded)  # what the next level reads; older levels are not read again
        above = dict(level)
        grown = [(above[r["pattern_id"]].pattern.expand(r["p"], r["label"]), r) for r in rows]
        grown.sort(key=lambda x: x[0].code)
        level = [(i, Found(t, r["occ_count"], r["doc_count"], r["occ_rows"], above[r["pattern_id"]].pattern.code)) for i, (t, r) in enumerate(grown)]
        run.patterns += [f for _, f in level]
        k += 1
        visits = (both["v"] or 0) * (len(labels) if labels else 1)
        run.stages.append(_stage(name, k, both["c"], level, visits, len(above), began))
        if not level:
            return
        if k == 2 and how.prune_edges:
            edges = spark.createDataFrame([(f.pattern.nodes[0][1], f.pattern.nodes[1][1]) for _, f in level], "parent_label string, label string")
            children = state.keep(children.join(F.broadcast(edges), ["parent_label", "label"], "left_semi"), spread)
        ids = spark.createDataFrame([(i, r["pattern_id"], r["p"], r["label"]) for i, (_, r) in enumerate(grown)], FREQUENT)
        occ = expanded.withColumnRenamed("pattern_id", "pred_id").join(F.broadcast(ids), ["pred_id", "p", "label"]).select("pattern_id", "doc_id", "path")
    run.complete = not level


def _collect(rows: DataFrame, room: int) -> list:
    """The frequent candidates of one level, or an error if there are more than a driver should hold."""
    found = rows.limit(room + 1).collect()
    if len(found) > room:
        raise TooManyPatterns("more frequent patterns than max_patterns; raise sigma or set max_size")
    return found


def _labels(spark: SparkSession, level: list[tuple[int, Found]]) -> DataFrame:
    return spark.createDataFrame([(f.pattern.nodes[0][1],) for _, f in level], "label string")


def _stage(name: str, k: int, candidates: int, level: list[tuple[int, Found]], visits: int, generated: int | None, began: float) -> tuple:
    rows = sum(f.occ_rows for _, f in level)
    return (name, k, candidates, len(level), rows, rows / len(level) if level else 0.0, visits, generated, time.monotonic() - began)
