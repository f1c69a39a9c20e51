"""One giant document that is kept as pieces: rows ``(depths, labels)``, each with a root and some of the document's subtrees.

The piece roots all stand for the one root of the document. A pattern whose root maps below it has each of its matches
inside one piece, so a level is one pass over the pieces that sends a count for each candidate and task, and no node is
shuffled. Arrays of few labels take a few bits a node in Parquet; occurrences are grown anew in every pass, never stored.
"""

from __future__ import annotations

import time
import uuid
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators.levelwise import Found, MiningRun, TooManyPatterns, mine, settings
from grove.operators.support import Totals, min_count
from grove.sources.relational import number_arrays
from grove.storage import delete, shared_root

COUNTED = "pattern long, p long, code long, occ_count long, occ_rows long"
#: Nodes that a task grows together; a larger piece is grown by itself.
CHUNK = 100_000
#: Rows that are in memory together, so that long pieces stay few.
ROWS = {"spark.sql.execution.arrow.maxRecordsPerBatch": "128", "spark.sql.parquet.columnarReaderBatchSize": "128"}


def mine_pieces(pieces: DataFrame, sigma, max_size: int | None = None, max_patterns: int = 100_000) -> MiningRun:
    """Every pattern of the giant document with an occurrence frequency of ``sigma`` or more, with its exact counts.

    If the label of the document's root is itself frequent, patterns may hang from that root and span pieces; then the
    pieces become one node table, which is mined in the anchor layout.
    """
    from grove.plans.workloads import giant_document  # which imports this module

    spark = pieces.sparkSession
    path = f"{shared_root(spark)}/grove/pieces-{uuid.uuid4().hex}"
    with settings(spark, **ROWS):
        try:
            pieces.select("doc_id", "depths", "labels").write.parquet(path)
            stored = spark.read.schema(pieces.select("doc_id", "depths", "labels").schema).parquet(path)
            top = stored.select(F.col("labels")[0].alias("label")).first()
            below = stored.select(F.explode(F.slice("labels", 2, F.greatest(F.size("labels") - 1, F.lit(0)))).alias("label")).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
            total = Totals((below.agg(F.sum("n")).first()[0] or 0) + 2, 1)  # with the root and the virtual root above it
            least = min_count(sigma, total.nodes)
            if top is None or below.filter(F.col("label") == top["label"]).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] + 1 >= least:
                return mine(giant_document(number_arrays(stored)), sigma, "occ", "full", max_size, max_patterns, layout="anchor")
            run = MiningRun(spark, total, least, layout="pieces")
            _levels(run, stored, {r["label"]: r["n"] for r in below.filter(F.col("n") >= least).limit(max_patterns + 1).collect()}, max_size, max_patterns)
        finally:
            delete(spark, path)
    return run


def _levels(run: MiningRun, stored: DataFrame, frequent: dict[str, int], max_size: int | None, max_patterns: int) -> None:
    began, names = time.monotonic(), sorted(frequent)
    if not names:
        return
    known = F.array(*[F.lit(x) for x in names])
    code = F.transform("labels", lambda x: F.coalesce(F.array_position(known, x), F.lit(0)).cast("int"))
    coded = stored.select("depths", code.alias("codes"))
    # of every frequent pattern: its predecessor's place (-1), steps up from its leaf, code, and the codes of its rightmost branch
    plan: list[tuple[int, int, int, tuple[int, ...]]] = [(-1, 0, i + 1, (i + 1,)) for i in range(len(names))]
    run.patterns += [Found(Pattern(((0, x),)), frequent[x], 1, frequent[x]) for x in names]
    run.stages.append(("pieces", 1, len(names), len(names), sum(frequent.values()), sum(frequent.values()) / len(names), 0, None, time.monotonic() - began))
    first, k, edges = 0, 1, None
    while first < len(plan) and (max_size is None or k < max_size):
        began = time.monotonic()
        rows = _grown(coded, plan, first, len(names), edges).collect()
        new = []
        for r in rows:
            if r["occ_count"] >= run.least:
                branch = plan[r["pattern"]][3]
                pred = run.patterns[r["pattern"]]
                new.append((pred.pattern.expand(r["p"], names[r["code"] - 1]), r, (r["pattern"], r["p"], r["code"], (*branch[: len(branch) - r["p"]], r["code"])), pred.pattern.code))
        if len(run.patterns) + len(new) > max_patterns:
            raise TooManyPatterns("more frequent patterns than max_patterns; raise sigma or set max_size")
        new.sort(key=lambda x: x[0].code)
        first, k = len(plan), k + 1
        plan += [x[2] for x in new]
        run.patterns += [Found(t, r["occ_count"], 1, r["occ_rows"], pred) for t, r, _, pred in new]
        held = sum(r["occ_rows"] for _, r, _, _ in new)
        run.stages.append(("pieces", k, len(rows), len(new), held, held / len(new) if new else 0.0, sum(r["occ_rows"] for r in rows), None, time.monotonic() - began))
        if k == 2:
            edges = {x[2][3] for x in new}
    run.complete = first == len(plan)


def _grown(coded: DataFrame, plan: list, first: int, m: int, edges: set | None) -> DataFrame:
    """``COUNTED`` for every candidate that extends a pattern of ``plan[first:]``; roots of two pieces are never the same."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple, list[int]] = defaultdict(lambda: [0, 0])
        for batch in batches:
            for depth, code in chunks(batch):
                count_chunk(depth, code, plan, first, m, edges, found)
        rows = [(*key, *n) for key, n in found.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(5)], ["pattern", "p", "code", "occ_count", "occ_rows"])

    return coded.mapInArrow(run, COUNTED).groupBy("pattern", "p", "code").agg(F.sum("occ_count").alias("occ_count"), F.sum("occ_rows").alias("occ_rows"))


def chunks(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Whole rows of a batch, about ``CHUNK`` nodes at a time, as depths and codes."""
    ends = np.asarray(batch.column(0).offsets)
    at = 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(ends, ends[at] + CHUNK, "right")) - 1)
        part = batch.slice(at, to - at)
        yield tuple(part.column(i).flatten().to_numpy(zero_copy_only=False) for i in (0, 1))
        at = to


def count_chunk(depth: np.ndarray, code: np.ndarray, plan: list, first: int, m: int, edges: set | None, found: dict) -> None:
    """Add the counts of one chunk to ``found[pattern, p, code]``: distinct roots, and places of the new leaf."""
    n = len(depth)
    if not n:
        return
    place = np.arange(n)
    parent = np.full(n, -1)
    for d in range(1, int(depth.max()) + 1):
        here = depth == d
        parent[here] = np.maximum.accumulate(np.where(depth == d - 1, place, -1))[here]
    code = np.where(parent < 0, 0, code)
    kids = np.flatnonzero(code > 0)
    if edges is not None:
        allowed = np.zeros((m + 1, m + 1), bool)
        for x, y in edges:
            allowed[x, y] = True
        kids = kids[allowed[code[parent[kids]], code[kids]]]
    above = parent[kids]

    def right_of(leaves: np.ndarray, p: int) -> np.ndarray:
        """Children of the anchors ``p`` steps up from the leaves, to the right of the leftmost branch of each anchor."""
        anchor, after = leaves, np.full(len(leaves), -1)
        for _ in range(p):
            anchor, after = parent[anchor], anchor
        low = np.full(n, n)
        low[anchor[::-1]] = after[::-1]  # leaves ascend, and so do the branches of one anchor: the leftmost is written last
        return kids[low[above] < kids]

    leaves: dict[int, np.ndarray] = {}

    def leaves_of(t: int) -> np.ndarray:
        if t not in leaves:
            pred, p, c, _ = plan[t]
            if pred < 0:
                leaves[t] = np.flatnonzero(code == c)
            else:
                hit = right_of(leaves_of(pred), p)
                leaves[t] = hit[code[hit] == c]
        return leaves[t]

    sources = None if edges is None else {x for x, _ in edges}
    for t in range(first, len(plan)):
        branch = plan[t][3]
        for p in range(len(branch)):
            if sources is not None and branch[-1 - p] not in sources:
                continue
            hit = right_of(leaves_of(t), p)
            if not len(hit):
                continue
            root = hit
            for _ in range(len(branch) - p):
                root = parent[root]
            rows = np.bincount(code[hit], minlength=m + 1)
            key = root * (m + 1) + code[hit]
            if n * (m + 1) <= 1 << 24:
                seen = np.zeros(n * (m + 1), bool)
                seen[key] = True
                roots = seen.reshape(n, m + 1).sum(0)
            else:
                roots = np.bincount(np.unique(key) % (m + 1), minlength=m + 1)
            for c in np.flatnonzero(rows):
                both = found[t, p, int(c)]
                both[0] += int(roots[c])
                both[1] += int(rows[c])
