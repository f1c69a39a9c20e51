"""Packing by length: bucket boundaries that minimise padding, and batches of a token budget inside each bucket.

The global histogram of lengths is one grouped count; a dynamic programme over it, on the driver, finds the boundaries;
every document then has a bucket by its length, an exact rank inside the bucket, and from the rank its batch and slot.
"""

from __future__ import annotations

import math
from collections import deque
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.llm.common import materialize, with_rank

BUCKETS = 16
TOKEN_BUDGET = 65_536
#: Lengths up to this have a histogram cell each; longer ones share cells of at most 1/2048 of their length.
EXACT_LENGTHS = 32_768


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None) -> DataFrame:
    """``(id, n_tokens)``: words and single punctuation marks, or the tokens of a tokenizer file whose path is given.

    Whole texts are counted; null and empty texts have 0 tokens and are kept.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    if tokenizer is None:
        return docs.select(F.col(id_col).alias(id_col), F.regexp_count(text, F.lit(r"(?U)\w+|[^\w\s]")).cast("long").alias("n_tokens"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from tokenizers import Tokenizer

        model = Tokenizer.from_file(tokenizer)
        model.encode_special_tokens = True
        for batch in batches:
            sizes = []
            for lo in range(0, len(batch), 64):
                sizes += [len(e.ids) for e in model.encode_batch([t or "" for t in batch[text_col].iloc[lo : lo + 64]], add_special_tokens=False)]
            yield pd.DataFrame({id_col: batch[id_col], "n_tokens": sizes})

    return docs.select(id_col, text_col).mapInPandas(run, f"`{id_col}` {dict(docs.dtypes)[id_col]}, n_tokens long")


def cell_of(length: Column) -> Column:
    """Histogram cell of a length; cells are in the order of the lengths, and their number is logarithmic beyond ``EXACT_LENGTHS``."""
    over = F.floor(F.log2(length / F.lit(float(EXACT_LENGTHS))))
    fine = F.floor((length / (F.pow(F.lit(2.0), over) * EXACT_LENGTHS) - 1) * 2048)
    return F.when(length <= EXACT_LENGTHS, length).otherwise(EXACT_LENGTHS + over * 2048 + fine + 1).cast("long")


def optimal_boundaries(uppers: list[int], counts: list[int], buckets: int) -> list[int]:
    """At most ``buckets`` upper boundaries with the least sum of boundary times documents.

    ``uppers`` ascending, ``counts`` the documents of each. With C the running count, the best total that ends a bucket
    at cell j is the minimum over i of total(i) - C(i) u(j), plus u(j) C(j): lines of falling slope asked at rising
    u(j), so each layer is one walk along a lower envelope.
    """
    n = len(uppers)
    if not n:
        return []
    running = [0]
    for c in counts:
        running.append(running[-1] + c)
    total: list[float] = [0] + [math.inf] * n
    choice: list[list[int]] = []
    for _ in range(min(buckets, n)):
        lines: deque[tuple[int, float, int]] = deque()  # slope, intercept, cell
        fresh, back = [math.inf] * (n + 1), [0] * (n + 1)
        fresh[0] = 0
        for j in range(1, n + 1):
            if total[j - 1] < math.inf:
                s, b = -running[j - 1], total[j - 1]
                while lines and lines[-1][0] == s:
                    if lines[-1][1] <= b:
                        break
                    lines.pop()
                else:
                    while len(lines) > 1 and (b - lines[-2][1]) * (lines[-2][0] - lines[-1][0]) <= (lines[-1][1] - lines[-2][1]) * (lines[-2][0] - s):
                        lines.pop()
                    lines.append((s, b, j - 1))
            if not lines:
                continue
            x = uppers[j - 1]
            while len(lines) > 1 and lines[1][0] * x + lines[1][1] <= lines[0][0] * x + lines[0][1]:
                lines.popleft()
            fresh[j] = lines[0][0] * x + lines[0][1] + x * running[j]
            back[j] = lines[0][2]
        choice.append(back)
        total = fresh
        if len(choice) == 1:
            total[0] = math.inf  # later layers add a bucket to at least one
    # every layer uses one bucket more than the last, which never pads more
    at, out = n, []
    for back in reversed(choice):
        if at == 0:
            break
        out.append(uppers[at - 1])
        at = back[at]
    return out[::-1]


def boundaries_of(lengths: DataFrame, buckets: int = BUCKETS) -> list[int]:
    """The boundaries for a table with ``n_tokens``; what reaches the driver is one row a histogram cell."""
    cells = lengths.groupBy(cell_of(F.col("n_tokens")).alias("cell")).agg(F.max("n_tokens").alias("upper"), F.count(F.lit(1)).alias("n")).collect()
    cells.sort(key=lambda r: r["upper"])
    return optimal_boundaries([r["upper"] for r in cells], [r["n"] for r in cells], buckets)


def pack(docs: DataFrame, buckets: int = BUCKETS, budget: int = TOKEN_BUDGET, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None) -> DataFrame:
    """``(id, n_tokens, bucket, boundary, batch, slot, padding)``: every document in one slot of one batch.

    A batch of a bucket holds max(1, budget // boundary) documents, each padded to the bucket's boundary, so a batch has
    at most ``budget`` tokens unless one document alone has more. All batches of a bucket but its last are full. Ranks
    are by length and id; equal ids and lengths are interchangeable. Boundaries are optimal for lengths up to
    ``EXACT_LENGTHS``; longer lengths share cells of at most 1/2048 of their length, so the padding of such documents is
    within that share of the optimum. Documents without tokens are packed too, the
    longest are never cut, and an empty table gives an empty result.
    """
    lengths = materialize(token_counts(docs, id_col, text_col, tokenizer), "lengths")
    bounds = boundaries_of(lengths, buckets)
    if not bounds:
        bounds = [0]
    bucket = F.lit(len(bounds) - 1)
    for i in range(len(bounds) - 2, -1, -1):
        bucket = F.when(F.col("n_tokens") <= bounds[i], i).otherwise(bucket)
    ranked = with_rank(lengths.withColumn("bucket", bucket), ["bucket", "n_tokens", id_col], F.col("bucket"))
    held = [max(1, budget // max(b, 1)) for b in bounds]
    pick = lambda values: F.element_at(F.array(*[F.lit(v).cast("long") for v in values]), F.col("bucket") + 1)
    placed = ranked.withColumn("boundary", pick(bounds)).withColumn("_held", pick(held))
    return placed.select(id_col, "n_tokens", "bucket", "boundary", F.expr("rank div _held").alias("batch"), F.expr("cast(rank % _held as int)").alias("slot"), (F.col("boundary") - F.col("n_tokens")).alias("padding"))


def op4_packing(spark, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
