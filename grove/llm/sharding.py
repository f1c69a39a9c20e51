"""Shards along a Hilbert curve over document metadata.

Each metadata column is quantised to a few bits by its quantiles, in the order of its values; the cells are numbered
along a Hilbert curve, rows are sorted by that number, and the sorted rows are cut into runs of equal count. Neighbouring
cells stay in one shard, so the minimum and maximum of every metadata column in a shard's files are narrow and filters
on any of them skip files.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grove.llm.common import drop_table, materialize, with_rank

SHARDS = 24
BITS = 5


def hilbert_index(cells: list[np.ndarray], bits: int) -> np.ndarray:
    """Place along the Hilbert curve of points with one coordinate array for each dimension, each of ``bits`` bits."""
    x = [np.asarray(c, np.int64).copy() for c in cells]
    n = len(x)
    bit = 1 << (bits - 1)
    while bit > 1:  # undo the rotations and reflections, from the largest cube down
        low = bit - 1
        for i in range(n):
            turned = (x[i] & bit) != 0
            swap = np.where(turned, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(turned, x[0] ^ low, x[0] ^ swap)
            if i:
                x[i] = x[i] ^ swap
        bit >>= 1
    for i in range(1, n):  # Gray code across dimensions
        x[i] ^= x[i - 1]
    flip = np.zeros_like(x[0])
    bit = 1 << (bits - 1)
    while bit > 1:
        flip = np.where((x[n - 1] & bit) != 0, flip ^ (bit - 1), flip)
        bit >>= 1
    out = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            out = (out << 1) | (((x[i] ^ flip) >> b) & 1)
    return out


def quantile_bounds(rows: DataFrame, column: str, cells: int) -> list:
    """The least value of each quantile cell but the first, ascending: at most ``cells`` - 1 values, for any orderable column.

    One grouped count; the distinct values are range-partitioned in their order and counted up partition by partition,
    so that no task holds them all, and only the cells' least values reach the driver. A value is never split, so a
    value with a large share of the rows spans several cells and the ones it spans stay empty. Nulls are left out.
    """
    spark = rows.sparkSession
    counts = rows.filter(F.col(column).isNotNull()).groupBy(F.col(column).alias("v")).agg(F.count(F.lit(1)).alias("n"))
    counts = counts.repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), "v").withColumn("part", F.spark_partition_id())
    counts = materialize(counts, "values")
    parts = counts.groupBy("part").agg(F.sum("n").alias("m"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    parts = parts.select("part", F.coalesce(F.sum("m").over(earlier), F.lit(0)).alias("before"), F.sum("m").over(Window.partitionBy()).alias("total"))
    above = Window.partitionBy("part").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)
    placed = counts.join(F.broadcast(parts), "part").withColumn("below", F.col("before") + F.coalesce(F.sum("n").over(above), F.lit(0)))
    cell = F.floor(F.col("below") * cells / F.col("total"))
    least = placed.groupBy(cell.alias("cell")).agg(F.min("v").alias("v")).filter("cell > 0").collect()
    drop_table(counts)
    return sorted((r["cell"], r["v"]) for r in least)


def quantile_cell(c: Column, bounds: list) -> Column:
    """The cell of a value by the bounds of ``quantile_bounds``; larger values never have a smaller cell, null has cell 0."""
    out = F.lit(0)
    for cell, least in bounds:
        out = F.when(c >= F.lit(least), F.lit(int(cell))).otherwise(out)
    return F.when(c.isNull(), 0).otherwise(out).cast("int")


def hilbert_key(*cells: Column, bits: int = BITS) -> Column:
    @F.pandas_udf("long")
    def key(*columns: pd.Series) -> pd.Series:
        return pd.Series(hilbert_index([c.to_numpy() for c in columns], bits))

    return key(*cells)


def assign_shards(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text", names: tuple[str, ...] = ("lang", "source"), bits: int = BITS) -> DataFrame:
    """``(id, size, text_crc32, law, shard, slot, grown_shard)``: rows sorted along the curve and cut by count.

    The law is ``rows``: with N rows, shard s takes the rows of rank floor(sN/k) up to floor((s+1)N/k), so counts differ
    by one at most, and ``slot`` is the rank inside the shard. ``size`` is the text's UTF-8 bytes plus 8; null texts
    have none. The dimensions are the size and the columns of ``names``, each cut into cells of nearly equal numbers of
    rows in the order of its values, so that a cell is an interval of values. Inside a cell of the curve rows go by the
    names, then size, id and checksum; repeated rows fill neighbouring slots. Columns of ``names`` that the table lacks
    are left out; with fewer rows than shards some shards are empty. Only ids, names, sizes, checksums and curve places
    are sorted, never texts.
    """
    text = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    named = [F.col(c).cast("string") for c in names if c in docs.columns]
    keys = [f"_k{i}" for i in range(len(named))]
    slim = docs.select(F.col(id_col).alias(id_col), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), *[c.alias(k) for c, k in zip(named, keys, strict=True)])
    slim = materialize(slim, "sizes")
    cells = [quantile_cell(F.col(c), quantile_bounds(slim, c, 1 << bits)) for c in (*keys, "size")]
    placed = slim.withColumn("_curve", hilbert_key(*cells, bits=bits))
    ranked = with_rank(placed, ["_curve", *keys, "size", id_col, "text_crc32"])
    total = ranked.count()
    # the largest shard whose first rank, floor(shard * total / shards), is not above the rank
    shard = F.expr(f"((rank + 1) * {shards} - 1) div {max(total, 1)}")
    placed = ranked.withColumn("shard", shard.cast("int"))
    first = F.expr(f"(cast(shard as bigint) * {max(total, 1)}) div {shards}")
    return placed.select(id_col, "size", "text_crc32", F.lit("rows").alias("law"), "shard", (F.col("rank") - first).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, id_col: str = "doc_id", **options) -> DataFrame:
    """Write ``docs`` as Parquet in one folder for each shard, in slot order, and return the assignment.

    Ids must be unique here, since rows meet their place by id. The shard folders of a run come from ``shards`` tasks
    at least; a shard larger than a task is split over files by its slots.
    """
    placed = assign_shards(docs, shards, id_col, **options)
    joined = docs.join(placed.select(id_col, "shard", "slot"), id_col)
    joined.repartitionByRange(shards, "shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    return placed


def op6_sharding(spark, sf_dir: str) -> DataFrame:
    return assign_shards(spark.read.parquet(f"{sf_dir}/documents.parquet"))
