"""What the operators of this subpackage share: shared scratch storage, exact ranks, connected components."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: White space that separates words everywhere in this subpackage.
SPACE = r"[\x20\x09-\x0D]+"

#: By application, the temporary folder where no shared one is named.
_OWN: dict[str, str | None] = {}
#: Scratch tables written and not yet dropped, in order.
_TABLES: list[str] = []


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables: ``spark.checkpoint.dir``.

    Where that is unset, a local session gets a temporary folder; on a cluster that is an error, since executors and
    driver share no temporary folder.
    """
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = _OWN.setdefault(spark.sparkContext.applicationId, None) or "file://" + tempfile.mkdtemp(prefix="grove-scratch-")
        _OWN[spark.sparkContext.applicationId] = root
    return root.rstrip("/")


def materialize(df: DataFrame, what: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared scratch folder and read it back.

    The result has no lineage above the files, so a lost executor never recomputes what lies before, and every later
    reader sees the same rows in the same files.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/grove/{what}-{uuid.uuid4().hex}"
    schema = df.schema
    writer = df.write.mode("error")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    _TABLES.append(path)
    out = spark.read.schema(schema).parquet(path)
    out._scratch_path = path
    return out


def delete_path(spark: SparkSession, path: str) -> None:
    """Delete a folder through the file system that its path names."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def drop_table(df: DataFrame) -> None:
    """Delete the files of a table that ``materialize`` gave; nothing may read it afterwards."""
    path = df._scratch_path
    delete_path(df.sparkSession, path)
    if path in _TABLES:
        _TABLES.remove(path)


@contextmanager
def scratch_scope(spark: SparkSession) -> Iterator[None]:
    """Delete the scratch tables written inside the block at its end: what is needed later must be stored elsewhere by then."""
    before = len(_TABLES)
    try:
        yield
    finally:
        for path in _TABLES[before:]:
            delete_path(spark, path)
        del _TABLES[before:]


def with_rank(df: DataFrame, order: list[str], group: Column | None = None, parts: int | None = None) -> DataFrame:
    """Add ``rank``: the exact 0-based position in ``order``, inside each value of ``group`` if given.

    No task holds a whole group: rows are range-partitioned by ``order`` (whose first columns must be the group's), the
    sorted rows are written once, and a table with one row for each (partition, group) carries the offsets. ``order``
    must end in columns that leave only ties whose order does not matter.
    """
    spark = df.sparkSession
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = df.repartitionByRange(n, *order).sortWithinPartitions(*order)
    placed = placed.withColumn("_at", F.monotonically_increasing_id())
    placed = materialize(placed.withColumn("_g", group if group is not None else F.lit(0)), "ranked")
    placed = placed.withColumn("_part", F.shiftright("_at", 33))
    blocks = placed.groupBy("_g", "_part").agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_first"))
    before = Window.partitionBy("_g").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = blocks.select("_g", "_part", "_first", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    joined = placed.join(offsets, ["_g", "_part"])
    return joined.withColumn("rank", F.col("_before") + F.col("_at") - F.col("_first")).drop("_g", "_part", "_first", "_before", "_at")


def connected_components(edges: DataFrame, max_rounds: int = 40) -> DataFrame:
    """``(id, root)`` for every id of ``edges(a, b)``; root is the smallest id of the component.

    Alternating large-star and small-star rounds: each is a grouped minimum and a join, so that no group is collected
    and a star of any size is linear work (the rows of one centre are 16 bytes each; Spark splits a join partition that
    a centre makes too large). The links of a round are deleted when the next round's are written. Ends when a round changes nothing (logarithmically many rounds in practice);
    raises beyond ``max_rounds`` rather than return components that are not final.
    """
    now = materialize(edges.filter("a <> b").selectExpr("greatest(a, b) a", "least(a, b) b").distinct(), "links")
    last = before = None
    for _ in range(max_rounds):
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("low")).select("a", F.least("a", "low").alias("low"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("low").alias("b")).filter("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("low"))
        pairs = large.join(least, "a")
        small = pairs.filter("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b")).union(least.select("a", F.col("low").alias("b")))
        last, now = now, materialize(small.filter("a <> b").distinct(), "links")
        drop_table(last)
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == before:
            break
        before = mark
    else:
        raise RuntimeError(f"components not final after {max_rounds} rounds")
    roots = now.select("b").distinct().select(F.col("b").alias("id"), F.col("b").alias("root"))
    return now.select(F.col("a").alias("id"), F.col("b").alias("root")).union(roots)
