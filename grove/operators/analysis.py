"""What is derived from a run: maximal patterns, bounds, comparisons, enumeration counts, class scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern, all_patterns
from grove.operators.levelwise import MiningRun
from grove.operators.match import grow_all


def maximal_patterns(run: MiningRun, kind: str = "enumeration") -> DataFrame:
    """Frequent patterns without a frequent rightmost expansion (``enumeration``), or in no frequent pattern one node larger
    (``subtree``). Under a size cap every pattern of that size looks maximal; ``run.complete`` tells."""
    table = run.result
    if kind == "enumeration":
        larger = run.spark.createDataFrame([(f.pred,) for f in run.patterns if f.pred], "code string").distinct()
    elif kind == "subtree":
        below = {t.code for f in run.patterns for i in range(f.pattern.size) if (t := f.pattern.without(i))}
        larger = run.spark.createDataFrame([(c,) for c in sorted(below)], "code string")
    else:
        raise ValueError("kind must be enumeration or subtree")
    return table.join(larger, "code", "left_anti")


def candidate_bound(run: MiningRun, n_labels: int) -> DataFrame:
    """``(candidates, bound)``: positions times labels tried in all, and k l M with M the total size of maximal patterns."""
    tried = n_labels + sum((f.pattern.rml_depth + 1) * n_labels for f in run.patterns)
    last = {f.pred for f in run.patterns}
    total = sum(f.pattern.size for f in run.patterns if f.pattern.code not in last)
    return run.spark.createDataFrame([(tried, run.max_stage * n_labels * total)], "candidates long, bound long")


def enumerate_patterns(spark: SparkSession, labels: list[str], n: int) -> DataFrame:
    """``(size, code)``: every pattern of up to ``n`` nodes over ``labels``; made level by level on the driver, for small n."""
    return spark.createDataFrame([(k, t.code) for k in range(1, n + 1) for t in all_patterns(labels, k)], "size int, code string")


def enumerate_by_joins(labels: DataFrame, n: int) -> DataFrame:
    """The same as joins: each layer is the last one times its positions times ``labels(label)``."""
    layer = labels.select(F.lit(1).alias("size"), F.concat(F.lit("0:"), "label").alias("code"), F.lit(0).alias("depth"))
    out = layer
    for _ in range(n - 1):
        each = layer.withColumn("p", F.explode(F.sequence(F.lit(0), F.col("depth")))).crossJoin(F.broadcast(labels))
        deep = F.col("depth") - F.col("p") + 1
        layer = each.select((F.col("size") + 1).alias("size"), F.concat("code", F.lit(" "), deep.cast("string"), F.lit(":"), "label").alias("code"), deep.alias("depth"))
        out = out.union(layer)
    return out.select("size", "code")


def diff(result: DataFrame, expected: DataFrame) -> DataFrame:
    """``(code, side, got, want)`` where two ``(code, occ_count)`` tables differ; empty for equal ones."""
    both = result.select("code", F.col("occ_count").alias("got")).join(expected.select("code", F.col("occ_count").alias("want")), "code", "full_outer")
    side = F.when(F.col("want").isNull(), "extra").when(F.col("got").isNull(), "missing").when(F.col("got") != F.col("want"), "count")
    return both.withColumn("side", side).filter("side IS NOT NULL").select("code", "side", "got", "want")


def optimized_patterns(nodes: DataFrame, run: MiningRun, classes: DataFrame, top: int = 20) -> DataFrame:
    """The ``top`` of all frequent patterns by information gain about ``classes(doc_id, y)`` with y 0 or 1.

    All patterns are grown together, a level at a time, and only one pair of counts for each comes to the driver.
    """
    spark, found = nodes.sparkSession, []
    for level, occ in grow_all(nodes, [f.pattern for f in run.patterns]):
        by_class = occ.select("doc_id", "pattern_id").distinct().join(classes, "doc_id").groupBy("pattern_id").agg(F.count(F.lit(1)).alias("n1"), F.sum("y").alias("k1"))
        got = {r["pattern_id"]: (r["n1"], int(r["k1"] or 0)) for r in by_class.collect()}
        found += [(t.code, *got.get(i, (0, 0))) for i, t in level.items()]
    table = spark.createDataFrame(found, "code string, n1 long, k1 long")
    total = classes.join(nodes.select("doc_id").distinct(), "doc_id", "left_semi").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("k"))

    def entropy(k, n):
        q = k / n
        return F.when((n <= 0) | (k <= 0) | (k >= n), F.lit(0.0)).otherwise(-q * F.log2(q) - (1 - q) * F.log2(1 - q))

    n, k, n1, k1 = (F.col(c).cast("double") for c in ("n", "k", "n1", "k1"))
    gain = entropy(k, n) - n1 / n * entropy(k1, n1) - (n - n1) / n * entropy(k - k1, n - n1)
    scored = table.crossJoin(F.broadcast(total)).select("code", "n1", "k1", F.round(gain, 9).alias("gain"))
    return scored.orderBy(F.desc("gain"), "code").limit(top)


def top_patterns(result: DataFrame, n: int) -> DataFrame:
    """The ``n`` largest, then most frequent patterns; ties by code."""
    order = Window.partitionBy("size").orderBy(F.desc("occ_count"), "code")
    return result.withColumn("place", F.row_number().over(order)).orderBy(F.desc("size"), F.desc("occ_count"), "code").limit(n)


def rendered(run: MiningRun) -> list[str]:
    return [Pattern.from_code(f.pattern.code).render() for f in run.patterns]
