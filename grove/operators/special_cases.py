"""Item sets and sequences as flat trees, and Spark's own miners' results in the same codes."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth, PrefixSpan
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions import columns as C
from grove.sources.relational import number_arrays


def itemsets_as_trees(sets: DataFrame, id_col: str, items_col: str, root: str = "set") -> DataFrame:
    """A root with the set's distinct items in their order as children: sub-patterns are exactly the subsets."""
    items = F.array_sort(F.array_distinct(items_col))
    return number_arrays(sets.select(F.col(id_col).alias("doc_id"), F.concat(F.array(F.lit(0)), F.transform(items, lambda _: F.lit(1))).alias("depths"), F.concat(F.array(F.lit(root)), items).alias("labels")))


def _codes(items: DataFrame, root: str) -> DataFrame:
    code = F.concat(F.lit(f"0:{root} 1:"), F.array_join(F.transform("items", C.escaped), " 1:"))
    return items.select(code.alias("code"), (F.size("items") + 1).alias("size"), F.col("freq").alias("doc_count"))


def itemsets_by_fpgrowth(sets: DataFrame, items_col: str, sigma: float, root: str = "set") -> DataFrame:
    found = FPGrowth(itemsCol="items", minSupport=sigma).fit(sets.select(F.array_distinct(items_col).alias("items"))).freqItemsets
    return _codes(found.select(F.array_sort("items").alias("items"), "freq"), root)


def sequences_by_prefixspan(sequences: DataFrame, items_col: str, sigma: float, max_length: int, root: str) -> DataFrame:
    slim = sequences.select(F.transform(items_col, lambda x: F.array(x)).alias("sequence"))
    found = PrefixSpan(minSupport=sigma, maxPatternLength=max_length).findFrequentSequentialPatterns(slim)
    return _codes(found.select(F.flatten("sequence").alias("items"), "freq"), root)
