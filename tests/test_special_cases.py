"""Item sets and sequences are trees of depth one: Spark's own miners must agree."""

from pyspark.ml.fpm import FPGrowth, PrefixSpan

from grove.operators.levelwise import mine
from grove.sources.nodes import trees_from_literals


def test_itemsets(spark):
    sets = [["a", "b", "c"], ["a", "c"], ["b", "c", "d"], ["a", "b", "c", "d"]]
    nodes = trees_from_literals(spark, {i: ("set", s) for i, s in enumerate(sets)})
    ours = {tuple(x for _, x in f.pattern.nodes[1:]): f.doc_count for f in mine(nodes, "0.5", "doc").patterns if f.pattern.nodes[0][1] == "set" and f.pattern.size > 1}
    df = spark.createDataFrame([(s,) for s in sets], "items array<string>")
    theirs = {tuple(sorted(r["items"])): r.freq for r in FPGrowth(minSupport=0.5).fit(df).freqItemsets.collect()}
    assert ours == theirs


def test_sequences(spark):
    seqs = [["u", "a", "u"], ["u", "u"], ["s", "u", "a"], ["a", "u"]]
    nodes = trees_from_literals(spark, {i: ("seq", s) for i, s in enumerate(seqs)})
    ours = {tuple(x for _, x in f.pattern.nodes[1:]): f.doc_count for f in mine(nodes, "0.5", "doc").patterns if f.pattern.nodes[0][1] == "seq" and f.pattern.size > 1}
    df = spark.createDataFrame([([[x] for x in s],) for s in seqs], "sequence array<array<string>>")
    theirs = {tuple(x[0] for x in r.sequence): r.freq for r in PrefixSpan(minSupport=0.5).findFrequentSequentialPatterns(df).collect()}
    assert ours == theirs
