"""Baselines: full matchings instead of rightmost lists, growth at any position, and generate-and-test."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern, all_patterns
from grove.operators.levelwise import Found, MiningRun, TooManyPatterns
from grove.operators.support import label_counts, min_count, totals


def insertions(t: Pattern) -> list[tuple[int, int | None, int | None, int, int]]:
    """Every place for a new leaf: parent place, left and right sibling's places, preorder place, and depth."""
    up, out = t.parents(), []
    for i in range(t.size):
        kids = [j for j in range(t.size) if up[j] == i]
        end = next((j for j in range(i + 1, t.size) if t.nodes[j][0] <= t.nodes[i][0]), t.size)
        for s in range(len(kids) + 1):
            left, right = kids[s - 1] if s else None, kids[s] if s < len(kids) else None
            out.append((i, left, right, right if right is not None else end, t.nodes[i][0] + 1))
    return out


@dataclass
class Growth:
    """Counts of one level: candidates made, and how many were different."""

    generated: list[int] = field(default_factory=list)
    distinct: list[int] = field(default_factory=list)


def _grow(emb: DataFrame, children: DataFrame, places: list[tuple[int, int, int | None, int | None, int]]) -> DataFrame:
    """``(pattern_id, q, i, label, doc_id, emb)``: each matching with one more node at each of the places."""
    spark = emb.sparkSession
    table = spark.createDataFrame(places, "pattern_id long, i int, l int, r int, q int")
    a = emb.join(F.broadcast(table), "pattern_id")
    lo = F.when(F.col("l").isNull(), F.lit(-1)).otherwise(F.get("emb", F.col("l")))
    hi = F.when(F.col("r").isNull(), F.lit(2**31 - 1)).otherwise(F.get("emb", F.col("r")))
    a = a.select("pattern_id", "i", "q", F.col("doc_id").alias("a_doc"), "emb", F.get("emb", F.col("i")).alias("anchor"), lo.alias("lo"), hi.alias("hi"))
    on = (a["a_doc"] == children["doc_id"]) & (a["anchor"] == children["parent"]) & (children["pre"] > a["lo"]) & (children["pre"] < a["hi"])
    grown = F.concat(F.slice("emb", F.lit(1), F.col("q")), F.array("pre"), F.slice("emb", F.col("q") + 1, F.greatest(F.size("emb") - F.col("q"), F.lit(0))))
    return a.join(children.select("doc_id", "parent", "pre", "label"), on).select("pattern_id", "q", "i", "label", "doc_id", grown.alias("emb"))


def _insert(t: Pattern, q: int, i: int, label: str) -> Pattern:
    return Pattern((*t.nodes[:q], (t.nodes[i][0] + 1, label), *t.nodes[q:]))


def mine_full_embeddings(nodes: DataFrame, sigma, measure: str = "occ", max_size: int | None = None, anywhere: bool = False, max_patterns: int = 10_000) -> tuple[MiningRun, Growth]:
    """Frequent patterns from lists of whole matchings, which can be exponential in the pattern's size.

    With ``anywhere`` a pattern grows by a leaf at every position instead of the rightmost branch only, so that a pattern
    comes from several others and copies are removed afterwards; ``Growth`` has how many there were.
    """
    spark = nodes.sparkSession
    run, growth = MiningRun(spark, totals(nodes), 0), Growth()
    run.least = min_count(sigma, run.totals.of(measure))
    slim = nodes.select("doc_id", "pre", "parent", "label").repartition("doc_id").persist(StorageLevel.MEMORY_AND_DISK)
    kept = [slim]
    try:
        enough = F.col(f"{measure}_count") >= run.least
        first = sorted(label_counts(slim).filter(enough).collect(), key=lambda r: r["label"])
        level = [Found(Pattern(((0, r["label"]),)), r["occ_count"], r["doc_count"], r["occ_count"]) for r in first]
        run.patterns += level
        ids = spark.createDataFrame([(i, f.pattern.nodes[0][1]) for i, f in enumerate(level)], "pattern_id long, label string")
        emb = slim.join(F.broadcast(ids), "label").select("pattern_id", "doc_id", F.array("pre").alias("emb"))
        children = slim.filter("parent IS NOT NULL")
        k = 1
        while level and (max_size is None or k < max_size):
            places = []
            for n, f in enumerate(level):
                branch = set(f.pattern.rightmost_branch())
                spots = insertions(f.pattern)
                if not anywhere:
                    spots = [s for s in spots if s[0] in branch and s[2] is None and s[3] == f.pattern.size]
                places += [(n, i, left, right, q) for i, left, right, q, _ in spots]
            grown = _grow(emb, children, places).persist(StorageLevel.MEMORY_AND_DISK)
            kept.append(grown)
            keys = grown.select("pattern_id", "q", "i", "label").distinct().limit(max_patterns + 1).collect()
            if len(keys) > max_patterns:
                raise TooManyPatterns("more candidates than max_patterns")
            codes = {(r["pattern_id"], r["q"], r["i"], r["label"]): _insert(level[r["pattern_id"]].pattern, r["q"], r["i"], r["label"]) for r in keys}
            distinct = sorted(set(codes.values()), key=lambda t: t.code)
            number = {t: j for j, t in enumerate(distinct)}
            growth.generated.append(len(codes))
            growth.distinct.append(len(distinct))
            if not distinct:
                break
            named = spark.createDataFrame([(*key, number[t]) for key, t in codes.items()], "pattern_id long, q int, i int, label string, new_id long")
            merged = grown.join(F.broadcast(named), ["pattern_id", "q", "i", "label"]).select(F.col("new_id").alias("pattern_id"), "doc_id", "emb")
            merged = (merged.distinct() if anywhere else merged).persist(StorageLevel.MEMORY_AND_DISK)
            kept.append(merged)
            roots = merged.groupBy("doc_id", "pattern_id", F.col("emb")[0].alias("root")).agg(F.count(F.lit(1)).alias("rows"))
            docs = roots.groupBy("doc_id", "pattern_id").agg(F.count(F.lit(1)).alias("roots"), F.sum("rows").alias("rows"))
            counts = docs.groupBy("pattern_id").agg(F.sum("roots").alias("occ_count"), F.count(F.lit(1)).alias("doc_count"), F.sum("rows").alias("occ_rows"))
            rows = sorted(counts.filter(enough).collect(), key=lambda r: r["pattern_id"])
            level = [Found(distinct[r["pattern_id"]], r["occ_count"], r["doc_count"], r["occ_rows"]) for r in rows]
            run.patterns += level
            k += 1
            ids = spark.createDataFrame([(r["pattern_id"], j) for j, r in enumerate(rows)], "old_id long, pattern_id long")
            emb = merged.withColumnRenamed("pattern_id", "old_id").join(F.broadcast(ids), "old_id").select("pattern_id", "doc_id", "emb")
        run.complete = not level
    finally:
        for df in kept:
            df.unpersist()
    return run, growth


def mine_any_position(nodes: DataFrame, sigma, measure: str = "occ", max_size: int | None = None) -> tuple[MiningRun, Growth]:
    return mine_full_embeddings(nodes, sigma, measure, max_size, anywhere=True)


def mine_generate_test(nodes: DataFrame, sigma, max_size: int, measure: str = "occ", max_patterns: int = 5_000) -> MiningRun:
    """Enumerate every pattern over the data's labels up to ``max_size`` and test each, pruning nothing. For tiny inputs."""
    spark = nodes.sparkSession
    run = MiningRun(spark, totals(nodes), 0)
    run.least = min_count(sigma, run.totals.of(measure))
    slim = nodes.select("doc_id", "pre", "parent", "label").persist(StorageLevel.MEMORY_AND_DISK)
    labels = sorted(r["label"] for r in slim.select("label").distinct().limit(max_patterns).collect())
    children = slim.filter("parent IS NOT NULL")
    emb, before = None, {}
    for k in range(1, max_size + 1):
        patterns = list(all_patterns(labels, k))
        if len(patterns) > max_patterns:
            raise TooManyPatterns(f"{len(patterns)} patterns of size {k}")
        number = {t: j for j, t in enumerate(patterns)}
        if k == 1:
            ids = spark.createDataFrame([(number[t], t.nodes[0][1]) for t in patterns], "pattern_id long, label string")
            emb = slim.join(F.broadcast(ids), "label").select("pattern_id", "doc_id", F.array("pre").alias("emb"))
        else:
            places, names = set(), []
            for t in patterns:
                pred = t.predecessor()
                branch = pred.rightmost_branch()
                i = branch[t.rml_depth - 1]
                kids = [j for j in range(pred.size) if pred.parents()[j] == i]
                places.add((before[pred], i, kids[-1] if kids else None, None, pred.size))
                names.append((before[pred], i, t.nodes[-1][1], number[t]))
            named = spark.createDataFrame(names, "pattern_id long, i int, label string, new_id long")
            emb = _grow(emb, children, sorted(places, key=str)).join(F.broadcast(named), ["pattern_id", "i", "label"]).select(F.col("new_id").alias("pattern_id"), "doc_id", "emb")
        counts = emb.groupBy("pattern_id").agg(F.count_distinct("doc_id", F.col("emb")[0]).alias("occ_count"), F.count_distinct("doc_id").alias("doc_count"), F.count_distinct("doc_id", F.element_at("emb", -1)).alias("occ_rows"))
        for r in sorted(counts.filter(F.col(f"{measure}_count") >= run.least).collect(), key=lambda r: r["pattern_id"]):
            run.patterns.append(Found(patterns[r["pattern_id"]], r["occ_count"], r["doc_count"], r["occ_rows"]))
        before = number
    slim.unpersist()
    return run
