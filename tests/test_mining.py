import random

import pytest

from grove.functions.pattern import Pattern, all_patterns
from grove.operators import analysis, baselines, match
from grove.operators.expand import VARIANTS
from grove.operators.levelwise import TooManyPatterns, mine
from grove.operators.support import min_count, totals
from grove.plans.queries import TOYS
from grove.sources.nodes import trees_from_literals


def key(run):
    return sorted((f.pattern.code, f.occ_count, f.doc_count) for f in run.patterns)


def random_trees(seed, docs=8, labels="AB"):
    r = random.Random(seed)

    def tree(n):
        kids, n = [], n - 1
        while n > 0:
            m = r.randint(1, n)
            kids.append(tree(m))
            n -= m
        return (r.choice(labels), kids)

    return {i: tree(r.randint(1, 8)) for i in range(docs)}


def opened(tree):
    out = []

    def walk(t, p):
        label, kids = (t, ()) if isinstance(t, str) else t
        out.append((label, p))
        me = len(out) - 1
        for k in kids:
            walk(k, me)

    walk(tree, None)
    return out


def brute(trees, least, measure, max_size):
    labels = sorted({x for t in trees.values() for x, _ in opened(t)})
    found = []
    for k in range(1, max_size + 1):
        for t in all_patterns(labels, k):
            roots = [len(match.match_local(opened(x), t)["root"]) for x in trees.values()]
            occ, doc = sum(roots), sum(r > 0 for r in roots)
            if (occ if measure == "occ" else doc) >= least:
                found.append((t.code, occ, doc))
    return sorted(found)


@pytest.mark.parametrize("toy, size", [("toy1", 8), ("toy2", 9)])
def test_worked_example(spark, toy, size):
    nodes = trees_from_literals(spark, TOYS[toy])
    run = mine(nodes, "0.5", "doc")
    docs = {f.pattern.code: f.doc_count for f in run.patterns}
    want = {"0:A": 4, "0:B": 3, "0:C": 4, "0:C 1:A": 3, "0:C 1:B": 3, "0:A 1:C": 4, "0:A 1:B": 2, "0:C 1:A 2:C": 2}
    if toy == "toy2":
        want["0:A 1:C 1:B"] = 2
    assert docs == want and len(docs) == size and run.complete
    assert totals(nodes).nodes == 22


@pytest.mark.parametrize("toy", list(TOYS))
@pytest.mark.parametrize(
    "code, want",
    [("0:C 1:A", {4, 11, 20}), ("0:C 1:B", {3, 9, 15}), ("0:C 1:C", {21}), ("0:C 1:A 2:B", {6}), ("0:C 1:A 2:C", {5, 12}), ("0:C 1:A 1:C", {21}), ("0:C 1:B 1:A", {4}), ("0:C 1:A 1:A", set())],
)
def test_rightmost_lists(spark, toy, code, want):
    starts = [2, 7, 13, 18]
    nodes = trees_from_literals(spark, TOYS[toy])
    t = Pattern.from_code(code)
    got = {starts[r.doc_id] + r.path[-1] for r in match.rightmost_occurrences(nodes, t).collect()}
    assert got == want == {starts[r.doc_id] + r.node for r in match.lists_from_scratch(nodes, t).collect()}


@pytest.mark.parametrize("seed", range(3))
def test_variants_and_baselines_agree_with_brute_force(spark, seed):
    trees = random_trees(seed)
    nodes = trees_from_literals(spark, trees).persist()
    total = totals(nodes)
    least = min_count("0.1", total.nodes)
    want = brute(trees, least, "occ", 4)
    for v in VARIANTS if seed == 0 else ("basic", "full"):
        assert key(mine(nodes, "0.1", "occ", v, 4)) == want, v
    assert key(mine(nodes, "0.25", "doc", "full", 4)) == brute(trees, 2, "doc", 4)
    run, growth = baselines.mine_any_position(nodes, "0.1", "occ", 4)
    assert key(run) == want and all(a >= b for a, b in zip(growth.generated, growth.distinct, strict=True))
    assert key(baselines.mine_full_embeddings(nodes, "0.1", "occ", 4)[0]) == want
    if seed == 0:
        assert key(baselines.mine_generate_test(nodes, "0.1", 3, "occ")) == [x for x in want if x[0].count(" ") < 3]
    codes = {c: n for c, n, _ in want}
    for c in codes:  # no pattern is more frequent than one inside it
        t = Pattern.from_code(c)
        for i in range(t.size):
            if s := t.without(i):
                assert codes[s.code] >= codes[c]


def test_repeated_anchors_out_of_list_order(spark):
    """Nested equal labels: the preorder of the leaves visits an anchor, leaves it and comes back."""
    trees = {0: ("A", [("A", ["A"]), "A", "A"])}
    nodes = trees_from_literals(spark, trees)
    assert key(mine(nodes, "0.01", "occ", "full", 4)) == key(mine(nodes, "0.01", "occ", "basic", 4)) == brute(trees, 1, "occ", 4)


def test_wide_document_stays_linear(spark):
    nodes = trees_from_literals(spark, {0: ("r", ["a"] * 1000)})
    full = mine(nodes, "0.0005", "occ", "full", 3).stages
    basic = mine(nodes, "0.0005", "occ", "basic", 3).stages
    assert full[2][6] < 1000 < 400_000 < basic[2][6]


def test_gaps_levels_and_order(spark):
    nodes = trees_from_literals(spark, {0: ("r", ["a", "b", "c"]), 1: ("r", [("x", ["a"])])})
    docs = lambda c: match.document_occurrences(nodes, Pattern.from_code(c)).count()
    assert docs("0:r 1:a 1:c") == 1 and docs("0:r 1:c 1:a") == 0 and docs("0:r 1:a 2:b") == 0 and docs("0:r 1:x 2:a") == 1


def test_thresholds_are_exact(spark):
    assert min_count("0.02", 14_604) == 293 and min_count(0.5, 4) == 2 and min_count("1", 7) == 7
    for bad in (0, "-0.1", 1.01):
        with pytest.raises(ValueError):
            min_count(bad, 10)
    nodes = trees_from_literals(spark, {i: "a" if i < 4 else "b" for i in range(9)})
    assert [f.pattern.code for f in mine(nodes, "0.4").patterns] == ["0:a", "0:b"]
    assert [f.pattern.code for f in mine(nodes, "0.41").patterns] == ["0:b"]
    assert [f.pattern.code for f in mine(nodes, "0.5", count_virtual_root=False).patterns] == ["0:b"]


def test_empty_single_and_limits(spark):
    empty = trees_from_literals(spark, {})
    assert mine(empty, "0.5").patterns == [] and mine(empty, "0.5").result.count() == 0
    assert key(mine(trees_from_literals(spark, {3: "a"}), "0.5")) == [("0:a", 1, 1)]
    with pytest.raises(TooManyPatterns):
        mine(trees_from_literals(spark, {0: ("a", ["b", "c", "d"])}), "0.01", max_patterns=5)


def test_partitions_ids_and_storage_change_nothing(spark):
    trees = random_trees(5)
    a = mine(trees_from_literals(spark, trees), "0.1", max_size=3)
    b = mine(trees_from_literals(spark, {1000 - k: t for k, t in trees.items()}).repartition(7), "0.1", max_size=3, partitions=3, storage="cache")
    assert key(a) == key(b)


@pytest.mark.parametrize("variant", ["basic", "full"])
def test_layouts_agree_and_giants_are_split(spark, variant):
    trees = random_trees(7) | {99: ("A", [("B", ["A", "B"])] * 60)}
    nodes = trees_from_literals(spark, trees)
    by_doc = mine(nodes, "0.05", "occ", variant, 3, layout="document")
    spread = mine(nodes, "0.05", "occ", variant, 3, layout="anchor")
    auto = mine(nodes, "0.05", "occ", variant, 3, partitions=16, split_above=50)
    assert key(by_doc) == key(spread) == key(auto)
    assert (by_doc.layout, spread.layout, auto.layout) == ("document", "anchor", "anchor")
    assert mine(nodes, "0.05", "occ", variant, 2).layout == "document"
    with pytest.raises(ValueError):
        mine(nodes, "0.05", layout="other")


def test_many_patterns_at_once(spark):
    nodes = trees_from_literals(spark, random_trees(2))
    run = mine(nodes, "0.05", "occ", "full", 4)
    counts = match.count_all(nodes, [f.pattern for f in run.patterns] + [Pattern.from_code("0:Z 1:A")])
    assert counts == {f.pattern.code: (f.occ_count, f.doc_count) for f in run.patterns} | {"0:Z 1:A": (0, 0)}
    some = [f.pattern for f in run.patterns if f.pattern.size == 3][:2]
    assert match.count_all(nodes, some) == {t.code: counts[t.code] for t in some}


def test_maximal_and_bound(spark):
    run = mine(trees_from_literals(spark, TOYS["toy1"]), "0.5", "doc")
    assert {r.code for r in analysis.maximal_patterns(run).collect()} == {"0:B", "0:A 1:C", "0:A 1:B", "0:C 1:B", "0:C 1:A 2:C"}
    assert {r.code for r in analysis.maximal_patterns(run, "subtree").collect()} == {"0:A 1:B", "0:C 1:B", "0:C 1:A 2:C"}
    r = analysis.candidate_bound(run, 3).first()
    assert 0 < r.candidates and r.bound == 3 * 3 * (1 + 2 + 2 + 2 + 3)


def test_no_exchange_between_scan_and_anchors(spark):
    """Anchors meet children without a shuffle once both are partitioned by document."""
    from grove.operators.expand import anchors, children_of, scan_siblings, unique_anchors
    from grove.operators.levelwise import settings
    from pyspark.sql import functions as F

    with settings(spark, **{"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.enabled": "false"}):
        nodes = trees_from_literals(spark, random_trees(1)).repartition(4, "doc_id").persist()
        kids = children_of(nodes).repartition(4, "doc_id").persist()
        occ = nodes.select(F.lit(0).alias("pattern_id"), "doc_id", F.array("pre").alias("path"))
        plan = scan_siblings(unique_anchors(anchors(occ)), kids)._jdf.queryExecution().executedPlan()

        def exchanges(p):
            name = p.nodeName()
            if "InMemoryTableScan" in name:
                return 0
            kids_ = p.children()
            return ("Exchange" in name) + sum(exchanges(kids_.apply(i)) for i in range(kids_.size()))

        assert exchanges(plan) == 0


def test_whole_conversations_go_beyond_the_bounded_query(spark):
    import __spark_entry__ as entry

    got = entry.queries()["mine_doc_full_conv_whole"](spark, "/root/testdata/sf0.01").collect()
    assert len(got) == 22 and max(r["size"] for r in got) == 6
    assert [sum(r["size"] == k for r in got) for k in range(1, 6)] == [3, 2, 4, 7, 5]  # FIXTURES, T-CONV doc 50 %


def test_labels_bound_the_class_and_old_levels_are_dropped(spark):
    nodes = trees_from_literals(spark, TOYS["toy1"])
    run = mine(nodes, "0.25", "doc", labels=["A", "C"])
    want = [x for x in key(mine(nodes, "0.25", "doc")) if "B" not in x[0]]
    assert key(run) == want and run.totals == totals(nodes)
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("grove_level")]


def test_giant_document_has_the_nodes_of_all(spark):
    from grove.plans.workloads import giant_document

    trees = {1: ("d", ["a", ("b", ["c"])]), 2: ("d", []), 3: ("d", [("b", ["c", "c"]), "a"])}
    want = trees_from_literals(spark, {0: ("d", ["a", ("b", ["c"]), ("b", ["c", "c"]), "a"])})
    columns = ["doc_id", "pre", "parent", "label", "path"]
    assert sorted(map(str, giant_document(trees_from_literals(spark, trees)).select(*columns).collect())) == sorted(map(str, want.select(*columns).collect()))


def test_pieces_give_the_patterns_of_the_giant_document_without_a_shuffle_of_nodes(spark, monkeypatch):
    import random

    from grove.operators import pieces as P
    from grove.plans.workloads import giant_document
    from grove.sources.relational import number_arrays

    rng, rows = random.Random(5), []
    for i in range(40):
        depths, labels = [0], ["top"]
        for _ in range(rng.randint(0, 14)):
            depths.append(rng.randint(1, depths[-1] + 1))
            labels.append(rng.choice("abc"))
        rows.append((i, depths, labels))
    frame = spark.createDataFrame(rows, "doc_id long, depths array<int>, labels array<string>").repartition(3)
    whole = giant_document(number_arrays(frame)).persist()
    counts = lambda run: sorted((f.pattern.code, f.occ_count, f.doc_count, f.occ_rows) for f in run.patterns)
    for sigma, size, limit in (("0.02", 5, 400_000), ("0.05", None, 20), ("0.3", None, 1)):
        monkeypatch.setattr(P, "CHUNK", limit)
        got, want = P.mine_pieces(frame, sigma, size), mine(whole, sigma, "occ", "full", size, layout="anchor")
        assert got.layout == "pieces" and got.totals == want.totals and got.least == want.least and got.complete == want.complete
        assert counts(got) == counts(want) and len(got.patterns) > 1 + (sigma != "0.3")
    # a root that is frequent: its patterns span pieces
    small = spark.createDataFrame([(1, [0, 1], ["a", "b"]), (2, [0, 1], ["a", "c"])], frame.schema)
    run = P.mine_pieces(small, "0.25")
    assert run.layout == "anchor" and "0:a 1:b 1:c" in [f.pattern.code for f in run.patterns]


def test_giant_document_is_mined_in_pieces(spark):
    from grove.plans.workloads import w09_giant

    run = w09_giant(spark, "/root/testdata/sf0.001")
    assert run.layout == "pieces" and run.max_stage == 3  # the anchor layout wrote every node and level to disk several times
