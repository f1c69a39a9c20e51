import datetime

from pyspark.sql import functions as F

from grove.functions import columns as C
from grove.functions.registry import register
from grove.sources.html import html_trees
from grove.sources.nodes import trees_from_literals
from grove.streaming import patterns as S

T0 = datetime.datetime(2024, 1, 1)
EVENT = "event_id long, ts timestamp, user_id long, event_type string, props string"


def write(spark, path, rows):
    spark.createDataFrame([(i, T0 + datetime.timedelta(minutes=m), u, k, '{"k": 1}') for i, m, u, k in rows], EVENT).coalesce(1).write.mode("append").parquet(path)


def test_late_rows_are_dropped(spark, tmp_path):
    src, out, ck = (str(tmp_path / x) for x in ("in", "out", "ck"))
    write(spark, src, [(1, 0, 1, "a"), (2, 10, 1, "a")])
    S.run_to_files(S.event_windows(S.read(spark, src), "1 hour", late="1 hour"), out, ck)
    write(spark, src, [(3, 300, 1, "a")])
    S.run_to_files(S.event_windows(S.read(spark, src), "1 hour", late="1 hour"), out, ck)
    write(spark, src, [(4, 20, 1, "a"), (5, 600, 1, "a")])  # the first is hours late
    S.run_to_files(S.event_windows(S.read(spark, src), "1 hour", late="1 hour"), out, ck)
    got = {r.start_s: r.n for r in spark.read.parquet(out).collect()}
    assert got[int(T0.replace(tzinfo=datetime.timezone.utc).timestamp())] == 2


def test_repeated_events_count_once(spark, tmp_path):
    src = str(tmp_path / "in")
    write(spark, src, [(1, 0, 1, "a"), (1, 0, 1, "a"), (2, 1, 1, "b")])
    got = S.run(S.distinct_events(S.read(spark, src)).select("event_id"), "append")
    assert sorted(r.event_id for r in got.collect()) == [1, 2]


def test_sessions_become_trees(spark, tmp_path):
    src = str(tmp_path / "in")
    write(spark, src, [(1, 0, 7, "view"), (2, 20, 7, "click"), (3, 90, 7, "view"), (4, 5, 8, "view")])
    trees = S.run(S.session_trees(S.read(spark, src))).persist()
    assert {r.doc_id: r.labels for r in trees.collect()} == {1: ["session", "view", "k", "click", "k"], 3: ["session", "view", "k"], 4: ["session", "view", "k"]}
    got = {r.code: r.doc_count for r in S.document_counts(trees, ["0:session 1:view", "0:session 1:view 1:click", "0:session 1:click 1:view"]).collect()}
    assert got == {"0:session 1:view": 3, "0:session 1:view 1:click": 1}


def test_state_goes_on_between_runs(spark, tmp_path):
    src = str(tmp_path / "in")
    write(spark, src, [(1, 0, 7, "a"), (2, 1, 7, "a"), (3, 2, 7, "b"), (4, 0, 8, "b")])
    got = {r.user_id: (r.events, r.repeats) for r in S.run(S.running_counts(S.read(spark, src)), "update").collect()}
    assert got == {7: (3, 1), 8: (1, 0)}


def test_sql_functions(spark):
    register(spark)
    rows = spark.sql("SELECT n.pre, n.label FROM (SELECT 1L AS id, '<p>a<b>c' AS h) t, LATERAL html_nodes(t.id, t.h) n").collect()
    assert [tuple(r) for r in sorted(rows)] == [(0, "p"), (1, "#text"), (2, "b"), (3, "#text")]
    one = spark.sql("SELECT tree_matches(array(0, 1, 1), array('r', 'a', 'b'), '0:r 1:a 1:b') AS n, render_pattern('0:r 1:a') AS t").first()
    assert (one.n, one.t) == (1, "{r: {a}}")


def test_column_functions(spark):
    nodes = trees_from_literals(spark, {0: ("r", [("a", ["b", "c"]), "d"])})
    a, b = nodes.filter("label = 'b'").select(F.col("path").alias("x")), nodes.filter("label IN ('c', 'd')").select("label", F.col("path").alias("y"))
    assert {r.label: r.n for r in a.crossJoin(b).select("label", C.lca_depth(F.col("x"), F.col("y")).alias("n")).collect()} == {"c": 1, "d": 0}
    assert [r.p for r in nodes.orderBy("pre").select(C.nth_parent(F.col("path"), 1).alias("p")).collect()] == [None, 0, 1, 1, 0]
    r = spark.createDataFrame([("0:a%20b 1:c%3A",)], "code string").select(C.pattern_size(F.col("code")), C.pattern_depth(F.col("code")), C.code_labels(F.col("code"))).first()
    assert tuple(r) == (2, 1, ["a b", "c:"])


def test_html_of_null_and_blank_pages(spark):
    pages = spark.createDataFrame([(1, None), (2, " "), (3, "x")], "page_id long, html string")
    assert [(r.doc_id, r.label) for r in html_trees(pages).collect()] == [(3, "#text")]


def test_distinct_events_keep_every_pair_and_stay_off_the_driver(spark, tmp_path):
    import __spark_entry__ as entry

    rows = [(1, 0, 1, "a"), (1, 0, 1, "a"), (1, 900, 1, "b"), (2, 1, 1, "b"), (1, 2000, 1, "a")]
    write(spark, str(tmp_path / "events.parquet"), rows)
    got = entry.queries()["stream_distinct"](spark, str(tmp_path))
    assert sorted(map(tuple, got.collect())) == [(1, "a"), (1, "b"), (2, "b")]
    assert all("shared" in f or "stream-" in f for f in got.inputFiles()) and got.inputFiles()  # a memory table has no files


def test_sessions_open_at_the_end_are_counted_from_files(spark, tmp_path):
    rows = [(1, 0, 7, "view"), (2, 20, 7, "click"), (3, 600, 7, "view"), (4, 610, None, "view"), (5, 595, 8, "view"), (6, 625, 8, "click")]
    write(spark, str(tmp_path / "in"), rows)
    trees = S.run_closed(S.read(spark, str(tmp_path / "in")), S.session_trees)
    want = {1: ["session", "view", "k", "click", "k"], 3: ["session", "view", "k"], 4: ["session", "view", "k"], 5: ["session", "view", "k", "click", "k"]}
    assert {r.doc_id: r.labels for r in trees.collect()} == want
    assert trees.inputFiles()  # not in the driver's memory
    assert {r.doc_id: r.labels for r in S.run(S.session_trees(S.read(spark, str(tmp_path / "in")))).collect()} == want
