import pytest

from grove.sources import html, markup, nodes, relational, sinks


def nested(opened):
    kids = {}
    for i, (_, p) in enumerate(opened):
        kids.setdefault(p, []).append(i)
    show = lambda i: opened[i][0] + (f"({','.join(map(show, kids[i]))})" if i in kids else "")
    return ",".join(map(show, kids.get(None, [])))


@pytest.mark.parametrize(
    "text, want",
    [
        ("<p>a<p>b", "p(#text),p(#text)"),
        ("<ul><li>a<li>b<ul><li>c</ul></ul>", "ul(li(#text),li(#text,ul(li(#text))))"),
        ("<b>x<br>y</i></b>z", "b(#text,br,#text),#text"),
        ('<script>var t="</p>";</script><!-- <p> --><p>', "script(#text),p"),
        ("<DIV CLASS=a><img src='x'/> </div>", "div(img)"),
        ("1 < 2", "#text,#text,#text"),
        ("", ""),
    ],
)
def test_html_policy(text, want):
    assert nested(html.parse_html(text)) == want


def test_tokens_of_pages_without_ends():
    """The stepwise way gives what the one expression gives, and openings without an end cost linear time."""
    import random
    import time

    r = random.Random(2)
    parts = ["<!--", "-->", "<script>", "</script >", "<style a=1>", "</style>", "<p>", "</p", "<", ">", "x ", "<!d", "\n", "<SCRIPT", "</Script>"]
    for _ in range(400):
        page = "".join(r.choice(parts) for _ in range(r.randint(1, 30))) + r.choice(["", "<!--" * 20, "<a " * 20, "<script>" * 20, "<style>x" * 20])
        assert html.tokens(page) == html.TOKENS.findall(page), page
    began = time.monotonic()
    for opening in ("<!--", "<script>a", "<a ", "<style>"):
        assert len(html.tokens(opening * 50_000)) >= 50_000
    assert time.monotonic() - began < 20


def test_broken_rows_are_listed_or_end_the_job(spark):
    big = 2**53 + 1
    rows = spark.createDataFrame([(None, "<a/>"), (1, "<a><b/></a>"), (2, "<a>"), (big, "<c/>"), (4, "<d>" * 5000 + "</d>" * 5000), (5, None)], "id long, xml string").coalesce(1)
    got = markup.xml_trees(rows, "id", "xml", errors="skip")
    assert sorted(((r.doc_id, r.label) for r in got.collect()), key=str) == sorted([(None, "a"), (1, "a"), (1, "b"), (big, "c")], key=str)
    assert sorted(r.doc_id for r in nodes.broken_rows(rows, markup.parse_xml, "id", "xml").collect()) == [2, 4]
    texts = spark.createDataFrame([(1, '{"a": 1}'), (2, "{"), (3, "[" * 100_000)], "id long, j string")
    assert {r.doc_id for r in markup.json_trees(texts, "id", "j", errors="skip").collect()} == {1}
    with pytest.raises(Exception):
        markup.xml_trees(rows, "id", "xml").count()


def test_html_options():
    assert nested(html.parse_html('<a HREF="x" b>t</a>', attributes=True)) == "a(@b,@href,#text)"
    assert nested(html.parse_html("<!--c--><p>12</p>", comments=True, text_classes=True)) == "#comment,p(#number)"
    assert html.parse_html(None) == []


def test_three_syntaxes_give_one_tree():
    xml = "<people><person><age/><tel/><tel/></person><person><tel/></person></people>"
    text = '{"person": {"age": 1, "tel": 2, "tel": 3}, "person": {"tel": 4}}'
    assert markup.parse_xml(xml) == markup.parse_json(text, "people")
    assert nested(markup.parse_json(text, "people")) == "people(person(age,tel,tel),person(tel))"
    assert nested(markup.parse_json('{"a": [1, {"b": 2}]}')) == "object(a,a(b))"
    assert markup.parse_json(None) == [] and markup.parse_xml("") == []


def test_xml_round_trip_keeps_any_label(spark):
    for label in ("a b", "1x", "_x0041_", "x:y", "", "ünï", "-", "p", "_a", "@id"):
        assert markup.decode_name(markup.encode_name(label)) == label
    trees = nodes.trees_from_literals(spark, {1: ("MIDDLE EAST", ["a:1", ("b", ["#text"]), "a:1"]), 2: "9"})
    again = markup.xml_trees(sinks.to_xml(trees), "doc_id", "xml", decode_names=True)
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, trees.collect()))
    assert sinks.to_xml(trees.limit(0)).count() == 0


def test_numbering(spark):
    got = nodes.trees_from_literals(spark, {1: ("r", ["a", ("b", ["c"]), "a"]), 2: ["x", "y"]})
    rows = {(r.doc_id, r.pre): r for r in got.collect()}
    assert rows[1, 0].last == 4 and rows[1, 2].path == [0, 2] and rows[1, 3].path == [0, 2, 3]
    assert (rows[1, 0].first_child, rows[1, 1].next_sibling, rows[1, 2].next_sibling, rows[1, 4].sib) == (1, 2, 4, 2)
    assert [rows[2, i].label for i in range(3)] == [nodes.WRAPPER, "x", "y"]
    assert nodes.validate(got).count() == 0


def test_validate_finds_faults(spark):
    bad = nodes.trees_from_literals(spark, {1: ("r", ["a"])}).selectExpr("doc_id", "pre", "parent", "sib + 1 AS sib", "depth", "label", "last", "path", "first_child", "next_sibling")
    assert {r.rule for r in nodes.validate(bad).collect()} == {"siblings are dense"}


def test_deep_and_wide(spark):
    chain = "x"
    for _ in range(99):
        chain = ("x", [chain])
    got = nodes.trees_from_literals(spark, {1: chain, 2: ("r", ["a"] * 1000)})
    p = nodes.profile(got).first()
    assert (p.depth_max, p.branching_max, p.nodes) == (100, 1000, 1101)


def test_rows_to_trees_keep_ties_and_order(spark):
    rows = spark.createDataFrame([(1, 2, "b"), (1, 1, "a"), (1, 2, "b")], "conv_id long, turn long, role string")
    assert [r.label for r in relational.conversation_trees(rows).orderBy("pre").collect()] == ["conversation", "a", "b", "b"]
    assert relational.conversation_trees(rows.limit(0)).count() == 0


def test_sinks_keep_nodes_and_results(spark, tmp_path):
    from grove.operators.levelwise import mine

    trees = nodes.trees_from_literals(spark, {1: ("r", ["a", "b"]), 2: ("r", ["a"])})
    try:
        nodes.write_bucketed(trees, "grove_nodes_test", 3)
        again = spark.table("grove_nodes_test")
        assert sorted(map(tuple, again.select(*trees.columns).collect())) == sorted(map(tuple, trees.collect()))
        plan = again.groupBy("doc_id").count()._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan  # buckets spare the shuffle by document
    finally:
        spark.sql("DROP TABLE IF EXISTS grove_nodes_test")
    run = mine(trees, "0.5", "doc")
    for kind in ("parquet", "json", "csv"):
        sinks.write_result(run, str(tmp_path / kind), kind)
    assert sorted(spark.read.parquet(str(tmp_path / "parquet")).collect()) == sorted(run.result.collect())
    assert spark.read.json(str(tmp_path / "json")).count() == spark.read.csv(str(tmp_path / "csv")).count() == len(run.patterns)
    with pytest.raises(ValueError):
        sinks.write_result(run, str(tmp_path / "x"), "odd")
    assert sinks.listing(run, 1).count("\n") == 0
