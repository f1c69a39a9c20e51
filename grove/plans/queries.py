"""The registered queries of the miner and of the operators around it, each with its DuckDB text where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.functions import columns as C
from grove.functions.pattern import Pattern, catalan
from grove.operators import analysis, baselines, match
from grove.operators.expand import VARIANTS, anchors, children_of, scan_siblings, unique_anchors
from grove.operators.levelwise import mine
from grove.operators.support import label_counts
from grove.plans import oracle as O
from grove.sources import html, markup, nodes as N, relational as R

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

TOYS = {
    "toy1": {0: ("C", ["B", ("A", ["C", "B"])]), 1: ("B", [("C", ["B"]), ("C", [("A", ["C"])])]), 2: ("A", [("C", ["B"]), ("A", ["B"])]), 3: ("A", [("C", ["A", "C"]), "C"])},
    "toy2": {0: ("C", ["B", ("A", ["C", "B"])]), 1: ("B", [("C", ["B"]), ("C", [("A", ["C"])])]), 2: ("A", [("C", ["B"]), "A", "B"]), 3: ("A", [("C", ["A", "C"]), "C"])},
}
NODE_COLUMNS = ["doc_id", "pre", "parent", "depth", "label", "sib", "last"]
RESULT = ["code", "size", "occ_count", "doc_count"]
FIXED = {"pbtext": "0:p 1:b 2:#text 2:br", "litext": "0:li 1:a 2:#text", "article": "0:article 1:h1 1:p 1:p"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Node table of a tree view."""
    t = lambda n: table(spark, sf_dir, n)
    if name in TOYS:
        return N.trees_from_literals(spark, TOYS[name])
    return {
        "pages": lambda: html.html_trees(t("pages")), "conv": lambda: R.conversation_trees(t("conversations")),
        "orders": lambda: R.order_trees(t("orders"), t("lineitem")), "part": lambda: R.part_trees(t("part")),
        "geo": lambda: R.geo_trees(t("region"), t("nation"), t("customer")), "sessions": lambda: R.session_trees(t("events")),
        "text": lambda: R.text_trees(t("documents")),
    }[name]()


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE_SQL[name] = sql


def mining(view_name: str, sigma: str, measure: str, variant: str, max_size: int | None = 4) -> Query:
    return lambda spark, d: mine(view(spark, d, view_name), sigma, measure, variant, max_size).result.select(*RESULT)


# node tables
for _v in ("pages", "conv", "orders", "geo", "part", "sessions", "text"):
    add(f"nodes_{_v}", lambda s, d, v=_v: view(s, d, v).select(*NODE_COLUMNS), O.nodes_sql(_v) if _v != "text" else None)
_seq = lambda v: f"{O.with_nodes(v)} SELECT label, depth, count(*) AS nodes, count(DISTINCT doc_id) AS docs, sum(pre)::BIGINT AS places FROM nodes GROUP BY label, depth"
for _v in ("text",):
    add(f"nodes_{_v}_summary", lambda s, d, v=_v: view(s, d, v).groupBy(C.escaped(F.col("label")).alias("label"), "depth").agg(F.count(F.lit(1)).alias("nodes"), F.count_distinct("doc_id").alias("docs"), F.sum("pre").alias("places")), _seq(_v))
add("nodes_valid", lambda s, d: N.validate(view(s, d, "pages")).groupBy("rule").count().select("rule", F.col("count").alias("rows")), "SELECT 'x' AS rule, 1::BIGINT AS rows WHERE false")


def _pointers(s, d):
    kids = Window.partitionBy("doc_id", "parent").orderBy("pre")
    n = view(s, d, "pages")
    step = n.withColumn("lead", F.when(F.col("parent").isNotNull(), F.lead("pre").over(kids))).withColumn("lag", F.when(F.col("parent").isNotNull(), F.lag("pre").over(kids)))
    return step.select("doc_id", "pre", "first_child", "next_sibling", F.col("lag").alias("left_sibling"), F.col("lead").eqNullSafe(F.col("next_sibling")).alias("agrees"))


add("pointers_pages", _pointers, f"""{O.with_nodes("pages")}
SELECT a.doc_id, a.pre, (SELECT min(b.pre) FROM nodes b WHERE b.doc_id = a.doc_id AND b.parent = a.pre) AS first_child,
       CASE WHEN parent IS NOT NULL THEN lead(pre) OVER w END AS next_sibling, CASE WHEN parent IS NOT NULL THEN lag(pre) OVER w END AS left_sibling, true AS agrees
FROM nodes a WINDOW w AS (PARTITION BY doc_id, parent ORDER BY pre)""")

# labels
_labels = "SELECT raw AS label, count(*) AS occ_count, count(DISTINCT doc_id) AS doc_count FROM nodes GROUP BY raw"
add("labels_all", lambda s, d: label_counts(view(s, d, "pages")), f"{O.with_nodes('pages')} {_labels}")
for _m, _s in (("occ", "0.02"), ("doc", "0.98")):
    add(f"labels_freq_{_m}", lambda s, d, m=_m, x=_s: mine(view(s, d, "pages"), x, m, max_size=1).result.select(*RESULT), O.mine_sql("pages", _s, _m, 1))

# mining, every variant; without a bound where the search ends by itself at a size that SQL can check
for _variant in ("per_label", "basic", "middle", "full"):
    _k = _variant
    add(f"mine_occ_{_k}_pages", mining("pages", "0.02", "occ", _variant, None), O.mine_sql("pages", "0.02", "occ", 4))
    add(f"mine_doc_{_k}_conv", mining("conv", "0.5", "doc", _variant), O.mine_sql("conv", "0.5", "doc", 4))
    # every size; SQL is kept for the queries of bounded size only
    add(f"mine_doc_{_k}_conv_whole", mining("conv", "0.5", "doc", _variant, None))
add("mine_occ_full_pages_low", mining("pages", "0.01", "occ", "full"), O.mine_sql("pages", "0.01", "occ", 4))
add("mine_doc_full_pages", mining("pages", "0.5", "doc", "full", 3), O.mine_sql("pages", "0.5", "doc", 3))
add("mine_doc_full_conv_low", mining("conv", "0.1", "doc", "full"), O.mine_sql("conv", "0.1", "doc", 4))
add("mine_doc_full_orders", mining("orders", "0.5", "doc", "full", 3), O.mine_sql("orders", "0.5", "doc", 3))
add("mine_doc_middle_orders", mining("orders", "0.5", "doc", "middle", 3), O.mine_sql("orders", "0.5", "doc", 3))
add("mine_occ_full_geo", mining("geo", "0.02", "occ", "full", None), O.mine_sql("geo", "0.02", "occ", 3))
add("mine_occ_full_part", mining("part", "0.005", "occ", "full", None), O.mine_sql("part", "0.005", "occ", 3))
add("session_patterns", mining("sessions", "0.05", "doc", "full", None), O.mine_sql("sessions", "0.05", "doc", 4))
add("mine_doc_full_orders_whole", mining("orders", "0.5", "doc", "full", None))
add("mine_doc_full_conv_low_whole", mining("conv", "0.1", "doc", "full", None))
add("mine_doc_full_text", mining("text", "0.2", "doc", "full", 2), O.mine_sql("text", "0.2", "doc", 2))
add("mine_occ_complete_pages", lambda s, d: mine(view(s, d, "pages"), "0.02", "occ").result.select(*RESULT), O.mine_sql("pages", "0.02", "occ", 4))
for _a in ("labels", "edges", "dedup"):
    add(f"ablation_{_a}", mining("pages", "0.01", "occ", f"basic+{_a}", 3), O.mine_sql("pages", "0.01", "occ", 3))
for _t in TOYS:
    add(f"worked_example_{_t[-1]}", mining(_t, "0.5", "doc", "full", None), O.mine_sql(_t, "0.5", "doc", 4))

# baselines
add("any_position_conv", lambda s, d: baselines.mine_any_position(view(s, d, "conv"), "0.1", "doc", 4)[0].result.select(*RESULT), O.mine_sql("conv", "0.1", "doc", 4))
add("embeddings_conv", lambda s, d: baselines.mine_full_embeddings(view(s, d, "conv"), "0.1", "doc", 4)[0].result.select(*RESULT), O.mine_sql("conv", "0.1", "doc", 4))
add("generate_test_toy", lambda s, d: baselines.mine_generate_test(view(s, d, "toy1"), "0.5", 3, "doc").result.select(*RESULT), O.mine_sql("toy1", "0.5", "doc", 3))


def _duplicates(s, d):
    g = baselines.mine_any_position(view(s, d, "toy1"), "0.5", "doc", 3)[1]
    return s.createDataFrame([(k + 2, a, b, a - b) for k, (a, b) in enumerate(zip(g.generated, g.distinct, strict=True))], "k int, generated long, distinct long, duplicates long")


add("duplicate_candidates_toy", _duplicates)

# occurrences of given patterns
for _n, _c in FIXED.items():
    _t = Pattern.from_code(_c)
    _up = [p for p in _t.parents()[1:]]
    _all = f"{O.with_nodes('pages')}, m AS (SELECT * FROM ({O.shape_select(_up)}) WHERE code = '{_c}')"
    add(f"match_rightmost_{_n}", lambda s, d, t=_t: match.rightmost_occurrences(view(s, d, "pages"), t).select("doc_id", F.element_at("path", -1).alias("node"), F.col("path")[0].alias("root")), f"{_all} SELECT DISTINCT doc_id, leaf AS node, root FROM m")
    add(f"match_roots_{_n}", lambda s, d, t=_t: match.root_occurrences(view(s, d, "pages"), t), f"{_all} SELECT DISTINCT doc_id, root FROM m")
    add(f"match_documents_{_n}", lambda s, d, t=_t: match.document_occurrences(view(s, d, "pages"), t), f"{_all} SELECT DISTINCT doc_id FROM m")
    add(f"from_scratch_{_n}", lambda s, d, t=_t: match.lists_from_scratch(view(s, d, "pages"), t), f"{_all} SELECT DISTINCT doc_id, leaf AS node FROM m")
_chain = f"{O.with_nodes('pages')}, m AS (SELECT * FROM ({O.shape_select([0, 1, 1])}) WHERE code = '{FIXED['pbtext']}')"


def _chain_counts(s, d):
    n, t = view(s, d, "pages").persist(), Pattern.from_code(FIXED["pbtext"])
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = one(match.match_pattern(n, t), "matchings").crossJoin(one(match.rightmost_occurrences(n, t), "rightmost"))
    return out.crossJoin(one(match.root_occurrences(n, t), "roots")).crossJoin(one(match.document_occurrences(n, t), "docs"))


add("count_chain_pages", _chain_counts, f"{_chain} SELECT count(*) AS matchings, count(DISTINCT doc_id * 1000000 + leaf) AS rightmost, count(DISTINCT doc_id * 1000000 + root) AS roots, count(DISTINCT doc_id) AS docs FROM m")

# enumeration, maximality, bounds
add("enumerate_count", lambda s, d: analysis.enumerate_by_joins(table(s, d, "conversations").select(F.col("role").alias("label")).distinct(), 4).groupBy("size").agg(F.count(F.lit(1)).alias("patterns"), F.count_distinct("code").alias("distinct_codes")),
    "SELECT size::INT AS size, patterns::BIGINT AS patterns, patterns::BIGINT AS distinct_codes FROM (SELECT count(DISTINCT role) AS l FROM conversations), LATERAL (VALUES (1, l), (2, l*l), (3, 2*l*l*l), (4, 5*l*l*l*l)) AS t(size, patterns)")
_edges = "pred AS (SELECT *, regexp_replace(code, ' [^ ]*$', '') AS before FROM f WHERE size > 1)"
add("maximal_pages", lambda s, d: analysis.maximal_patterns(mine(view(s, d, "pages"), "0.02", "occ")).select(*RESULT), f"{O.mined('pages', '0.02', 'occ', 4)}, {_edges} SELECT code, size, occ_count, doc_count FROM f WHERE code NOT IN (SELECT before FROM pred)")
add("candidate_bound_pages", lambda s, d: (lambda n: analysis.candidate_bound(mine(n, "0.02", "occ"), n.select("label").distinct().count()))(view(s, d, "pages")),
    f"""{O.mined('pages', '0.02', 'occ', 4)}, {_edges}, l AS (SELECT count(DISTINCT raw) AS l FROM nodes)
SELECT (l * (1 + (SELECT sum(regexp_extract(code, '([0-9]+):[^ ]*$', 1)::INT + 1) FROM f)))::BIGINT AS candidates,
       ((SELECT max(size) FROM f) * l * (SELECT sum(size) FROM f WHERE code NOT IN (SELECT before FROM pred)))::BIGINT AS bound FROM l""")  # fmt: skip

# cost measures
_level1 = """, one AS (SELECT doc_id, pre, label FROM nodes WHERE label IN (SELECT label FROM nodes GROUP BY label HAVING count(*) >= 0.01 * (SELECT count(*) + 1 FROM nodes))),
two AS (SELECT DISTINCT a.label AS la, n.label AS lb, a.doc_id, a.pre AS root, n.pre AS leaf FROM one a JOIN nodes n ON n.doc_id = a.doc_id AND n.parent = a.pre),
anchors AS (SELECT la, lb, doc_id, 0 AS p, leaf AS anchor, -1 AS after FROM two UNION ALL SELECT la, lb, doc_id, 1, root, leaf FROM two),
few AS (SELECT la, lb, doc_id, p, anchor, min(after) AS after FROM anchors GROUP BY ALL)"""


def _level2(s, d):
    n = view(s, d, "pages").persist()
    run = mine(n, "0.01", "occ", "basic", 1)
    labels = s.createDataFrame([(f.pattern.nodes[0][1],) for f in run.patterns], "label string")
    kids = children_of(n).persist()
    roots = n.join(F.broadcast(labels), "label").select(F.col("label").alias("la"), F.col("doc_id").alias("r_doc"), F.col("pre").alias("root"))
    two = roots.join(kids, (roots["r_doc"] == kids["doc_id"]) & (roots["root"] == kids["parent"])).select(F.concat_ws("|", "la", "label").alias("pattern_id"), "doc_id", F.array("root", "pre").alias("path"))
    return anchors(two), kids


def _visits(s, d):
    found, kids = _level2(s, d)
    plain = scan_siblings(found, kids).agg(F.count(F.lit(1)).alias("visits"))
    return plain.crossJoin(scan_siblings(unique_anchors(found), kids).agg(F.count(F.lit(1)).alias("visits_unique")))


add("sibling_visits", _visits, f"""{O.with_nodes("pages")}{_level1}
SELECT (SELECT count(*) FROM anchors x JOIN nodes n ON n.doc_id = x.doc_id AND n.parent = x.anchor AND n.pre > x.after) AS visits,
       (SELECT count(*) FROM few x JOIN nodes n ON n.doc_id = x.doc_id AND n.parent = x.anchor AND n.pre > x.after) AS visits_unique""")


def _repeats(s, d):
    found, _ = _level2(s, d)
    return found.groupBy("p").agg(F.count(F.lit(1)).alias("anchors")).join(unique_anchors(found).groupBy("p").agg(F.count(F.lit(1)).alias("unique_anchors")), "p")


add("repeat_anchors", _repeats, f"{O.with_nodes('pages')}{_level1} SELECT p, anchors, unique_anchors FROM (SELECT p, count(*) AS anchors FROM anchors GROUP BY p) JOIN (SELECT p, count(*) AS unique_anchors FROM few GROUP BY p) USING (p)")
add("occurrence_list_sizes", lambda s, d: mine(view(s, d, "conv"), "0.1", "doc", "full", 4).stage_table.select("k", "frequent", "occ_rows", F.round("avg_occ", 6).alias("avg_occ")),
    f"{O.mined('conv', '0.1', 'doc', 4)} SELECT size AS k, count(*) AS frequent, sum(occ_rows)::BIGINT AS occ_rows, round(avg(occ_rows), 6) AS avg_occ FROM f GROUP BY size")
for _v in ("pages", "conv", "orders"):
    add(f"profile_{_v}", lambda s, d, v=_v: N.profile(view(s, d, v)), f"""{O.with_nodes(_v)},
kids AS (SELECT count(*) AS b FROM nodes WHERE parent IS NOT NULL GROUP BY doc_id, parent),
leaves AS (SELECT depth + 1 AS x FROM nodes a WHERE NOT EXISTS (SELECT 1 FROM nodes b WHERE b.doc_id = a.doc_id AND b.parent = a.pre))
SELECT (SELECT count(DISTINCT doc_id) FROM nodes) AS docs, (SELECT count(*) FROM nodes) AS nodes, (SELECT count(DISTINCT raw) FROM nodes) AS labels,
       (SELECT round(avg(b), 6) FROM kids) AS branching_mean, (SELECT round(var_pop(b), 6) FROM kids) AS branching_var, (SELECT max(b) FROM kids) AS branching_max,
       (SELECT round(avg(x), 6) FROM leaves) AS depth_mean, (SELECT round(var_pop(x), 6) FROM leaves) AS depth_var, (SELECT max(x)::BIGINT FROM leaves) AS depth_max""")

# relational operators around the miner
add("ancestor_pairs", lambda s, d: (lambda n: n.select("doc_id", F.col("pre").alias("a_pre"), "last", F.col("label").alias("above")).join(n.select("doc_id", F.col("pre").alias("d_pre"), F.col("label").alias("below")), "doc_id").filter(C.is_ancestor(F.col("a_pre"), F.col("last"), F.col("d_pre"))).groupBy("above", "below").agg(F.count(F.lit(1)).alias("pairs")))(view(s, d, "pages")),
    f"{O.with_nodes('pages')}, up AS (SELECT doc_id, pre, raw AS below, parent FROM nodes UNION ALL SELECT u.doc_id, u.pre, u.below, n.parent FROM up u JOIN nodes n ON n.doc_id = u.doc_id AND n.pre = u.parent) SELECT n.raw AS above, u.below, count(*) AS pairs FROM up u JOIN nodes n ON n.doc_id = u.doc_id AND n.pre = u.parent GROUP BY ALL")
_before = lambda: Window.partitionBy("doc_id", "parent").orderBy("pre").rowsBetween(Window.unboundedPreceding, -1)
add("last_label_sibling", lambda s, d: view(s, d, "pages").filter("parent IS NOT NULL").withColumn("b", F.last(F.when(F.col("label") == "p", F.col("pre")), True).over(_before())).filter("b IS NOT NULL").select("doc_id", "pre", F.col("b").alias("last_p")),
    f"{O.with_nodes('pages')} SELECT a.doc_id, a.pre, max(b.pre) AS last_p FROM nodes a JOIN nodes b ON b.doc_id = a.doc_id AND b.parent = a.parent AND b.pre < a.pre AND b.raw = 'p' GROUP BY a.doc_id, a.pre")
add("label_depth_pivot", lambda s, d: view(s, d, "pages").groupBy("label").pivot("depth", [0, 1, 2, 3, 4, 5, 6]).agg(F.count(F.lit(1))).select("label", *[F.coalesce(F.col(str(i)), F.lit(0)).alias(f"depth_{i}") for i in range(7)]),
    f"{O.with_nodes('pages')} SELECT raw AS label, {', '.join(f'count(*) FILTER (depth = {i}) AS depth_{i}' for i in range(7))} FROM nodes GROUP BY raw")
add("sample_docs", lambda s, d: view(s, d, "pages").filter(F.substring(F.md5(F.col("doc_id").cast("string").cast("binary")), 1, 1).isin("0", "8")).groupBy("doc_id").agg(F.count(F.lit(1)).alias("nodes")),
    f"{O.with_nodes('pages')} SELECT doc_id, count(*) AS nodes FROM nodes WHERE substr(md5(doc_id::VARCHAR), 1, 1) IN ('0', '8') GROUP BY doc_id")


def page_host():
    return F.regexp_extract("url", r"://([^/?#]*)", 1)


def _hosts(s, d):
    p = table(s, d, "pages").select(F.col("page_id").alias("doc_id"), page_host().alias("host"), F.regexp_extract("url", r"://[^/?#]*/([a-z]{2})/", 1).alias("lang"))
    return view(s, d, "pages").join(p, "doc_id")


_page_sql = "hosts AS (SELECT page_id AS doc_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*/([a-z][a-z])/', 1) AS lang FROM pages)"
add("patterns_rollup", lambda s, d: _hosts(s, d).rollup("lang", "label").agg(F.count(F.lit(1)).alias("nodes"), F.count_distinct("doc_id").alias("docs")).withColumn("lang", F.coalesce("lang", F.lit("*"))).withColumn("label", F.coalesce("label", F.lit("*"))),
    f"{O.with_nodes('pages')}, {_page_sql} SELECT coalesce(lang, '*') AS lang, coalesce(raw, '*') AS label, count(*) AS nodes, count(DISTINCT doc_id) AS docs FROM nodes JOIN hosts USING (doc_id) GROUP BY ROLLUP (lang, raw)")
add("labels_cube", lambda s, d: _hosts(s, d).cube("lang", "depth").agg(F.count(F.lit(1)).alias("nodes")).select(F.coalesce("lang", F.lit("*")).alias("lang"), F.coalesce("depth", F.lit(-1)).alias("depth"), "nodes"),
    f"{O.with_nodes('pages')}, {_page_sql} SELECT coalesce(lang, '*') AS lang, coalesce(depth, -1) AS depth, count(*) AS nodes FROM nodes JOIN hosts USING (doc_id) GROUP BY CUBE (lang, depth)")
add("top_patterns", lambda s, d: analysis.top_patterns(mine(view(s, d, "pages"), "0.02", "occ").result.select(*RESULT), 5).select(*RESULT), f"{O.mined('pages', '0.02', 'occ', 4)} SELECT code, size, occ_count, doc_count FROM f ORDER BY size DESC, occ_count DESC, code LIMIT 5")


def largest_hosts(spark: SparkSession, sf_dir: str, n: int = 6) -> list[str]:
    """The hosts with most pages; ties by name. A report of ``n`` rows."""
    hosts = table(spark, sf_dir, "pages").groupBy(page_host().alias("host")).agg(F.count(F.lit(1)).alias("n"))
    return [r["host"] for r in hosts.orderBy(F.desc("n"), "host").limit(n).collect()]


_top_hosts = "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS h FROM pages GROUP BY h ORDER BY count(*) DESC, h LIMIT"


def _host_patterns(s, d, place: int):
    host = largest_hosts(s, d, 2)[place]
    return mine(html.html_trees(table(s, d, "pages").filter(page_host() == host)), "0.02", "occ", "full", 3).result.select("code")


def _host_sql(place: int) -> str:
    return f"SELECT code FROM ({O.mined('pages', '0.02', 'occ', 3, f'''regexp_extract(url, '://([^/?#]*)', 1) = (SELECT h FROM ({_top_hosts} 2) ORDER BY h = (SELECT h FROM ({_top_hosts} 1)) DESC LIMIT 1 OFFSET {place})''')} SELECT code FROM f)"


add("patterns_shared_by_hosts", lambda s, d: _host_patterns(s, d, 0).intersect(_host_patterns(s, d, 1)), f"{_host_sql(0)} INTERSECT {_host_sql(1)}")
add("patterns_one_host_only", lambda s, d: _host_patterns(s, d, 0).exceptAll(_host_patterns(s, d, 1)), f"{_host_sql(0)} EXCEPT {_host_sql(1)}")
add("run_diff", lambda s, d: (lambda n: analysis.diff(mine(n, "0.02", "occ", "full").result, mine(n, "0.02", "occ", "basic").result))(view(s, d, "pages")), "SELECT 'x' AS code, 'x' AS side, 1::BIGINT AS got, 1::BIGINT AS want WHERE false")
add("tree_functions", lambda s, d: view(s, d, "pages").select("doc_id", "pre", C.nth_parent(F.col("path"), 1).alias("parent"), C.nth_parent(F.col("path"), 2).alias("grandparent"), C.subtree_size(F.col("pre"), F.col("last")).alias("nodes")),
    f"{O.with_nodes('pages')} SELECT a.doc_id, a.pre, a.parent, b.parent AS grandparent, ((SELECT coalesce(min(x.pre), (SELECT max(y.pre) + 1 FROM nodes y WHERE y.doc_id = a.doc_id)) FROM nodes x WHERE x.doc_id = a.doc_id AND x.pre > a.pre AND x.depth <= a.depth) - a.pre)::INT AS nodes FROM nodes a LEFT JOIN nodes b ON b.doc_id = a.doc_id AND b.pre = a.parent")
add("json_nodes", lambda s, d: markup.json_trees(table(s, d, "events"), "event_id", "props").select(*NODE_COLUMNS),
    "SELECT event_id AS doc_id, 0 AS pre, NULL::INT AS parent, 0 AS depth, 'object' AS label, 0 AS sib, len(json_keys(props))::INT AS last FROM events UNION ALL SELECT event_id, 1, 0, 1, json_keys(props)[1], 0, 1 FROM events WHERE len(json_keys(props)) = 1")
#: The sizes whose number of ordered trees fits a long.
COUNTABLE = 36


def order_shapes(lines: DataFrame) -> DataFrame:
    """``(size, orders, shapes)``: of trees of an order key and its lines, how many orders have a size, and how many ordered
    trees there are of it; null where that number does not fit."""
    sizes = lines.filter("l_orderkey IS NOT NULL").groupBy("l_orderkey").agg((F.count(F.lit(1)) + 1).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("orders"))
    known = lines.sparkSession.createDataFrame([(k, catalan(k - 1)) for k in range(1, COUNTABLE + 1)], "size long, shapes long")
    return sizes.join(F.broadcast(known), "size", "left").select("size", "orders", "shapes")


add("catalan_numbers", lambda s, d: order_shapes(table(s, d, "lineitem")), f"""WITH RECURSIVE known(size, shapes) AS (
  SELECT 1::BIGINT, 1::HUGEINT UNION ALL SELECT size + 1, shapes * (4 * size - 2) // (size + 1) FROM known WHERE size < {COUNTABLE}),
trees AS (SELECT count(*) + 1 AS size FROM lineitem WHERE l_orderkey IS NOT NULL GROUP BY l_orderkey)
SELECT size, count(*) AS orders, any_value(shapes)::BIGINT AS shapes FROM trees LEFT JOIN known USING (size) GROUP BY size""")
assert set(VARIANTS) >= {"per_label", "basic", "middle", "full"}
