"""Registered queries of special cases, host sweeps and the remaining relational operators."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators import match, special_cases
from grove.operators.levelwise import mine
from grove.plans import oracle as O
from grove.plans.queries import FIXED, RESULT, add, mining, table, view
from grove.sources import html, markup, relational, sinks

O.SEQUENCES["items"] = """SELECT l_orderkey AS doc_id, list_concat([{'d': 0, 'l': 'set'}], list({'d': 1, 'l': mode} ORDER BY mode)) AS s
    FROM (SELECT DISTINCT l_orderkey, l_returnflag || l_linestatus || (l_linenumber % 3) AS mode FROM lineitem) GROUP BY l_orderkey"""


def _sets(s, d):
    mode = F.concat("l_returnflag", "l_linestatus", (F.col("l_linenumber") % 3).cast("string"))
    return table(s, d, "lineitem").select("l_orderkey", mode.alias("mode")).groupBy("l_orderkey").agg(F.collect_set("mode").alias("items"))


add("itemsets_orders", lambda s, d: mine(special_cases.itemsets_as_trees(_sets(s, d), "l_orderkey", "items"), "0.2", "doc", "full", 3).result.select(*RESULT), O.mine_sql("items", "0.2", "doc", 3))
add("itemsets_fpgrowth", lambda s, d: special_cases.itemsets_by_fpgrowth(_sets(s, d), "items", 0.2).filter("size <= 3").select("code", "size", "doc_count"),
    f"{O.mined('items', '0.2', 'doc', 3)} SELECT code, size, doc_count FROM f WHERE size > 1 AND starts_with(code, '0:set')")


def _turns(s, d):
    turns = table(s, d, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role"))).alias("t"))
    return turns.select(F.col("t.role").alias("roles"))


add("sequences_conv", lambda s, d: special_cases.sequences_by_prefixspan(_turns(s, d), "roles", 0.1, 3, "conversation"),
    f"{O.mined('conv', '0.1', 'doc', 4)} SELECT code, size, doc_count FROM f WHERE size > 1 AND starts_with(code, '0:conversation')")


# relational operators
_frame = lambda: Window.partitionBy("doc_id").orderBy("depth").rowsBetween(Window.unboundedPreceding, Window.currentRow)
add("running_depth_counts", lambda s, d: view(s, d, "pages").groupBy("doc_id", "depth").agg(F.count(F.lit(1)).alias("nodes")).withColumn("so_far", F.sum("nodes").over(_frame())),
    f"{O.with_nodes('pages')} SELECT doc_id, depth, count(*) AS nodes, (sum(count(*)) OVER (PARTITION BY doc_id ORDER BY depth))::BIGINT AS so_far FROM nodes GROUP BY doc_id, depth")


def _ancestors(s, d):
    """Ancestors by closure over parent pointers, one join a level, against the stored path."""
    n = view(s, d, "pages").select("doc_id", "pre", "parent", "depth").persist()
    parents = n.select("doc_id", F.col("pre").alias("above"), F.col("parent").alias("next"))
    front = n.filter("parent IS NOT NULL").select("doc_id", "pre", F.col("parent").alias("above"))
    every = front
    for _ in range((n.agg(F.max("depth")).first()[0] or 1) - 1):
        front = front.join(parents, ["doc_id", "above"]).filter("next IS NOT NULL").select("doc_id", "pre", F.col("next").alias("above"))
        every = every.union(front)
    counted = every.groupBy("doc_id", "pre").agg(F.count(F.lit(1)).alias("above"))
    return counted.join(n, ["doc_id", "pre"]).select("doc_id", "pre", "above", (F.col("above") == F.col("depth")).alias("agrees"))


add("ancestors_closure", _ancestors, f"{O.with_nodes('pages')} SELECT doc_id, pre, depth::BIGINT AS above, true AS agrees FROM nodes WHERE depth > 0")
add("null_pointers", lambda s, d: view(s, d, "pages").agg(*[F.count(F.when(F.col(c).isNull(), 1)).alias(f"no_{c}") for c in ("parent", "first_child", "next_sibling")]),
    f"{O.with_nodes('pages')} SELECT count(*) FILTER (parent IS NULL) AS no_parent, count(*) FILTER (NOT EXISTS (SELECT 1 FROM nodes b WHERE b.doc_id = a.doc_id AND b.parent = a.pre)) AS no_first_child, count(*) FILTER (parent IS NULL OR NOT EXISTS (SELECT 1 FROM nodes b WHERE b.doc_id = a.doc_id AND b.parent = a.parent AND b.pre > a.pre)) AS no_next_sibling FROM nodes a")
add("approx_documents", lambda s, d: view(s, d, "pages").groupBy("label").agg((F.abs(F.approx_count_distinct("doc_id", 0.02) / F.count_distinct("doc_id") - 1) <= 0.1).alias("close")), f"{O.with_nodes('pages')} SELECT DISTINCT raw AS label, true AS close FROM nodes")
add("rank_labels", lambda s, d: view(s, d, "pages").groupBy("depth", "label").agg(F.count(F.lit(1)).alias("nodes")).withColumn("place", F.rank().over(Window.partitionBy("depth").orderBy(F.desc("nodes")))).withColumn("dense", F.dense_rank().over(Window.partitionBy("depth").orderBy(F.desc("nodes")))),
    f"{O.with_nodes('pages')} SELECT depth, raw AS label, count(*) AS nodes, rank() OVER (PARTITION BY depth ORDER BY count(*) DESC)::INT AS place, dense_rank() OVER (PARTITION BY depth ORDER BY count(*) DESC)::INT AS dense FROM nodes GROUP BY depth, raw")
add("props_values", lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "map<string,int>").alias("m")).select("event_id", F.explode_outer("m").alias("key", "value")).groupBy("key").agg(F.count("value").alias("n"), F.sum("value").alias("total")),
    "SELECT json_keys(props)[1] AS key, count(*) AS n, sum(json_extract(props, '$.' || json_keys(props)[1])::BIGINT)::BIGINT AS total FROM events GROUP BY 1")
add("attribute_labels", lambda s, d: html.html_trees(table(s, d, "pages"), attributes=True).groupBy("label").agg(F.count(F.lit(1)).alias("nodes")).filter("label LIKE '@%'"),
    rf"""WITH {O.page_nodes().strip().split("kinds AS", 1)[0].strip().rstrip(",")},
opened AS (SELECT page_id, i, regexp_extract(tok, '^<[a-zA-Z][^\s/>]*([^>]*)>', 1) AS inner_text FROM named WHERE regexp_matches(tok, '^<[a-zA-Z]')),
attrs AS (SELECT DISTINCT page_id, i, lower(unnest(regexp_extract_all(rtrim(inner_text, '/'), '([^\s=/>"'']+)(?:\s*=\s*(?:"[^"]*"|''[^'']*''|[^\s>]+))?', 1))) AS a FROM opened)
SELECT '@' || a AS label, count(*) AS nodes FROM attrs GROUP BY a""")  # fmt: skip
add("pattern_json", lambda s, d: mine(view(s, d, "conv"), "0.5", "doc", "full", 3).result.select("code", F.get_json_object(F.to_json(F.struct("size", "doc_count")), "$.doc_count").cast("long").alias("doc_count")), f"{O.mined('conv', '0.5', 'doc', 3)} SELECT code, doc_count FROM f")


# every variant at the lower threshold, where repeated anchors occur, and the layout that splits documents
for _variant in ("per_label", "basic", "middle"):
    add(f"mine_occ_{_variant}_pages_low", mining("pages", "0.01", "occ", _variant, 3), O.mine_sql("pages", "0.01", "occ", 3))
for _variant in ("basic", "middle"):
    add(f"mine_doc_{_variant}_pages", mining("pages", "0.5", "doc", _variant, 3), O.mine_sql("pages", "0.5", "doc", 3))
add("mine_doc_basic_orders", mining("orders", "0.5", "doc", "basic", 3), O.mine_sql("orders", "0.5", "doc", 3))
add("mine_occ_split_pages", lambda s, d: mine(view(s, d, "pages"), "0.02", "occ", "full", 4, layout="anchor").result.select(*RESULT), O.mine_sql("pages", "0.02", "occ", 4))


def _many(s, d):
    counts = match.count_all(view(s, d, "pages"), [Pattern.from_code(c) for c in FIXED.values()])
    return s.createDataFrame([(c, occ, doc) for c, (occ, doc) in counts.items()], "code string, occ_count long, doc_count long")


add("match_many_pages", _many, f"{O.with_nodes('pages')}, m AS ({O.matchings(4, 3)}), c AS ({O.COUNTS}) SELECT code, occ_count, doc_count FROM c WHERE code IN ({', '.join(repr(c) for c in FIXED.values())})")

# the same trees by way of XML text
add("xml_nodes", lambda s, d: markup.xml_trees(sinks.to_xml(relational.geo_trees(table(s, d, "region"), table(s, d, "nation"), table(s, d, "customer"))), "doc_id", "xml", decode_names=True).select("doc_id", "pre", "parent", "depth", "label", "sib", "last"), O.nodes_sql("geo"))
add("tree_shapes", lambda s, d: view(s, d, "conv").groupBy("doc_id").agg(F.count(F.lit(1)).alias("nodes"), F.max("depth").alias("height"), F.count(F.when(F.col("first_child").isNull(), 1)).alias("leaves"), F.count_distinct("label").alias("labels")),
    f"{O.with_nodes('conv')} SELECT doc_id, count(*) AS nodes, max(depth) AS height, count(*) FILTER (NOT EXISTS (SELECT 1 FROM nodes b WHERE b.doc_id = a.doc_id AND b.parent = a.pre)) AS leaves, count(DISTINCT raw) AS labels FROM nodes a GROUP BY doc_id")

add("mine_freqs_pages", lambda s, d: mine(view(s, d, "pages"), "0.02", "occ").result.select("code", F.round("occ_freq", 9).alias("occ_freq"), F.round("doc_freq", 9).alias("doc_freq")),
    f"{O.mined('pages', '0.02', 'occ', 4)} SELECT code, round(occ_count / (SELECT count(*) + 1 FROM nodes), 9) AS occ_freq, round(doc_count / (SELECT count(DISTINCT doc_id) FROM nodes), 9) AS doc_freq FROM f")
add("mine_labels_pages", lambda s, d: mine(view(s, d, "pages"), "0.01", "occ", labels=["p", "b", "li", "a"]).result.select(*RESULT),
    f"{O.with_nodes('pages')}, few AS (SELECT * FROM nodes WHERE label IN ('p', 'b', 'li', 'a')), m AS ({O.matchings(4).replace('nodes n', 'few n')}), c AS ({O.COUNTS}), f AS (SELECT * FROM c WHERE {O.enough('0.01', 'occ')}) SELECT code, size, occ_count, doc_count FROM f")
