"""Trees assembled from tables: a document's rows are gathered, sorted and numbered by built-in functions only.

A document is an array of ``(depth, label)`` in preorder; ``number_arrays`` turns it into node rows. The array holds one
document, never a group that grows with the table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.sources.nodes import COLUMNS, trees_by_row


def number_arrays(docs: DataFrame) -> DataFrame:
    """Node table from ``(doc_id, depths array<int>, labels array<string>)`` in preorder."""

    def parse(depths, labels) -> list[tuple[str, int | None]]:
        open_at: dict[int, int] = {}
        out = []
        for i, (d, x) in enumerate(zip(depths, labels, strict=True)):
            out.append((x, open_at[d - 1] if d else None))
            open_at[d] = i
        return out

    return trees_by_row(docs, parse, "doc_id", "depths", "labels").select(*COLUMNS)


def node(depth: int, label: Column | str) -> Column:
    return F.struct(F.lit(depth).alias("depth"), (F.lit(label) if isinstance(label, str) else label).alias("label"))


def rows_to_trees(rows: DataFrame, doc_id: str, head: list[Column], parts: list[Column], order_by: list[str]) -> DataFrame:
    """One tree for each ``doc_id``: the nodes ``head`` (of any of its rows, equal in all), then ``parts`` for each row.

    ``order_by`` is the order of the rows; equal rows may stand in any order. Rows gather inside one document.
    """
    key = F.struct(*[F.col(c).alias(f"k{i}") for i, c in enumerate(order_by)], F.array(*parts).alias("parts"))
    gathered = rows.groupBy(F.col(doc_id).alias("doc_id")).agg(F.first(F.array(*head)).alias("head"), F.sort_array(F.collect_list(key)).alias("rows"))
    nodes = F.concat("head", F.flatten(F.transform("rows", lambda r: r["parts"])))
    flat = gathered.select("doc_id", nodes.alias("n"))
    return number_arrays(flat.select("doc_id", F.col("n.depth").alias("depths"), F.col("n.label").alias("labels")))


def conversation_trees(conversations: DataFrame) -> DataFrame:
    """``conversation`` with a child for each turn, named by its role."""
    return rows_to_trees(conversations, "conv_id", [node(0, "conversation")], [node(1, F.col("role"))], ["turn"])


LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_returnflag", "l_linestatus"]


def order_trees(orders: DataFrame, lines: DataFrame) -> DataFrame:
    """``order`` with its priority and a ``line`` for each line item, with its flag and status."""
    joined = lines.join(orders.select("o_orderkey", "o_orderpriority"), lines["l_orderkey"] == orders["o_orderkey"])
    head = [node(0, "order"), node(1, F.col("o_orderpriority"))]
    parts = [node(1, "line"), node(2, F.concat(F.lit("flag="), "l_returnflag")), node(2, F.concat(F.lit("status="), "l_linestatus"))]
    return rows_to_trees(joined, "l_orderkey", head, parts, LINE_ORDER)


def part_trees(parts: DataFrame) -> DataFrame:
    """Brand, then type, then size by tens, each part a path of its own."""
    size = F.concat(F.lit("size"), F.floor(F.col("p_size") / 10).cast("string"))
    return rows_to_trees(parts, "p_partkey", [node(0, F.col("p_brand")), node(1, F.col("p_type")), node(2, size)], [], ["p_partkey"])


def geo_trees(region: DataFrame, nation: DataFrame, customer: DataFrame) -> DataFrame:
    """Region, its nations, and each nation's market segments."""
    segments = customer.select(F.col("c_nationkey").alias("n_nationkey"), "c_mktsegment").distinct()
    joined = nation.join(segments, "n_nationkey", "left").join(region, nation["n_regionkey"] == region["r_regionkey"])
    nations = joined.groupBy("r_regionkey", "r_name", "n_name").agg(F.sort_array(F.collect_set("c_mktsegment")).alias("segments"))
    below = F.transform("segments", lambda s: node(2, s))
    body = F.struct("n_name", F.concat(F.array(node(1, F.col("n_name"))), below).alias("parts"))
    regions = nations.groupBy(F.col("r_regionkey").cast("long").alias("doc_id")).agg(F.first("r_name").alias("r_name"), F.sort_array(F.collect_list(body)).alias("rows"))
    flat = regions.select("doc_id", F.concat(F.array(node(0, F.col("r_name"))), F.flatten(F.transform("rows", lambda r: r["parts"]))).alias("n"))
    return number_arrays(flat.select("doc_id", F.col("n.depth").alias("depths"), F.col("n.label").alias("labels")))


def session_trees(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """A ``session`` for each run of a user's events without a longer gap, a child for each event, its JSON key below."""
    key = F.coalesce(F.json_object_keys("props")[0], F.lit("none"))
    row = F.struct("ts", "event_id", F.array(node(1, F.col("event_type")), node(2, key)).alias("parts"))
    sessions = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.min("event_id").alias("doc_id"), F.sort_array(F.collect_list(row)).alias("rows"))
    flat = sessions.select("doc_id", F.concat(F.array(node(0, "session")), F.flatten(F.transform("rows", lambda r: r["parts"]))).alias("n"))
    return number_arrays(flat.select("doc_id", F.col("n.depth").alias("depths"), F.col("n.label").alias("labels")))


def text_trees(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Node table of ``text_arrays``."""
    return number_arrays(text_arrays(docs, id_col, text_col))


def text_arrays(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, depths, labels)``: ``document`` with a ``line`` for each line and a leaf for each word's class: number, capital, mixed or word."""
    kind = lambda w: F.when(w.rlike(r"^[0-9.,]+$"), "number").when(w.rlike(r"^\p{Lu}"), "capital").when(w.rlike(r"[^\p{L}.,]"), "mixed").otherwise("word")
    words = lambda line: F.filter(F.split(line, r"[\x20\x09-\x0D]+"), lambda w: w != "")
    lines = F.transform(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n"), lambda x: F.concat(F.array(node(1, "line")), F.transform(words(x), lambda w: node(2, kind(w)))))
    flat = docs.select(F.col(id_col).alias("doc_id"), F.concat(F.array(node(0, "document")), F.flatten(lines)).alias("n"))
    return flat.select("doc_id", F.col("n.depth").alias("depths"), F.col("n.label").alias("labels"))
