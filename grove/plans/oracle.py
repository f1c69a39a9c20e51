"""DuckDB texts that compute the same results another way: node tables by list building or a token stack, and patterns of
up to four nodes by joins of whole matchings, one for each shape."""

from __future__ import annotations

VOID = "'area','base','br','col','embed','hr','img','input','link','meta','source','track','wbr'"
TOKENS = r"(?is)<!--.*?-->|<![^>]*>|<script\b[^>]*>.*?</script\s*>|<style\b[^>]*>.*?</style\s*>|</?[a-z][^>]*>|[^<]+|<"
BLANK = r"^[ \t\n\r\f\v]*$"


def _place(name: str) -> str:
    """1-based place of the innermost open element of a name; 0 for none."""
    return f"CASE WHEN list_contains(labels, {name}) THEN len(labels) - list_position(list_reverse(labels), {name}) + 1 ELSE 0 END"


def page_nodes(where: str = "true") -> str:
    """CTEs ending in ``base(doc_id, pre, parent, depth, label)`` for pages."""
    lists = ", ".join(_place(f"'{x}'") for x in ("ul", "ol", "menu", "dir"))
    return rf"""
tok AS (SELECT page_id, unnest(t) AS tok, generate_subscripts(t, 1) AS i FROM (SELECT page_id, regexp_extract_all(html, '{TOKENS}') AS t FROM pages WHERE {where})),
named AS (SELECT *, lower(regexp_extract(tok, '^</?([a-zA-Z][^\s/>]*)', 1)) AS name FROM tok),
kinds AS (
  SELECT page_id, i, name,
         CASE WHEN starts_with(tok, '<!') THEN 'skip'
              WHEN NOT starts_with(tok, '<') OR length(tok) = 1 THEN CASE WHEN regexp_matches(tok, '{BLANK}') THEN 'skip' ELSE 'text' END
              WHEN starts_with(tok, '</') THEN 'close'
              WHEN name IN ('script', 'style') THEN CASE WHEN regexp_matches(regexp_extract(tok, '(?s)^<[^>]*>(.*)<', 1), '{BLANK}') THEN 'leaf' ELSE 'raw' END
              WHEN name IN ({VOID}) OR regexp_matches(tok, '/>$') THEN 'leaf' ELSE 'open' END AS kind
  FROM named),
steps AS (SELECT page_id, name, kind, row_number() OVER (PARTITION BY page_id ORDER BY i) AS i FROM kinds WHERE kind <> 'skip'),
walk(page_id, i, n, labels, pres, kind, name, pre, parent, depth) AS (
  SELECT page_id, 0::BIGINT, 0, []::VARCHAR[], []::INT[], 'start', '', 0, NULL::INT, 0 FROM (SELECT DISTINCT page_id FROM steps)
  UNION ALL
  SELECT page_id, i, n + CASE kind WHEN 'close' THEN 0 WHEN 'raw' THEN 2 ELSE 1 END,
         CASE WHEN kind = 'open' THEN list_append(labels[1:cut], name) ELSE labels[1:cut] END,
         CASE WHEN kind = 'open' THEN list_append(pres[1:cut], n) ELSE pres[1:cut] END,
         kind, CASE WHEN kind = 'text' THEN '#text' ELSE name END, n, CASE WHEN cut > 0 THEN pres[cut] END, cut
  FROM (SELECT s.page_id, s.i, s.kind, s.name, w.n, w.labels, w.pres,
               CASE WHEN s.kind = 'text' THEN len(labels)
                    WHEN s.kind = 'close' THEN CASE WHEN {_place("s.name")} > 0 THEN {_place("s.name")} - 1 ELSE len(labels) END
                    WHEN s.name = 'p' AND {_place("'p'")} > 0 THEN {_place("'p'")} - 1
                    WHEN s.name = 'li' AND {_place("'li'")} > greatest({lists}) THEN {_place("'li'")} - 1
                    ELSE len(labels) END AS cut
        FROM walk w JOIN steps s ON s.page_id = w.page_id AND s.i = w.i + 1)),
base AS (
  SELECT page_id AS doc_id, pre, parent, depth, name AS label FROM walk WHERE kind NOT IN ('start', 'close')
  UNION ALL SELECT page_id, pre + 1, pre, depth + 1, '#text' FROM walk WHERE kind = 'raw')"""


SEQUENCES = {
    "conv": "SELECT conv_id AS doc_id, list_concat([{'d': 0, 'l': 'conversation'}], list({'d': 1, 'l': role} ORDER BY turn)) AS s FROM conversations GROUP BY conv_id",
    "orders": """SELECT l_orderkey AS doc_id, list_concat([{'d': 0, 'l': 'order'}, {'d': 1, 'l': any_value(o_orderpriority)}],
        flatten(list([{'d': 1, 'l': 'line'}, {'d': 2, 'l': 'flag=' || l_returnflag}, {'d': 2, 'l': 'status=' || l_linestatus}]
        ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_returnflag, l_linestatus))) AS s
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey""",
    "part": "SELECT p_partkey AS doc_id, [{'d': 0, 'l': p_brand}, {'d': 1, 'l': p_type}, {'d': 2, 'l': 'size' || (p_size // 10)}] AS s FROM part",
    "geo": """SELECT r_regionkey::BIGINT AS doc_id, list_concat([{'d': 0, 'l': any_value(r_name)}], flatten(list(x ORDER BY n_name))) AS s FROM (
        SELECT r_regionkey, r_name, n_name, list_concat([{'d': 1, 'l': n_name}], list({'d': 2, 'l': c_mktsegment} ORDER BY c_mktsegment)) AS x
        FROM region JOIN nation ON r_regionkey = n_regionkey JOIN (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer) ON c_nationkey = n_nationkey
        GROUP BY r_regionkey, r_name, n_name) GROUP BY r_regionkey""",
    "sessions": """SELECT min(event_id) AS doc_id, list_concat([{'d': 0, 'l': 'session'}], flatten(list([{'d': 1, 'l': event_type}, {'d': 2, 'l': json_keys(props)[1]}] ORDER BY ts, event_id))) AS s
        FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS part
              FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events))
        GROUP BY user_id, part""",
    "text": r"""SELECT doc_id, list_concat([{'d': 0, 'l': 'document'}], flatten(list_transform(string_split(text, chr(10)), lambda x: list_concat([{'d': 1, 'l': 'line'}],
        list_transform(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda w: w <> ''), lambda w: {'d': 2, 'l': CASE WHEN regexp_matches(w, '^[0-9.,]+$') THEN 'number' WHEN regexp_matches(w, '^\p{Lu}') THEN 'capital' WHEN regexp_matches(w, '[^\p{L}.,]') THEN 'mixed' ELSE 'word' END}))))) AS s FROM documents""",
    "toy1": "SELECT unnest([0, 1, 2, 3]) AS doc_id, unnest([[{'d': 0, 'l': 'C'}, {'d': 1, 'l': 'B'}, {'d': 1, 'l': 'A'}, {'d': 2, 'l': 'C'}, {'d': 2, 'l': 'B'}], [{'d': 0, 'l': 'B'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'B'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'A'}, {'d': 3, 'l': 'C'}], [{'d': 0, 'l': 'A'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'B'}, {'d': 1, 'l': 'A'}, {'d': 2, 'l': 'B'}], [{'d': 0, 'l': 'A'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'A'}, {'d': 2, 'l': 'C'}, {'d': 1, 'l': 'C'}]]) AS s",
    "toy2": "SELECT unnest([0, 1, 2, 3]) AS doc_id, unnest([[{'d': 0, 'l': 'C'}, {'d': 1, 'l': 'B'}, {'d': 1, 'l': 'A'}, {'d': 2, 'l': 'C'}, {'d': 2, 'l': 'B'}], [{'d': 0, 'l': 'B'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'B'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'A'}, {'d': 3, 'l': 'C'}], [{'d': 0, 'l': 'A'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'B'}, {'d': 1, 'l': 'A'}, {'d': 1, 'l': 'B'}], [{'d': 0, 'l': 'A'}, {'d': 1, 'l': 'C'}, {'d': 2, 'l': 'A'}, {'d': 2, 'l': 'C'}, {'d': 1, 'l': 'C'}]]) AS s",
}


def view_nodes(view: str, where: str = "true") -> str:
    """CTEs ending in ``base`` for a view: pages, or a sequence of depths (up to 3) and labels."""
    if view == "pages":
        return page_nodes(where)
    return f"""
seq AS ({SEQUENCES[view]}),
flat AS (SELECT doc_id, (generate_subscripts(s, 1) - 1)::INT AS pre, unnest(s) AS x FROM seq),
lab AS (SELECT doc_id, pre, x.d::INT AS depth, x.l AS label FROM flat),
base AS (
  SELECT doc_id, pre, depth, label,
         CASE depth WHEN 0 THEN NULL WHEN 1 THEN 0
              WHEN 2 THEN max(CASE WHEN depth = 1 THEN pre END) OVER w ELSE max(CASE WHEN depth = 2 THEN pre END) OVER w END AS parent
  FROM lab WINDOW w AS (PARTITION BY doc_id ORDER BY pre))"""


NODES = "nodes AS (SELECT doc_id, pre, parent, depth, replace(replace(replace(label, '%', '%25'), ' ', '%20'), ':', '%3A') AS label, label AS raw FROM base)"


def with_nodes(view: str, where: str = "true") -> str:
    return f"WITH RECURSIVE {view_nodes(view, where).strip()},\n{NODES}"


def nodes_sql(view: str) -> str:
    return f"""{with_nodes(view)}
SELECT a.doc_id, a.pre, a.parent, a.depth, a.raw AS label, (row_number() OVER (PARTITION BY a.doc_id, a.parent ORDER BY a.pre) - 1)::INT AS sib,
       (coalesce((SELECT min(b.pre) FROM nodes b WHERE b.doc_id = a.doc_id AND b.pre > a.pre AND b.depth <= a.depth), (SELECT max(c.pre) + 1 FROM nodes c WHERE c.doc_id = a.doc_id)) - 1)::INT AS last
FROM nodes a"""


def shapes(size: int) -> list[list[int]]:
    """Parents of nodes 1, 2, ... for every ordered tree of a size, in preorder."""
    out = [[]]
    for k in range(1, size):
        grown = []
        for up in out:
            at = k - 1
            while at is not None:
                grown.append([*up, at])
                at = up[at - 1] if at else None
        out = grown
    return out


def shape_select(up: list[int]) -> str:
    """All matchings of one shape: ``(code, size, doc_id, root, leaf)``."""
    size, depth = len(up) + 1, [0]
    joins, code = "nodes n0", "'0:' || n0.label"
    for i, p in enumerate(up, 1):
        depth.append(depth[p] + 1)
        left = max((j for j in range(1, i) if up[j - 1] == p), default=None)
        joins += f" JOIN nodes n{i} ON n{i}.doc_id = n0.doc_id AND n{i}.parent = n{p}.pre" + (f" AND n{i}.pre > n{left}.pre" if left else "")
        code += f" || ' {depth[i]}:' || n{i}.label"
    return f"SELECT {code} AS code, {size} AS size, n0.doc_id, n0.pre AS root, n{size - 1}.pre AS leaf FROM {joins}"


def matchings(max_size: int, least: int = 1) -> str:
    return "\nUNION ALL ".join(shape_select(up) for k in range(least, max_size + 1) for up in shapes(k))


COUNTS = "SELECT code, size::INT AS size, count(DISTINCT doc_id * 1000000 + root) AS occ_count, count(DISTINCT doc_id) AS doc_count, count(DISTINCT doc_id * 1000000 + leaf) AS occ_rows FROM m GROUP BY code, size"


def enough(sigma: str, measure: str) -> str:
    total = "(SELECT count(*) + 1 FROM nodes)" if measure == "occ" else "(SELECT count(DISTINCT doc_id) FROM nodes)"
    return f"{measure}_count >= CAST({sigma} AS DECIMAL(10,6)) * {total}"


def mined(view: str, sigma: str, measure: str, max_size: int, where: str = "true") -> str:
    """CTEs ending in ``f``, the frequent patterns."""
    return f"{with_nodes(view, where)},\nm AS ({matchings(max_size)}),\nc AS ({COUNTS}),\nf AS (SELECT * FROM c WHERE {enough(sigma, measure)})"


def mine_sql(view: str, sigma: str, measure: str, max_size: int) -> str:
    return f"{mined(view, sigma, measure, max_size)}\nSELECT code, size, occ_count, doc_count FROM f"
