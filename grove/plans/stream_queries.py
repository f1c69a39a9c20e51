"""Registered queries of the SQL surface and of streams; the oracles are the same counts over the whole table."""

from __future__ import annotations

from pyspark.sql import functions as F

from grove.functions.registry import register
from grove.operators import analysis
from grove.operators.levelwise import mine
from grove.plans import oracle as O
from grove.plans.queries import NODE_COLUMNS, add, table, view
from grove.streaming import patterns as S

CODES = ["0:session", "0:session 1:click", "0:click 1:k", "0:session 1:view 1:view", "0:session 1:click 1:purchase"]


def _udtf(s, d):
    register(s)
    table(s, d, "pages").createOrReplaceTempView("grove_pages")
    return s.sql("SELECT n.* FROM grove_pages p, LATERAL html_nodes(p.page_id, p.html) n").select(*NODE_COLUMNS)


add("html_udtf", _udtf, O.nodes_sql("pages"))
events = lambda s, d: S.read(s, f"{d}/event[s].parquet")
add("sessions_windows", lambda s, d: S.run(S.event_windows(events(s, d))), "SELECT epoch(time_bucket(INTERVAL 1 DAY, ts))::BIGINT AS start_s, event_type, count(*) AS n FROM events GROUP BY ALL")
add("sliding_windows", lambda s, d: S.run(S.event_windows(events(s, d), "1 day", "6 hours")),
    "SELECT epoch(start)::BIGINT AS start_s, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR FOR k IN [0, 1, 2, 3]]) AS start FROM events) GROUP BY ALL")
add("stream_distinct", lambda s, d: S.run_stored(S.distinct_events(events(s, d), keys=("event_id", "event_type")).select("event_id", "event_type")), "SELECT DISTINCT event_id, event_type FROM events")
add("stream_doc_patterns", lambda s, d: S.run_closed(events(s, d), S.session_trees).transform(lambda t: S.document_counts(t, CODES)),
    f"{O.with_nodes('sessions')}, m AS ({O.matchings(3)}) SELECT code, count(DISTINCT doc_id) AS doc_count FROM m WHERE code IN ({', '.join(repr(c) for c in CODES)}) GROUP BY code")
add("stream_state", lambda s, d: S.run(S.running_counts(events(s, d)), "update").groupBy("user_id").agg(F.max("events").alias("events"), F.max("repeats").alias("repeats")),
    "SELECT user_id, count(*) AS events, sum(CASE WHEN event_type = before THEN 1 ELSE 0 END)::BIGINT AS repeats FROM (SELECT *, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) GROUP BY user_id")
add("stream_static_join", lambda s, d: S.run(S.label_weights(events(s, d), table(s, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("total"))).groupBy("event_type", "total").agg(F.count(F.lit(1)).alias("n"))),
    "SELECT event_type, count(*) AS total, count(*) AS n FROM events GROUP BY event_type")


def _optimized(s, d):
    classes = table(s, d, "labels").select("doc_id", F.col("quality").alias("y")).persist()
    nodes = view(s, d, "text").join(classes.select("doc_id"), "doc_id", "left_semi").persist()
    return analysis.optimized_patterns(nodes, mine(nodes, "0.2", "doc", "full", 2), classes, 5)


_H = lambda k, n: f"CASE WHEN {n} <= 0 OR {k} <= 0 OR {k} >= {n} THEN 0.0 ELSE -({k}/{n}) * log2({k}/{n}) - (1 - {k}/{n}) * log2(1 - {k}/{n}) END"
add("optimized_patterns", _optimized, f"""{O.with_nodes("text")},
labelled AS (SELECT * FROM nodes WHERE doc_id IN (SELECT doc_id FROM labels)),
m AS ({O.matchings(2).replace("nodes n", "labelled n")}),
y AS (SELECT doc_id, quality AS y FROM labels WHERE doc_id IN (SELECT doc_id FROM labelled)),
t AS (SELECT count(*)::DOUBLE AS n, sum(y)::DOUBLE AS k FROM y),
c AS (SELECT code, count(*)::DOUBLE AS n1, sum(y)::DOUBLE AS k1 FROM (SELECT DISTINCT code, doc_id FROM m) JOIN y USING (doc_id) GROUP BY code),
f AS (SELECT * FROM c, t WHERE n1 >= 0.2 * n)
SELECT code, n1, k1, round({_H("k", "n")} - n1 / n * ({_H("k1", "n1")}) - (n - n1) / n * ({_H("(k - k1)", "(n - n1)")}), 9) AS gain FROM f ORDER BY gain DESC, code LIMIT 5""")
