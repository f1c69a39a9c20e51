"""Host-level quality rules, in DataFrame functions only.

Every document gets its base measures; rule failures are summed by domain; each domain's failure rate is shrunk towards
all domains by a beta prior whose two parameters are fitted to the domains themselves; the domain's verdict is joined
back to its documents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.llm.common import SPACE, materialize

SYMBOLS = "#*$%&|<>"
#: A domain is rejected when its shrunken failure rate is above this.
MAX_HOST_RATE = 0.5
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50


def words_of(text: Column) -> Column:
    """Words of a text (maximal runs of other than ASCII white space); none for null."""
    trimmed = F.regexp_replace(F.coalesce(text, F.lit("")), rf"^{SPACE}|{SPACE}\z", "")
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE))


def base_measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """``(id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed)`` of every document.

    Repeated three-word windows are found without a self-join: every window becomes one long whose upper 40 bits are a
    hash and whose lower 24 bits are its place, the longs are sorted, and neighbours with equal hash are compared word
    for word. Work per text is n log n; only texts in which some hash repeats enter the second half. Texts of more than
    2^24 words (over 32 million characters) are refused by an error, not cut.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    base = docs.select(
        F.col(id_col).alias("_id"),
        F.col(host_col).cast("string").alias("_host"),
        words_of(F.col(text_col)).alias("_w"),
        F.length(F.translate(text, " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        lines.alias("_lines"),
    )
    spread = F.transform(
        F.col("_w"),
        lambda x, i: F.xxhash64(x, F.get("_w", i + 1), F.get("_w", i + 2)).bitwiseAND(F.lit(-(1 << 24))).bitwiseOR(i.cast("long")),
    )
    n = F.size("_w")
    windows = F.when(n < 3, F.array().cast("array<bigint>")).otherwise(F.sort_array(F.slice(spread, 1, F.greatest(n - 2, F.lit(1)))))
    fits = F.when(n > (1 << 24), F.raise_error(F.lit("text of more than 2^24 words")).cast("boolean")).otherwise(F.lit(True))
    base = base.filter(fits).select(
        "_id", "_host", "_w", n.cast("long").alias("n_words"), "word_chars", "n_symbols",
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"), windows.alias("_s"),
    )
    same_hash = F.filter(F.col("_s"), lambda x, i: (i > 0) & (F.shiftright(x, 24) == F.shiftright(F.get("_s", i - 1), 24)))
    base = base.withColumn("_pairs", F.size(same_hash))
    place = lambda x: x.bitwiseAND(F.lit((1 << 24) - 1)).cast("int")

    def equal(a: Column, b: Column) -> Column:
        same = lambda d: F.get("_w", place(a) + d) == F.get("_w", place(b) + d)
        return (F.shiftright(a, 24) == F.shiftright(b, 24)) & same(0) & same(1) & same(2)

    def neighbour(x: Column, i: Column) -> Column:
        last, following = F.get("_s", i - 1), F.get("_s", i + 1)
        return F.coalesce(F.when(i > 0, equal(x, last)), F.lit(False)) | F.coalesce(equal(x, following), F.lit(False))

    starts = F.transform(F.filter(F.col("_s"), neighbour), place)
    covered = F.size(F.array_distinct(F.flatten(F.transform(starts, lambda p: F.array(p, p + 1, p + 2)))))
    repeats = F.when(F.col("_pairs") > 0, covered).otherwise(F.lit(0)).cast("long")
    base = base.select(F.col("_id").alias(id_col), F.col("_host").alias("host"), "n_words", "word_chars", "n_symbols", "n_dup_lines", repeats.alias("n_repeat_words"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    return base.withColumn("base_failed", failed)


def host_rates(measures: DataFrame) -> DataFrame:
    """``(host, n_docs, n_failed, host_rate)``: failure rates shrunk by a beta prior fitted to all hosts.

    The prior has the pooled mean m and a strength s by the method of moments: s = m(1-m)/v - 1 with v the variance of
    the hosts' rates beyond their sampling noise, held within 1 and 1,000,000. A host with n documents then has rate
    (failed + s m) / (n + s). Rows with a null host form no host and are judged by the base rules alone.
    """
    hosts = measures.filter("host IS NOT NULL").groupBy("host").agg(F.count(F.lit(1)).alias("n_docs"), F.sum(F.col("base_failed").cast("long")).alias("n_failed"))
    pooled = hosts.agg(F.sum("n_docs").alias("_n"), F.sum("n_failed").alias("_k"), F.count(F.lit(1)).alias("_h"), F.sum(F.col("n_docs") * F.col("n_docs")).alias("_nn"), F.sum(F.col("n_failed") * F.col("n_failed") / F.col("n_docs")).alias("_kk"))
    m = F.when(F.col("_n") > 0, F.col("_k") / F.col("_n")).otherwise(F.lit(0.0))
    prior = pooled.select(m.alias("_m"), "_n", "_h", "_nn", (F.coalesce("_kk", F.lit(0.0)) - F.coalesce(F.col("_n") * m * m, F.lit(0.0))).alias("_between"))
    noise = (F.col("_h") - 1) * F.col("_m") * (1 - F.col("_m"))
    scale = F.col("_n") - F.col("_nn") / F.col("_n")
    v = F.when(scale > 0, (F.col("_between") - noise) / scale)
    strength = F.when(v > 0, F.greatest(F.lit(1.0), F.least(F.lit(1e6), F.col("_m") * (1 - F.col("_m")) / v - 1))).otherwise(F.lit(1e6))
    prior = prior.select("_m", strength.alias("_s"))
    shrunk = (F.col("n_failed") + F.col("_s") * F.col("_m")) / (F.col("n_docs") + F.col("_s"))
    return hosts.join(F.broadcast(prior), F.lit(True)).select("host", "n_docs", "n_failed", shrunk.alias("host_rate"))


def quality_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", max_host_rate: float = MAX_HOST_RATE) -> DataFrame:
    """Base measures, host rate and verdict of every document.

    ``kept`` is false if the base rules fail or the document's host has a shrunken failure rate above
    ``max_host_rate``. Null texts count as empty (and fail, having no words); null hosts leave the verdict to the base
    rules; repeated rows count each; an empty table gives an empty result; further columns are not read. The measures
    (a few numbers a row) are written once, so texts are read once. Host totals are partial sums in every task; hosts
    meet documents in a join that Spark may broadcast or split by size.
    """
    measures = materialize(base_measures(docs, id_col, text_col, host_col), "measures")
    rates = materialize(host_rates(measures).select("host", "host_rate"), "rates")  # of known size, so that few hosts need no shuffle
    joined = measures.join(rates, "host", "left")
    kept = ~F.col("base_failed") & F.coalesce(F.col("host_rate") <= max_host_rate, F.lit(True))
    return joined.select(id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "host_rate")


def op1_quality_rules(spark, sf_dir: str) -> DataFrame:
    return quality_rules(spark.read.parquet(f"{sf_dir}/documents.parquet")).withColumn("host_rate", F.round("host_rate", 9))


OP1_SQL = r"""
WITH base AS (
  SELECT doc_id, source AS host, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
lines AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM base),
windows AS (
  SELECT doc_id, p, w[p] || ' ' || w[p+1] || ' ' || w[p+2] AS g
  FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 2)) AS p FROM base WHERE len(w) >= 3)),
twice AS (SELECT doc_id, p FROM windows QUALIFY count(*) OVER (PARTITION BY doc_id, g) >= 2),
covered AS (SELECT doc_id, count(DISTINCT p + d) AS c FROM twice, (VALUES (0), (1), (2)) AS o(d) GROUP BY doc_id),
measures AS (
  SELECT b.doc_id, host, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
         length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
         (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(c, 0)::BIGINT AS n_repeat_words
  FROM base b JOIN lines USING (doc_id) LEFT JOIN covered USING (doc_id)),
judged AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM measures),
hosts AS (SELECT host, count(*)::DOUBLE AS n, sum(base_failed::INT)::DOUBLE AS k FROM judged WHERE host IS NOT NULL GROUP BY host),
pooled AS (SELECT sum(n) AS n, sum(k) / sum(n) AS m, count(*) AS h, sum(n * n) AS nn, sum(k * k / n) AS kk FROM hosts),
moments AS (SELECT m, (kk - n * m * m - (h - 1) * m * (1 - m)) / nullif(n - nn / n, 0) AS v FROM pooled),
prior AS (SELECT m, CASE WHEN v > 0 THEN greatest(1.0, least(1e6, m * (1 - m) / v - 1)) ELSE 1e6 END AS s FROM moments)
SELECT j.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND coalesce((k + s * m) / (n + s) <= 0.5, true) AS kept, round((k + s * m) / (n + s), 9) AS host_rate
FROM judged j LEFT JOIN hosts USING (host) CROSS JOIN prior
"""
