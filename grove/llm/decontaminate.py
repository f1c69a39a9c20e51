"""Benchmark decontamination by spaced seeds, in DataFrame functions only.

A spaced seed is a fixed mask over consecutive tokens; the tokens under its ones are hashed and the others ignored, so a
passage with some tokens replaced still shares seeds. Test and training hashes meet in a join, and every meeting point
is verified on the tokens around it: the best run along that alignment with +1 for an equal and -2 for another token.
An item of fewer than 18 tokens may also differ in every sixth token; two masks with a one at every second or third
place find it, since shifts of such a mask touch different tokens and one shift misses every replaced one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.llm.common import materialize

#: Fixed masks; a 1 is a token that counts. The first three serve items of ``SPAN`` tokens or more.
MASKS = ("110101100111", "101110011011", "111001101011")
SPAN = len(MASKS[0])
LEAST_SCORE = 10
#: Items of fewer tokens may differ in one token of ``PER_CHANGE``: none under 6, one under 12, two from there.
SHORT, PER_CHANGE = 18, 6
#: Masks of short items with the lengths they serve; items under 6 tokens are met whole, by a mask of their own length.
SHORT_MASKS = (("10101", 6, 11), ("1001001001", 12, SHORT - 1))
#: Seeds (24 bytes each) and hits (40 bytes each) that are broadcast at most; larger tables meet the documents in a shuffled join.
MAX_BROADCAST_SEEDS = 1_000_000
#: Tokens of a text that go through the seeds together; each place carries its piece, so the cost of a text stays linear.
PIECE = 512
SPLIT = r"[\x09-\x0D\x20!-/:-@\[-`{-~]+"


def token_hashes(text: Column) -> Column:
    """Hashes of the lower-case tokens between ASCII white space and punctuation; none for null."""
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), SPLIT), lambda x: x != "")
    return F.transform(words, lambda x: F.xxhash64(x))


def seed_at(tokens: str, place: str, mask: str) -> Column:
    """Hash of the mask laid on a place of the token column; one that runs over the end hashes what there is.

    No lambda, so that Spark compiles it: the seeds of all places are most of the work.
    """
    ones = [i for i, m in enumerate(mask) if m == "1"]
    return F.xxhash64(F.lit(mask), *[F.get(tokens, F.col(place) + o) for o in ones])


def pieces_of(tokens: Column, overlap: int) -> Column:
    """The token array in pieces of ``PIECE`` tokens and the ``overlap`` that follow them; none for no tokens."""
    cut = lambda t: F.transform(F.sequence(F.lit(0), F.size(t) - 1, F.lit(PIECE)), lambda i: F.slice(t, i + 1, PIECE + overlap))
    # a lambda over one element names the array, so that it is made once and not for each piece
    return F.get(F.transform(F.filter(F.array(tokens), lambda t: F.size(t) > 0), cut), F.lit(0))


def masks_for(shortest: set[int]) -> list[tuple[str, int, int]]:
    """The masks in use with the least and greatest length of the items they serve, for the item lengths under ``SHORT``."""
    whole = [("1" * n, n, n) for n in sorted(shortest) if n < PER_CHANGE]
    return [*((m, SPAN, 1 << 31) for m in MASKS), *whole, *(x for x in SHORT_MASKS if any(x[1] <= n <= x[2] for n in shortest))]


def item_seeds(items: DataFrame) -> tuple[DataFrame, list[str]]:
    """``(seed, item_id, item_pos)`` of ``items(item_id, item)``, and the masks in use."""
    short = {r["n"] for r in items.filter(F.size("item") < SHORT).select(F.size("item").alias("n")).distinct().collect()}  # at most SHORT values
    masks = masks_for(short)
    parts = []
    for mask, least, most in masks:
        own = items.filter(F.size("item").between(least, most))
        places = own.select("item_id", "item", F.explode(F.sequence(F.lit(0), F.size("item") - len(mask))).alias("item_pos"))
        parts.append(places.select("item_id", "item_pos", seed_at("item", "item_pos", mask).alias("seed")))
    table = parts[0]
    for p in parts[1:]:
        table = table.union(p)
    return table.distinct(), [m for m, _, _ in masks]


def overlap_score(tokens: Column, item: Column, start: Column) -> Column:
    """Best run of the alignment that lays the item's first token on place ``start``: +1 for equal, -2 for other tokens."""
    gains = F.transform(item, lambda x, k: F.when(F.coalesce(F.get(tokens, start + k) == x, F.lit(False)), 1).otherwise(-2))
    zero = F.struct(F.lit(0).alias("best"), F.lit(0).alias("run"))

    def add(a: Column, g: Column) -> Column:
        run = F.greatest(F.lit(0), a["run"] + g)
        return F.struct(F.greatest(a["best"], run).alias("best"), run.alias("run"))

    return F.aggregate(gains, zero, add, lambda a: a["best"])


def equal_tokens(tokens: Column, item: Column, start: Column) -> Column:
    """How many tokens of the item that alignment finds in their places."""
    return F.aggregate(F.transform(item, lambda x, k: F.coalesce(F.get(tokens, start + k) == x, F.lit(False)).cast("int")), F.lit(0), lambda a, x: a + x)


def find_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", least_score: int = LEAST_SCORE, least_item: int = 1, max_broadcast: int = MAX_BROADCAST_SEEDS) -> DataFrame:
    """``(id, text_hash, item_id, score)`` for every document and benchmark item that overlap.

    A pair overlaps if an alignment at one of its seed hits scores ``least_score``, or the item's whole length if that
    is less, or, for an item of fewer than 18 tokens, if all but every sixth of its tokens are in their places. ``score``
    is the best over all such alignments. Items of fewer than ``least_item`` tokens are left out; by default only those
    without tokens are, so a benchmark with items of one or two words should raise it. Null texts have no tokens;
    repeated documents give one row; empty tables give an empty result; further columns are not read.

    The seeds of the benchmark are broadcast after their number is checked; beyond the bound they meet the documents'
    seeds in a shuffled join that Spark may split at a common seed. Of the hits only the distinct alignments are stored
    and verified, and they meet the documents in the same way.
    """
    items = benchmark.select(F.col(item_col).alias("item_id"), token_hashes(F.col(item_text)).alias("item")).filter(F.size("item") >= max(least_item, 1))
    items = materialize(items, "items")
    seeds, masks = item_seeds(items)
    seeds = materialize(seeds, "seeds")
    whole = docs.select(F.col(id_col).alias("_id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("text_hash"), F.col(text_col).alias("_text"))
    # outer forms, since for the plain ones the optimizer infers filters on the arrays and computes the arrays twice
    pieces = whole.select("_id", "text_hash", F.posexplode_outer(pieces_of(token_hashes(F.col("_text")), max(map(len, masks)) - 1)).alias("_piece", "_t"))
    places = pieces.select("_id", "text_hash", "_piece", "_t", F.posexplode_outer("_t").alias("_in", "_token")).filter(F.col("_in") < PIECE)
    seeded = places.select("_id", "text_hash", (F.col("_piece") * PIECE + F.col("_in")).alias("_at"), F.array(*[seed_at("_t", "_in", m) for m in masks]).alias("_s"))
    spread = seeded.select("_id", "text_hash", "_at", F.explode_outer("_s").alias("seed"))
    met = spread.join(F.broadcast(seeds) if seeds.count() <= max_broadcast else seeds, "seed")
    met = materialize(met.select("_id", "text_hash", "item_id", (F.col("_at") - F.col("item_pos")).alias("_start")).distinct(), "met")
    few = met.count() <= max_broadcast
    # gathered by document first, so that only texts with hits are cut again, once, and no text moves if the hits are few
    held = met.groupBy("_id", "text_hash").agg(F.collect_list(F.struct("item_id", "_start")).alias("_places"))
    same = held["_id"].eqNullSafe(whole["_id"]) & (held["text_hash"] == whole["text_hash"])
    held = whole.join(F.broadcast(held) if few else held, same).select(held["_id"], held["text_hash"], token_hashes(F.col("_text")).alias("_t"), "_places")
    held = held.select("_id", "text_hash", "_t", F.explode("_places").alias("_p")).select("_id", "text_hash", "_t", "_p.*")
    hits = held.join(F.broadcast(items) if few else items, "item_id")
    hits = hits.withColumn("score", overlap_score(F.col("_t"), F.col("item"), F.col("_start")))
    n = F.size("item")
    near = (n < SHORT) & (equal_tokens(F.col("_t"), F.col("item"), F.col("_start")) >= n - F.floor(n / PER_CHANGE))
    hits = hits.filter((F.col("score") >= F.least(F.lit(least_score), n)) | near)
    return hits.groupBy("_id", "text_hash", "item_id").agg(F.max("score").cast("long").alias("score")).select(F.col("_id").alias(id_col), "text_hash", "item_id", "score")


def drop_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of ``docs`` that overlap no benchmark item, with their columns; rows are told apart by id and text."""
    leaks = materialize(find_leaks(docs, benchmark, id_col, text_col, **options).select(F.col(id_col).alias("_leak"), F.col("text_hash").alias("_hash")).distinct(), "leaks")
    same = docs[id_col].eqNullSafe(leaks["_leak"]) & (F.xxhash64(F.coalesce(docs[text_col], F.lit(""))) == leaks["_hash"])
    return docs.join(leaks, same, "left_anti")


def op9_decontamination(spark, sf_dir: str) -> DataFrame:
    docs, items = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    return find_leaks(docs, items).groupBy("doc_id", "item_id").agg(F.max("score").alias("score"))


def _sql() -> str:
    masks = masks_for(set(range(1, SHORT)))

    def windows(source: str, tokens: str, key: str, pos: str, own: bool) -> str:
        parts = []
        for i, (mask, least, most) in enumerate(masks):
            ones = " || ' ' || ".join(f"{tokens}[p + {o}]" for o, m in enumerate(mask) if m == "1")
            held = f"len({tokens}) BETWEEN {least} AND {most}" if own else f"len({tokens}) >= {len(mask)}"
            parts.append(f"SELECT {key}, p AS {pos}, {i} AS m, {ones} AS seed FROM (SELECT {key}, {tokens}, unnest(generate_series(1, len({tokens}) - {len(mask) - 1})) AS p FROM {source} WHERE {held})")
        return " UNION ALL ".join(parts)

    split = "list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\\x09-\\x0D\\x20!-/:-@\\[-`{-~]+'), lambda x: x <> '')"
    return f"""
WITH d AS (SELECT doc_id, {split} AS t FROM documents),
b AS (SELECT * FROM (SELECT item_id, {split} AS u FROM benchmark) WHERE len(u) >= 1),
bs AS MATERIALIZED ({windows("b", "u", "item_id", "ip", True)}),
ds AS (SELECT * FROM ({windows("d", "t", "doc_id", "dp", False)}) WHERE m IN (SELECT m FROM bs)),
met AS (SELECT DISTINCT doc_id, item_id, dp - ip AS start FROM ds JOIN bs USING (m, seed)),
aligned AS (SELECT doc_id, item_id, len(u) AS n, list_transform(generate_series(1, len(u)), lambda k: CASE WHEN start + k >= 1 AND t[greatest(start + k, 1)] = u[k] THEN 1 ELSE -2 END) AS gains
  FROM met JOIN d USING (doc_id) JOIN b USING (item_id)),
scored AS (
  SELECT doc_id, item_id, n, len(list_filter(gains, lambda x: x = 1)) AS equal,
         list_reduce(list_prepend({{'best': 0, 'run': 0}}, list_transform(gains, lambda x: {{'best': 0, 'run': x}})),
         lambda a, g: {{'best': greatest(a.best, greatest(0, a.run + g.run)), 'run': greatest(0, a.run + g.run)}}).best AS score
  FROM aligned)
SELECT doc_id, item_id, max(score)::BIGINT AS score FROM scored WHERE score >= least({LEAST_SCORE}, n) OR n < {SHORT} AND equal >= n - n // {PER_CHANGE} GROUP BY doc_id, item_id
"""


OP9_SQL = _sql()
