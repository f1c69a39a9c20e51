"""Document quality by hierarchical empirical Bayes.

A document's own evidence is the sum of log-odds of the words and style marks it contains, learned from labelled
documents under a normal prior that shrinks them towards 0, and calibrated on labelled documents that they have not
seen. Hosts and, inside them, paths get a posterior rate of bad documents from the evidence of all their documents, each
level shrunk towards the one above by a beta prior fitted to the sites themselves. A document's verdict joins its own
evidence with its path's posterior.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.llm.common import materialize
from grove.operators.levelwise import settings

#: Labelled documents that a model is fitted to, at most (those with the smallest hash of their id).
SAMPLE = 8000
#: A mark is used if this many labelled documents hold it and bad ones so many standard errors more or less often than
#: others; at most so many marks, the strongest first.
LEAST_DOCS, LEAST_Z, MOST_MARKS = 4, 4.0, 3000
REJECT_ABOVE = 0.85
#: Rows that a Python worker gets at once; texts and the columns kept beside them wait in memory for a batch to be scored.
BATCH_ROWS = 200
WORD = re.compile(r"[^\W\d_]{2,}")
MARKS = "#*$%&|<>!"
SYMBOLS = str.maketrans("", "", MARKS)


def style(text: str, words: list[str]) -> list[str]:
    """Marks of form: shares of symbols, capitals, repeated and distinct words and lines, and length, each in steps."""
    n, m = max(len(text), 1), max(len(words), 1)
    lines = [x for x in text.split("\n") if x.strip()]
    top = max(Counter(words).values(), default=0)
    triples = set(zip(words, words[1:], words[2:], strict=False)) if len(words) > 3 else ()
    steps = lambda x: min(9, int(10 * x))
    tokens = text.split()
    return [
        f"symbols:{min(9, int(40 * (n - len(text.translate(SYMBOLS))) / n))}",
        f"symbolic:{steps(sum(x[-1] in MARKS for x in tokens) / max(len(tokens), 1))}",
        f"capitals:{steps(sum(map(str.isupper, words)) / m)}",
        f"repeats:{steps(1 - len(triples) / (len(words) - 2)) if len(words) > 3 else 0}",
        f"lines:{steps(1 - len(set(lines)) / len(lines)) if lines else 0}",
        f"top:{steps(top / m)}", f"length:{min(20, int(math.log2(len(words) + 1)))}", f"word:{min(15, sum(map(len, words)) // m)}",
    ]


def marks(text: str | None) -> set[str]:
    """What a text contains: its distinct lower-case words and its style marks; null is as empty."""
    text = text if isinstance(text, str) else ""
    words = WORD.findall(text)
    return {w.lower() for w in words} | set(style(text, words))


@dataclass
class Model:
    weights: dict[str, float]  # log-odds of being bad
    slope: float = 1.0
    offset: float = 0.0
    prior: float = 0.0  # logit of the labelled share of bad documents

    def evidence(self, text: str | None) -> float:
        return sum(self.weights[m] for m in self.weights.keys() & marks(text))

    def logit(self, text: str | None) -> float:
        return self.slope * self.evidence(text) + self.offset


def labelled(docs: DataFrame, labels: DataFrame, sample: int, id_col: str, text_col: str, reject_toxic: bool) -> DataFrame:
    """``(id, bad, text)`` of a bounded sample of the labelled documents, by the smallest hashes of their ids.

    An id that is labelled more than once is bad if any of its labels says so; labels with a null quality are left out.
    """
    bad = (F.col("quality") == 0) | (F.coalesce(F.col("toxic"), F.lit(0)) == 1) if reject_toxic and "toxic" in labels.columns else F.col("quality") == 0
    known = labels.filter("doc_id IS NOT NULL AND quality IS NOT NULL").groupBy(F.col("doc_id").alias("id")).agg(F.max(bad.cast("int")).alias("bad"))
    chosen = materialize(known.orderBy(F.xxhash64("id"), "id").limit(sample), "labelled")
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "id")
    return materialize(rows, "sample")


def fit(rows: DataFrame) -> Model:
    """Log-odds from three quarters of the labelled documents, calibration from the rest.

    Marks are counted on the executors; the driver gets those that enough documents hold, and which of the chosen ones
    each document of the sample has.
    """

    def spread(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for lo in range(0, len(batch), 200):
                part = batch.iloc[lo : lo + 200]
                found = [(m, b) for t, b in zip(part["text"], part["bad"], strict=True) for m in (*marks(t), "")]
                yield pd.DataFrame(found, columns=["mark", "bad"])

    part = F.pmod(F.xxhash64("id", F.lit("part")), F.lit(4))
    counts = rows.filter(part != 0).select("text", "bad").mapInPandas(spread, "mark string, bad int").groupBy("mark").agg(F.sum("bad").alias("b"), F.count(F.lit(1)).alias("n"))
    table = {r["mark"]: (r["b"], r["n"] - r["b"]) for r in counts.filter(F.col("n") >= LEAST_DOCS).collect()}
    bad, good = table.pop("", (0, 0))
    if not bad or not good:
        return Model({}, 0.0, -30.0 if good else 0.0, -30.0 if good else 0.0)
    strength = {}
    for m, (b, g) in table.items():
        n, share = b + g, bad / (bad + good)
        strength[m] = abs(b - n * share) / math.sqrt(max(n * share * (1 - share) * (1 - n / (bad + good)), 1e-9))
    names = sorted((m for m in strength if strength[m] >= LEAST_Z), key=lambda m: (-strength[m], m))[:MOST_MARKS]
    index = {m: i for i, m in enumerate(names)}

    def project(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"marks": [sorted(index[m] for m in index.keys() & marks(t)) for t in batch["text"]], "bad": batch["bad"], "held": batch["held"]})

    found = rows.select("id", "text", "bad", (part == 0).alias("held")).select("text", "bad", "held").mapInPandas(project, "marks array<int>, bad int, held boolean").toPandas()
    y = found["bad"].to_numpy(float)
    held = found["held"].to_numpy(bool)
    flat = np.concatenate([np.asarray(x, np.int64) for x in found["marks"]] or [np.zeros(0, np.int64)])
    row = np.repeat(np.arange(len(found)), [len(x) for x in found["marks"]])
    w = ridge_logistic(row, flat, y, ~held, len(names), math.log(bad / good))
    model = Model({m: float(w[i]) for m, i in index.items() if w[i]}, prior=math.log(bad / good))
    e = np.bincount(row, w[flat], len(found))[held]
    model.slope, model.offset = calibrate(e, y[held], model.prior)
    return model


def ridge_logistic(row: np.ndarray, mark: np.ndarray, y: np.ndarray, use: np.ndarray, n: int, offset: float, ridge: float = 0.5, rounds: int = 400, rate: float = 0.3) -> np.ndarray:
    """Log-odds of each mark by adaptive gradient steps, with a normal prior of mean 0; ``(row, mark)`` lists the ones."""
    w, seen = np.zeros(n), np.full(n, 1e-3)
    b, seen_b = offset, 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(np.bincount(row, w[mark], len(y)) + b, -30, 30)))
        miss = (y - p) * use
        slope = np.bincount(mark, miss[row], n) - ridge * w
        seen += slope**2
        w += rate * slope / np.sqrt(seen)
        seen_b += miss.sum() ** 2
        b += rate * miss.sum() / math.sqrt(seen_b)
    return w


def calibrate(e: np.ndarray, y: np.ndarray, prior: float, rounds: int = 50) -> tuple[float, float]:
    """Slope and offset of a logistic fit by Newton steps, with a weak pull to (1/2, prior)."""
    a, b = 0.5, prior
    x = np.stack([e, np.ones_like(e)])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a * e + b, -30, 30)))
        slope = x @ (y - p) - 0.1 * np.array([a - 0.5, b - prior])
        curve = (x * (p * (1 - p) + 1e-9)) @ x.T + 0.1 * np.eye(2)
        step = np.linalg.solve(curve, slope)
        a, b = a + float(np.clip(step[0], -1, 1)), b + float(np.clip(step[1], -2, 2))
        if np.abs(step).max() < 1e-8:
            break
    return max(a, 0.0), b


def own_logit(text: Column, model: Model) -> Column:
    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        return pd.Series([model.logit(t) for t in texts], dtype=float)

    return score(text)


def _prior(rates: DataFrame, n: str, k: str) -> Column:
    """Strength of the beta prior that explains how much the rates ``k / n`` differ beyond sampling noise."""
    N, K = F.sum(n), F.sum(k)
    m = F.try_divide(K, N)
    between = F.sum(F.col(k) * F.col(k) / F.col(n)) - N * m * m
    v = F.try_divide(between - (F.count(F.lit(1)) - 1) * m * (1 - m), N - F.try_divide(F.sum(F.col(n) * F.col(n)), N))  # null for one site
    return F.coalesce(F.when(v > 0, F.greatest(F.lit(1.0), F.least(F.lit(1e4), m * (1 - m) / v - 1))), F.lit(1e4))


def site_posteriors(scored: DataFrame) -> DataFrame:
    """``(host, path, host_rate, path_rate, global_rate)`` from ``(host, path, p)`` with one row for each document.

    Sums of probabilities by (host, path), then by host, then over all; each level is shrunk towards the one above. No
    row but the totals of a site moves, so a site with any share of the documents is partial sums.
    """
    paths = materialize(scored.groupBy("host", "path").agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum("p").alias("k")), "paths")
    hosts = paths.groupBy("host").agg(F.sum("n").alias("hn"), F.sum("k").alias("hk"))
    top = hosts.agg((F.sum("hk") / F.sum("hn")).alias("global_rate"), _prior(hosts, "hn", "hk").alias("hs"))
    within = paths.agg(_prior(paths, "n", "k").alias("ps"))
    hosts = hosts.crossJoin(F.broadcast(top)).select("host", "global_rate", ((F.col("hk") + F.col("hs") * F.col("global_rate")) / (F.col("hn") + F.col("hs"))).alias("host_rate"))
    joined = paths.join(hosts, paths["host"].eqNullSafe(hosts["host"])).drop(hosts["host"]).crossJoin(F.broadcast(within))
    return materialize(joined.select("host", "path", "global_rate", "host_rate", ((F.col("k") + F.col("ps") * F.col("host_rate")) / (F.col("n") + F.col("ps"))).alias("path_rate")), "sites")


def _logit(p: Column) -> Column:
    q = F.least(F.lit(1 - 1e-6), F.greatest(F.lit(1e-6), p))
    return F.log(q / (1 - q))


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", path_col: str = "lang", sample: int = SAMPLE, reject_toxic: bool = True, reject_above: float = REJECT_ABOVE, columns: list[str] | None = None) -> DataFrame:
    """``docs`` with ``_own``, ``_host_rate``, ``_path_rate``, ``_posterior`` and ``_rejected`` added; all rows stay.

    ``columns`` names the columns of ``docs`` to keep, by default all. Bad means labelled quality 0, or toxic too unless
    ``reject_toxic`` is off. Null texts are as empty ones; a null host or path is a site of its own; repeated rows count
    each; without labels of both kinds nothing is rejected; a posterior of exactly ``reject_above`` is kept. The host of
    a source is what comes before its first slash, the path that column's section after it or else ``path_col``, which
    stands in for a path where sources have none. Texts are scored in one pass, which stores the kept columns with their
    scores; totals and verdicts read only that table, and the model and the sites' totals are small.
    """
    with settings(docs.sparkSession, **{"spark.sql.execution.arrow.maxRecordsPerBatch": str(BATCH_ROWS)}):
        model = fit(labelled(docs, labels, sample, id_col, text_col, reject_toxic))
        columns = docs.columns if columns is None else columns
        source = F.col(host_col).cast("string")
        host = F.substring_index(source, "/", 1)
        path = F.when(source.contains("/"), F.regexp_extract(source, "/([^/]*)", 1)).otherwise(F.col(path_col).cast("string") if path_col in docs.columns else F.lit(None).cast("string"))
        keys = {"_host": F.coalesce(F.concat(F.lit("h"), host), F.lit("")), "_path": F.coalesce(F.concat(F.lit("p"), path), F.lit(""))}
        scored = docs.withColumns({**keys, "_own": own_logit(F.col(text_col), model)}).select(*columns, "_host", "_path", "_own")
        scored = materialize(scored, "scored")
    chance = 1 / (1 + F.exp(-F.col("_own")))
    sites = site_posteriors(scored.select(F.col("_host").alias("host"), F.col("_path").alias("path"), chance.alias("p")))
    sites = sites.select(F.col("host").alias("_host"), F.col("path").alias("_path"), F.col("host_rate").alias("_host_rate"), F.col("path_rate").alias("_path_rate"), F.col("global_rate").alias("_global"))
    joined = scored.join(sites, ["_host", "_path"], "left")
    posterior = 1 / (1 + F.exp(-(F.col("_own") + _logit(F.col("_path_rate")) - _logit(F.col("_global")))))
    out = joined.withColumn("_posterior", posterior).withColumn("_rejected", F.col("_posterior") > reject_above)
    return out.select(*columns, "_own", "_host_rate", "_path_rate", "_posterior", "_rejected")


def keep_good(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that are not rejected, with their columns."""
    return classify(docs, labels, **options).filter(~F.col("_rejected")).select(*docs.columns)


def op10_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source", "lang")
    found = classify(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), columns=["doc_id", "source"])
    return found.select("doc_id", "source", F.col("_host_rate").alias("host_rate"), F.col("_path_rate").alias("path_rate"), F.col("_posterior").alias("posterior"), F.col("_rejected").alias("rejected"), (~F.col("_rejected")).alias("kept"))
