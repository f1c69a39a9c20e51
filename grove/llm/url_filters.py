"""Allow and block rules on URL hosts and path prefixes, matched by a sorted range join.

A host is turned round label by label (``www.example.com`` -> ``com.example.www.``), which makes "this host and all its
subdomains" one interval of keys. Rules sorted by key are then properly nested or disjoint intervals, and one sweep over
sorted hosts keeps the stack of the rules that are open at each host; the path prefix is checked on that stack only.
"""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.llm.common import materialize

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


#: Fixed values of the query's contract.
RULES = (
    Rule("block", "com", "/en/"),
    Rule("allow", "example.com", "/en/7"),
    Rule("allow", "net", "/de/"),
    Rule("block", "example.net", "/de/8"),
    Rule("block", "org", "/es/"),
)

#: Rules sent to every task at once; larger sets are swept in several passes of that many.
MAX_SENT_RULES = 200_000


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, ASCII lower-cased; empty without ``://`` or for null."""
    rest = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(rest, UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """After the host up to ``?``, ``#`` or the end; empty without ``://`` or for null."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def host_key(host: str) -> str:
    return ".".join(reversed(host.split("."))) + "."


def sweep(hosts: pd.Series, paths: pd.Series, rules: list[Rule]) -> list[Rule | None]:
    """The rule that decides (or None) for each URL; ``rules`` sorted by ``host_key``.

    Both sides are walked in key order. A rule is pushed when its interval begins and popped when a key lies beyond it,
    so the stack holds exactly the rules whose host covers the present key, shortest host first.
    """
    keys = [host_key(h) for h in hosts]
    found: list[Rule | None] = [None] * len(keys)
    stack: list[tuple[str, Rule]] = []
    starts = [(host_key(r.host), r) for r in rules]
    at = 0
    paths = list(paths)
    for i in sorted(range(len(keys)), key=keys.__getitem__):
        key, path = keys[i], paths[i]
        while at < len(starts) and starts[at][0] <= key:
            while stack and not starts[at][0].startswith(stack[-1][0]):
                stack.pop()
            stack.append(starts[at])
            at += 1
        while stack and not key.startswith(stack[-1][0]):
            stack.pop()
        found[i] = max((r for _, r in stack if path.startswith(r.path)), key=lambda r: (len(r.text), len(r.host), r.verdict == "block"), default=None)
    return found


def judge_urls(pages: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "page_id", url_col: str = "url", default: str = "allow", max_sent: int = MAX_SENT_RULES) -> DataFrame:
    """``(id, host, path, rule, verdict)``: the longest rule that fits each URL decides; ``default`` where none fits.

    A rule fits its host and every subdomain if the URL's path starts with the rule's path. Longest means the length of
    host plus path, then the longer host, then block over allow. Null URLs and URLs without ``://`` have an empty host
    and path, fit no rule and get ``default``. Ids of any type and size, null too, stay as they are, since only hosts and
    paths enter Python. Repeated rows are judged one by one; an empty table gives an empty result; further columns of
    ``pages`` are not read. Rows never move: each Arrow batch is sorted and swept in its own task, so a host with any
    share of the rows is split as the input files are. Of more than ``max_sent`` rules each run of so many, in key order,
    is one pass; the best rule so far is stored between passes, so no task holds more rules than that.
    """
    for r in rules:
        if r.verdict not in ("allow", "block"):
            raise ValueError(f"unknown verdict {r.verdict!r}")
    ordered = sorted(rules, key=lambda r: host_key(r.host))
    now = pages.select(F.col(id_col).alias(id_col), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    now = now.withColumn("_best", F.lit(None).cast(BEST))
    for lo in range(0, max(len(ordered), 1), max_sent):
        if lo:
            now = materialize(now, "judged")
        now = now.withColumn("_best", _better(F.col("_best"), _swept(ordered[lo : lo + max_sent])(F.col("host"), F.col("path"))))
    return now.select(id_col, "host", "path", F.col("_best.rule").alias("rule"), F.coalesce("_best.verdict", F.lit(default)).alias("verdict"))


#: A fitting rule in the order that decides: its length, its host's length, block over allow.
BEST = "struct<size:int,host_size:int,verdict:string,rule:string>"


def _swept(rules: list[Rule]):
    """A column function from host and path to the best of ``rules``, swept by Arrow batch."""

    @F.pandas_udf(BEST)
    def best(hosts: pd.Series, paths: pd.Series) -> pd.DataFrame:
        found = sweep(hosts, paths, rules)
        rows = [(len(r.text), len(r.host), r.verdict, r.text) if r else (None,) * 4 for r in found]
        out = pd.DataFrame(rows, columns=["size", "host_size", "verdict", "rule"])
        return out.astype({"size": "Int32", "host_size": "Int32", "verdict": object, "rule": object})

    return best


def _better(a: Column, b: Column) -> Column:
    """The larger of two fitting rules, either of which may be missing ("block" sorts after "allow")."""
    return F.when(b["size"].isNull(), a).when(a["size"].isNull(), b).otherwise(F.greatest(a, b))


def op3_url_filters(spark, sf_dir: str) -> DataFrame:
    return judge_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"))


OP3_SQL = """
WITH parsed AS (
  SELECT page_id,
         CASE WHEN contains(url, '://') THEN translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
         CASE WHEN contains(url, '://') THEN regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM pages),
rules(verdict, rule_host, rule_path) AS (VALUES ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
met AS (
  SELECT p.page_id, p.host, p.path, r.rule_host || r.rule_path AS rule, r.verdict,
         row_number() OVER (PARTITION BY p.page_id, p.host, p.path ORDER BY length(r.rule_host || r.rule_path) DESC NULLS LAST) AS place
  FROM parsed p LEFT JOIN rules r ON (p.host = r.rule_host OR ends_with(p.host, '.' || r.rule_host)) AND starts_with(p.path, r.rule_path))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM met WHERE place = 1
"""
