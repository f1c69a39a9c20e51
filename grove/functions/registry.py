"""SQL surface: a table function for HTML, and pattern tests as functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators.match import match_local
from grove.sources.html import parse_html
from grove.sources.nodes import NODE, number


class HtmlNodes:
    """``html_nodes(doc_id, html)``: the node rows of one page, for LATERAL joins."""

    def eval(self, doc_id, html) -> Iterator[tuple]:
        yield from number(doc_id, parse_html(html))


def tree_of(depths, labels) -> list[tuple[str, int | None]]:
    last: dict[int, int] = {}
    out = []
    for i, (d, x) in enumerate(zip(depths, labels, strict=True)):
        out.append((x, last[d - 1] if d else None))
        last[d] = i
    return out


def count_roots(depths, labels, pattern: Pattern) -> int:
    return len(match_local(tree_of(depths, labels), pattern)["root"])


def pattern_roots(code: str):
    """Column function ``(depths, labels) -> int``: how many nodes of one tree the pattern's root maps to."""
    pattern = Pattern.from_code(code)

    @F.pandas_udf("int")
    def roots(depths: pd.Series, labels: pd.Series) -> pd.Series:
        return pd.Series([count_roots(d, x, pattern) for d, x in zip(depths, labels, strict=True)], dtype="int32")

    return roots


def matched_codes(codes: list[str]):
    """Column function ``(depths, labels) -> array<string>``: which of the patterns the tree has."""
    patterns = [(c, Pattern.from_code(c)) for c in codes]

    @F.pandas_udf("array<string>")
    def matched(depths: pd.Series, labels: pd.Series) -> pd.Series:
        return pd.Series([[c for c, t in patterns if count_roots(d, x, t)] for d, x in zip(depths, labels, strict=True)])

    return matched


def register(spark: SparkSession) -> None:
    """``html_nodes`` as a table function, ``tree_matches(depths, labels, code)`` and ``render_pattern(code)``."""
    spark.udtf.register("html_nodes", F.udtf(HtmlNodes, returnType=NODE))

    @F.pandas_udf("int")
    def tree_matches(depths: pd.Series, labels: pd.Series, code: pd.Series) -> pd.Series:
        return pd.Series([count_roots(d, x, Pattern.from_code(c)) for d, x, c in zip(depths, labels, code, strict=True)], dtype="int32")

    @F.pandas_udf("string")
    def render_pattern(code: pd.Series) -> pd.Series:
        return code.map(lambda c: Pattern.from_code(c).render())

    spark.udf.register("tree_matches", tree_matches)
    spark.udf.register("render_pattern", render_pattern)
