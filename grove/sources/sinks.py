"""Where results go."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions.pattern import Pattern
from grove.operators.levelwise import MiningRun
from grove.sources.markup import encode_name


def write_result(run: MiningRun, path: str, kind: str = "parquet", mode: str = "error") -> None:
    """The result table as ``parquet``, ``json`` or ``csv`` files, or as a ``table`` named ``path``."""
    if kind == "table":
        run.result.write.mode(mode).saveAsTable(path)
    elif kind in ("parquet", "json", "csv"):
        run.result.write.mode(mode).format(kind).save(path)
    else:
        raise ValueError("kind must be parquet, json, csv or table")


def listing(run: MiningRun, n: int = 20) -> str:
    """The ``n`` largest patterns as text, with their counts."""
    best = sorted(run.patterns, key=lambda f: (-f.pattern.size, -f.occ_count, f.pattern.code))[:n]
    return "\n".join(f"{f.occ_count:>10} {f.doc_count:>8}  {Pattern.from_code(f.pattern.code).render()}" for f in best)


def to_xml(nodes: DataFrame) -> DataFrame:
    """``(doc_id, xml)``: each tree as XML text, ``#text`` leaves as a word; ``xml_trees(..., decode_names=True)`` reads it back.

    Nodes gather inside one document, which is written by one task.
    """
    gathered = nodes.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pre", "depth", "label"))).alias("n"))
    flat = gathered.select("doc_id", F.col("n.depth").alias("depths"), F.col("n.label").alias("labels"))

    def text(depths, labels) -> str:
        out, opened = [], []
        for d, label in zip(depths, labels, strict=True):
            while len(opened) > d:
                out.append(f"</{opened.pop()}>")
            if label == "#text":
                out.append("text")
                continue
            opened.append(encode_name(label))
            out.append(f"<{opened[-1]}>")
        return "".join(out) + "".join(f"</{x}>" for x in reversed(opened))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"], "xml": [text(d, x) for d, x in zip(batch["depths"], batch["labels"], strict=True)]})

    return flat.mapInPandas(run, "doc_id long, xml string")
