"""XML and JSON text to node rows; order and repeated keys are kept."""

from __future__ import annotations

import json
import re
from xml.etree import ElementTree

from pyspark.sql import DataFrame

from grove.sources.nodes import trees_by_row


def encode_name(label: str) -> str:
    """A label as an XML name: what a name may not have, and ``_x``, becomes ``_xHHHH_``."""
    out = re.sub(r"[^A-Za-z0-9._-]|_(?=x)", lambda m: f"_x{ord(m[0]):04X}_", label)
    return out if re.match(r"[A-Za-z_]", out) else (f"_x{ord(out[0]):04X}_{out[1:]}" if out else "_x_")


def decode_name(name: str) -> str:
    return "" if name == "_x_" else re.sub(r"_x([0-9A-F]{4,6})_", lambda m: chr(int(m[1], 16)), name)


def parse_xml(text: str | None, attributes: bool = False, decode_names: bool = False) -> list[tuple[str, int | None]]:
    """Elements, ``#text`` for text that is not blank, and ``@name`` for attributes if asked for."""
    name = decode_name if decode_names else str
    out: list[tuple[str, int | None]] = []
    if not text or not text.strip():
        return out
    todo = [(ElementTree.fromstring(text), None, None)]
    while todo:
        element, parent, tail = todo.pop()
        if element is None:
            out.append(("#text", parent))
            continue
        out.append((name(element.tag.rsplit("}", 1)[-1]), parent))
        me = len(out) - 1
        if attributes:
            out += [("@" + a.rsplit("}", 1)[-1], me) for a in sorted(element.attrib)]
        inner = [(None, me, None)] if element.text and element.text.strip() else []
        for child in element:
            inner.append((child, me, None))
            if child.tail and child.tail.strip():
                inner.append((None, me, None))
        todo += reversed(inner)
    return out


def parse_json(text: str | None, root: str = "object") -> list[tuple[str, int | None]]:
    """An object's keys become children in their order, repeated as often as they stand; array items repeat their key."""
    out: list[tuple[str, int | None]] = []
    if not text or not text.strip():
        return out

    class Pairs(list):
        pass

    def walk(key: str, value, parent: int | None) -> None:
        if isinstance(value, list) and not isinstance(value, Pairs):
            for v in value:
                walk(key, v, parent)
            return
        out.append((key, parent))
        me = len(out) - 1
        if isinstance(value, Pairs):
            for k, v in value:
                walk(k, v, me)

    walk(root, json.loads(text, object_pairs_hook=Pairs), None)
    return out


def xml_trees(rows: DataFrame, id_col: str, xml_col: str, attributes: bool = False, decode_names: bool = False, errors: str = "raise") -> DataFrame:
    return trees_by_row(rows, lambda x: parse_xml(x, attributes, decode_names), id_col, xml_col, errors=errors)


def json_trees(rows: DataFrame, id_col: str, json_col: str, root: str = "object", errors: str = "raise") -> DataFrame:
    return trees_by_row(rows, lambda x: parse_json(x, root), id_col, json_col, errors=errors)
