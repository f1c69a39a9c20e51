"""HTML text to node rows, by a small deterministic policy.

One regular expression splits the page into comments, declarations, whole script and style elements, tags and text. Void
elements have no children; an opening ``p`` closes an open ``p``; an opening ``li`` closes an open ``li`` unless a list
lies between; a closing tag closes up to its nearest open match and is ignored without one; the end closes all. Blank
text and comments are dropped; text is a ``#text`` leaf; labels are lower-case.
"""

from __future__ import annotations

import re
from itertools import islice

from pyspark.sql import DataFrame

from grove.sources.nodes import trees_by_row

#: Fixed values of the policy.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
LISTS = frozenset("ul ol menu dir".split())
TOKENS = re.compile(r"<!--.*?-->|<![^>]*>|<script\b[^>]*>.*?</script\s*>|<style\b[^>]*>.*?</style\s*>|</?[a-z][^>]*>|[^<]+|<", re.I | re.S)
NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
ATTRIBUTE = re.compile(r"""([^\s=/>"']+)(?:\s*=\s*(?:"[^"]*"|'[^']*'|[^\s>]+))?""")


#: The alternatives of ``TOKENS`` that run to a closing text, what opens them and what closes them.
LONG = (
    (r"<!--.*?-->", re.compile("<!--"), re.compile("-->")),
    (r"<script\b[^>]*>.*?</script\s*>", re.compile(r"<script\b", re.I), re.compile(r"</script\s*>", re.I)),
    (r"<style\b[^>]*>.*?</style\s*>", re.compile(r"<style\b", re.I), re.compile(r"</style\s*>", re.I)),
    (r"<![^>]*>|</?[a-z][^>]*>", re.compile("<"), re.compile(">")),
)
#: Openings without a closing text that one expression may try in vain; each try runs to the end of the page.
VAIN = 16


def tokens(html: str) -> list[str]:
    """The tokens of a page, by ``TOKENS``; in linear time however many openings have no end."""
    ends = [max((m.end() for m in close.finditer(html)), default=0) for _, _, close in LONG]
    if all(sum(1 for _ in islice(opening.finditer(html, end), VAIN + 1)) <= VAIN for (_, opening, _), end in zip(LONG, ends, strict=True)):
        return TOKENS.findall(html)
    out, at = [], 0
    for stop in sorted({*ends, len(html)}):  # behind the last closing text of a kind its alternative cannot match
        parts = [p for (p, _, _), end in zip(LONG, ends, strict=True) if end > at]
        pattern = re.compile("|".join([*parts, "[^<]+", "<"]), re.I | re.S)
        while at < stop and (m := pattern.match(html, at)):
            out.append(m[0])
            at = m.end()
    return out


def parse_html(html: str | None, attributes: bool = False, comments: bool = False, text_classes: bool = False) -> list[tuple[str, int | None]]:
    """``(label, parent place)`` in preorder. Null and blank pages have no node."""
    out: list[tuple[str, int | None]] = []
    stack: list[int] = []
    top = lambda: stack[-1] if stack else None

    def leaf_text(text: str) -> None:
        if text.strip(" \t\n\r\f\v"):
            label = "#text"
            if text_classes:
                s = text.strip()
                label = "#number" if re.fullmatch(r"[\d.,]+", s) else "#word" if re.fullmatch(r"\w+", s) else "#text"
            out.append((label, top()))

    for token in tokens(html or ""):
        if token.startswith("<!"):
            if comments and token.startswith("<!--"):
                out.append(("#comment", top()))
        elif not token.startswith("<") or len(token) == 1:
            leaf_text(token)
        elif token.startswith("</"):
            name = NAME.match(token)[1].lower()
            at = next((i for i in range(len(stack) - 1, -1, -1) if out[stack[i]][0] == name), None)
            if at is not None:
                del stack[at:]
        else:
            name = NAME.match(token)[1].lower()
            if name in ("p", "li"):
                for i in range(len(stack) - 1, -1, -1):
                    label = out[stack[i]][0]
                    if label == name:
                        del stack[i:]
                        break
                    if name == "li" and label in LISTS:
                        break
            out.append((name, top()))
            me = len(out) - 1
            opening = token[: token.index(">") + 1]
            if attributes:
                names = {m.lower() for m in ATTRIBUTE.findall(opening[1 + len(name) : -1].rstrip("/"))}
                out += [("@" + a, me) for a in sorted(names)]
            if name in ("script", "style"):
                stack.append(me)
                leaf_text(token[len(opening) : token.rindex("<")])
                stack.pop()
            elif name not in VOID and not opening.endswith("/>"):
                stack.append(me)
    return out


def html_trees(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", attributes: bool = False, comments: bool = False, text_classes: bool = False, errors: str = "raise") -> DataFrame:
    return trees_by_row(pages, lambda html: parse_html(html, attributes, comments, text_classes), id_col, html_col, errors=errors)
