"""Ordered tree patterns in normal form: a depth and a label for each node in preorder."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass


def escape(label: str) -> str:
    return label.replace("%", "%25").replace(" ", "%20").replace(":", "%3A")


def unescape(label: str) -> str:
    return label.replace("%3A", ":").replace("%20", " ").replace("%25", "%")


@dataclass(frozen=True)
class Pattern:
    """Nodes in preorder as ``(depth, label)``, depths from 0; equal patterns have equal node sequences.

    The code ``0:p 1:b 2:#text`` is the same as text, with blanks, colons and per cent signs of labels escaped.
    """

    nodes: tuple[tuple[int, str], ...]

    def __post_init__(self):
        depths = [d for d, _ in self.nodes]
        if not depths or depths[0] != 0 or any(not 1 <= b <= a + 1 for a, b in zip(depths, depths[1:], strict=False)):
            raise ValueError(f"not a tree in preorder: {self.nodes}")

    @classmethod
    def from_code(cls, code: str) -> Pattern:
        parts = [x.split(":", 1) for x in code.split(" ")]
        return cls(tuple((int(d), unescape(label)) for d, label in parts))

    @classmethod
    def from_nested(cls, tree) -> Pattern:
        """From ``label`` or ``(label, [children])``."""

        def walk(t, depth: int) -> Iterator[tuple[int, str]]:
            label, children = (t, ()) if isinstance(t, str) else t
            yield depth, label
            for c in children:
                yield from walk(c, depth + 1)

        return cls(tuple(walk(tree, 0)))

    @property
    def code(self) -> str:
        return " ".join(f"{d}:{escape(label)}" for d, label in self.nodes)

    @property
    def size(self) -> int:
        return len(self.nodes)

    @property
    def rml_depth(self) -> int:
        """Depth of the rightmost leaf, which is the last node in preorder."""
        return self.nodes[-1][0]

    def rightmost_branch(self) -> list[int]:
        """Places of the nodes from the root to the rightmost leaf."""
        out: list[int] = []
        for i in range(len(self.nodes) - 1, -1, -1):
            if not out or self.nodes[i][0] < self.nodes[out[-1]][0]:
                out.append(i)
        return out[::-1]

    def expand(self, p: int, label: str) -> Pattern:
        """A new last child of the node ``p`` steps above the rightmost leaf."""
        if not 0 <= p <= self.rml_depth:
            raise ValueError(f"no node {p} steps above the rightmost leaf")
        return Pattern((*self.nodes, (self.rml_depth - p + 1, label)))

    def predecessor(self) -> Pattern | None:
        """The pattern without its last node; None for a single node."""
        return Pattern(self.nodes[:-1]) if len(self.nodes) > 1 else None

    def steps(self) -> list[tuple[int, str]]:
        """The expansions ``(p, label)`` that build this pattern from its root."""
        return [(a[0] - b[0] + 1, b[1]) for a, b in zip(self.nodes, self.nodes[1:], strict=False)]

    def parents(self) -> list[int | None]:
        out: list[int | None] = []
        last: dict[int, int] = {}
        for i, (d, _) in enumerate(self.nodes):
            out.append(last.get(d - 1) if d else None)
            last[d] = i
        return out

    def without(self, i: int) -> Pattern | None:
        """The pattern without leaf ``i`` (or without a root that has one child); None if neither."""
        leaf = i == self.size - 1 or self.nodes[i + 1][0] <= self.nodes[i][0]
        if leaf and i > 0:
            return Pattern(self.nodes[:i] + self.nodes[i + 1 :])
        if i == 0 and self.size > 1 and sum(d == 1 for d, _ in self.nodes) == 1:
            return Pattern(tuple((d - 1, x) for d, x in self.nodes[1:]))
        return None

    def render(self) -> str:
        """Nested notation, such as ``{p: {b: {#text}}}``."""

        def walk(i: int) -> tuple[str, int]:
            d, label = self.nodes[i]
            inner, j = [], i + 1
            while j < self.size and self.nodes[j][0] == d + 1:
                text, j = walk(j)
                inner.append(text)
            return (f"{label}: {{{', '.join(inner)}}}" if inner else label), j

        return "{" + walk(0)[0] + "}"


def all_patterns(labels: list[str], size: int) -> Iterator[Pattern]:
    """Every pattern of exactly ``size`` nodes over ``labels``, each once."""
    if size == 1:
        for x in labels:
            yield Pattern(((0, x),))
        return
    for t in all_patterns(labels, size - 1):
        for p in range(t.rml_depth + 1):
            for x in labels:
                yield t.expand(p, x)


def catalan(n: int) -> int:
    out = 1
    for i in range(n):
        out = out * 2 * (2 * i + 1) // (i + 2)
    return out
