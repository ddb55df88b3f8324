"""Patterns: sets of elements, and Boolean expressions over them.

An element is an edge (src, dst) or a node (X,).  Node names may carry a copy number,
`A#2`.  Text forms: `A->B->C` is a chain, `{A->B, A->C, [D]}` lists edges and nodes.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

Element = tuple[str, ...]


def element_name(e: Element) -> str:
    return "->".join(e) if len(e) == 2 else f"[{e[0]}]"


def parse_element(text: str) -> Element:
    text = text.strip()
    return (text[1:-1],) if text.startswith("[") else tuple(text.split("->"))  # type: ignore[return-value]


@dataclass(frozen=True)
class Expr:
    """A Boolean combination of patterns: op is 'leaf', 'and', 'or' or 'minus'."""

    op: str = "leaf"
    args: tuple = ()

    def __and__(self, o: Expr) -> Expr:
        return Expr("and", (self, o))

    def __or__(self, o: Expr) -> Expr:
        return Expr("or", (self, o))

    def __sub__(self, o: Expr) -> Expr:
        return Expr("minus", (self, o))

    def leaves(self) -> list[Pattern]:
        return [self] if isinstance(self, Pattern) else [p for a in self.args for p in a.leaves()]  # type: ignore[list-item]


@dataclass(frozen=True)
class Pattern(Expr):
    elements: frozenset[Element] = frozenset()

    @staticmethod
    def of(elements: Iterable[Element]) -> Pattern:
        return Pattern(elements=frozenset(elements))

    @staticmethod
    def parse(text: str) -> Pattern:
        text = text.strip()
        found: set[Element] = set()
        for part in text[1:-1].split(",") if text.startswith("{") else [text]:
            part = part.strip()
            if not part:
                continue
            if part.startswith("["):
                found.add((part[1:-1],))
                continue
            nodes = part.split("->")
            found |= {(a, b) for a, b in zip(nodes, nodes[1:])} if len(nodes) > 1 else {(part,)}
        return Pattern.of(found)

    @property
    def edges(self) -> list[Element]:
        return sorted(e for e in self.elements if len(e) == 2)

    def with_nodes(self) -> Pattern:
        """The pattern with each end of an edge as an element of its own."""
        return Pattern.of(self.elements | {(n,) for e in self.edges for n in e})

    def numbered(self, copy: int = 1) -> Pattern:
        """The same pattern on a flattened store: a bare name means the first copy."""
        fix = lambda n: n if "#" in n else f"{n}#{copy}"
        return Pattern.of(tuple(fix(n) for n in e) for e in self.elements)

    def names(self) -> list[str]:
        return sorted(element_name(e) for e in self.elements)


def flatten_walk(nodes: Iterable[str]) -> list[str]:
    """A sequenced walk with numbered copies, by the scheme the data are flattened with."""
    seen: dict[str, int] = {}
    out = []
    for n in nodes:
        seen[n] = seen.get(n, 0) + 1
        out.append(f"{n}#{seen[n]}")
    return out
