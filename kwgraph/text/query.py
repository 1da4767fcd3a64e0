"""Keyword queries: words, ``word?`` for structure only, ``{a b}`` for words wanted in one node."""

from __future__ import annotations

import re
from dataclasses import dataclass

TOKEN = r"[\p{L}\p{N}][\p{L}\p{N}#_-]*"  # keeps customer#000000007 together


@dataclass(frozen=True)
class Group:
    """Words that one node must hold; ``structure`` restricts them to type and property names."""

    terms: tuple[str, ...]
    structure: bool = False


@dataclass(frozen=True)
class Query:
    groups: tuple[Group, ...]

    @property
    def terms(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(t for g in self.groups for t in g.terms))


def parse(text: str) -> Query:
    """Groups in order, repeats once (a query is a set). Fewer than two words in all is an error; a single group of several
    words is allowed and answered by single nodes."""
    groups: list[Group] = []
    for braced, plain in re.findall(r"\{([^}]*)\}|(\S+)", text.lower()):
        words = braced.split() if braced else [plain]
        marks = {w.endswith("?") for w in words}
        terms = tuple(dict.fromkeys(w.rstrip("?") for w in words if w.rstrip("?")))
        if terms:
            groups.append(Group(terms, marks == {True}))
    query = Query(tuple(dict.fromkeys(groups)))
    if sum(len(g.terms) for g in query.groups) < 2:
        raise ValueError("a query has at least two words")
    return query
