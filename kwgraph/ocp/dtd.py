"""Document type definitions: a small parser of element and attribute declarations."""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Attribute:
    name: str
    kind: str  # ID, IDREF, IDREFS or CDATA
    required: bool


@dataclass
class Element:
    name: str
    children: tuple[tuple[str, str], ...]  # (name, one of '', '?', '*', '+')
    text: bool
    attributes: list[Attribute] = field(default_factory=list)

    def kinds(self) -> set[str]:
        return {a.kind for a in self.attributes}


@dataclass
class TypeCatalog:
    elements: dict[str, Element]

    def parents(self) -> dict[str, set[str]]:
        """Element -> elements it may lie in."""
        out: dict[str, set[str]] = {name: set() for name in self.elements}
        for e in self.elements.values():
            for child, _ in e.children:
                out.setdefault(child, set()).add(e.name)
        return out


def parse(text: str) -> TypeCatalog:
    """Elements and attributes of ``text``. Content models are read for names and occurrence marks only."""
    found: dict[str, Element] = {}
    for name, model in re.findall(r"<!ELEMENT\s+([\w.-]+)\s+([^>]*)>", text):
        items = re.findall(r"([\w.-]+)([?*+]?)", model.replace("#PCDATA", " "))
        found[name] = Element(name, tuple((n, mark) for n, mark in items if n not in ("EMPTY", "ANY")), "#PCDATA" in model)
    for owner, body in re.findall(r"<!ATTLIST\s+([\w.-]+)\s+([^>]*)>", text):
        element = found.setdefault(owner, Element(owner, (), False))
        for name, kind, default in re.findall(r"([\w.-]+)\s+(IDREFS|IDREF|ID|CDATA|NMTOKEN|\([^)]*\))\s+(#REQUIRED|#IMPLIED|#FIXED\s+\"[^\"]*\"|\"[^\"]*\")", body):
            element.attributes.append(Attribute(name, kind if kind in ("ID", "IDREF", "IDREFS") else "CDATA", default == "#REQUIRED"))
    return TypeCatalog(found)
