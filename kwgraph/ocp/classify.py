"""Roles of components: objects, connectors, properties."""

from __future__ import annotations

from kwgraph.ocp.dtd import TypeCatalog


def classify(catalog: TypeCatalog) -> list[tuple[str, str, str]]:
    """(component, owner, role): elements have owner ''. An element with an ID is an object; one without, but with references, a
    connector; any other a property. A reference attribute is a connector, any other attribute (the ID too) a property."""
    out = []
    for e in catalog.elements.values():
        kinds = e.kinds()
        role = "object" if "ID" in kinds else "connector" if kinds & {"IDREF", "IDREFS"} else "property"
        out.append((e.name, "", role))
        out += [(a.name, e.name, "connector" if a.kind in ("IDREF", "IDREFS") else "property") for a in e.attributes]
    return out


def nesting(catalog: TypeCatalog) -> dict[str, list[tuple[str, str]]]:
    """Pairs (inner, outer) by what nests in what: property in connector, property in property, connector in object, and so on."""
    role = {c: r for c, owner, r in classify(catalog) if not owner}
    out: dict[str, list[tuple[str, str]]] = {}
    for e in catalog.elements.values():
        for child, _ in e.children:
            out.setdefault(f"{role.get(child, 'property')} in {role[e.name]}", []).append((child, e.name))
        for a in e.attributes:
            inner = "connector" if a.kind in ("IDREF", "IDREFS") else "property"
            out.setdefault(f"{inner} in {role[e.name]}", []).append((f"@{a.name}", e.name))
    return out
