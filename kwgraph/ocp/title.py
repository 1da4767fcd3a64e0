"""Titles of nodes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Property names that make titles, in order of preference.
TITLE_WORDS = ("title", "name", "header", "headline", "label", "subject")


def pick_title(props: Column, preferred: tuple[str, ...] = ()) -> Column:
    """Value of the first property named like a title (``preferred`` names first); null where there is none."""
    def named(name: str, loose: bool) -> Column:
        return F.filter(props, lambda p: (p["path"] == name) | p["path"].endswith("_" + name) if loose else p["path"] == name)

    found = [named(n, False) for n in preferred] + [named(n, True) for n in TITLE_WORDS]
    return F.coalesce(*[F.get(x, F.lit(0))["value"] for x in found])
