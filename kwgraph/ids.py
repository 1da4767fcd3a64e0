"""Node ids: type ordinal in the upper bits, the table's key below. Computed by arithmetic, never looked up."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SHIFT = 54
#: Ordinals of the types of the given tables.
ORDINAL = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "orders": 6, "lineitem": 7, "events": 8, "user": 9, "documents": 10, "source": 11, "language": 12, "conversation": 13, "turn": 14, "pages": 15, "site": 16, "benchmark": 17, "supplies": 18, "supplied_by": 19}


def node_id(type_: str, key: Column) -> Column:
    return F.lit(ORDINAL[type_] << SHIFT) + key.cast("long")


def node(type_: str, key: int) -> int:
    return (ORDINAL[type_] << SHIFT) + key


def type_of(col: Column) -> Column:
    """Type name of a node id."""
    ordinal = F.shiftright(col, SHIFT)
    out = F.lit(None).cast("string")
    for name, number in ORDINAL.items():
        out = F.when(ordinal == number, F.lit(name)).otherwise(out)
    return out
