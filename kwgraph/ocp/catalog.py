"""The declared catalog of the commerce tables, in the notation the parser reads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.ocp.classify import classify
from kwgraph.ocp.dtd import TypeCatalog, parse
from kwgraph.sources.tables import table

COMMERCE_DTD = """
<!ELEMENT region (nation*)> <!ATTLIST region key ID #REQUIRED name CDATA #REQUIRED>
<!ELEMENT nation EMPTY> <!ATTLIST nation key ID #REQUIRED name CDATA #REQUIRED>
<!ELEMENT customer EMPTY> <!ATTLIST customer key ID #REQUIRED name CDATA #REQUIRED segment CDATA #IMPLIED nation IDREF #REQUIRED>
<!ELEMENT supplier EMPTY> <!ATTLIST supplier key ID #REQUIRED name CDATA #REQUIRED nation IDREF #REQUIRED>
<!ELEMENT part EMPTY> <!ATTLIST part key ID #REQUIRED name CDATA #REQUIRED>
<!ELEMENT orders (lineitem*)> <!ATTLIST orders key ID #REQUIRED status CDATA #IMPLIED customer IDREF #REQUIRED>
<!ELEMENT lineitem EMPTY> <!ATTLIST lineitem quantity CDATA #IMPLIED part IDREF #REQUIRED supplier IDREF #REQUIRED>
"""


def roles_frame(spark: SparkSession, catalog: TypeCatalog) -> DataFrame:
    return spark.createDataFrame(classify(catalog), "component string, owner string, role string")


#: Attributes of each type and the columns that hold them, and the column by which a type's rows lie in rows of another.
COLUMNS = {
    "region": {"key": "r_regionkey", "name": "r_name"}, "nation": {"key": "n_nationkey", "name": "n_name"},
    "customer": {"key": "c_custkey", "name": "c_name", "segment": "c_mktsegment", "nation": "c_nationkey"},
    "supplier": {"key": "s_suppkey", "name": "s_name", "nation": "s_nationkey"}, "part": {"key": "p_partkey", "name": "p_name"},
    "orders": {"key": "o_orderkey", "status": "o_orderstatus", "customer": "o_custkey"},
    "lineitem": {"quantity": "l_quantity", "part": "l_partkey", "supplier": "l_suppkey"},
}
LIES_IN = {"nation": ("region", "n_regionkey"), "lineitem": ("orders", "l_orderkey")}


def declared(spark: SparkSession, sf_dir: str) -> str:
    """The type definition that the tables bear out, in the notation the parser reads. ``key`` is an ID if no two rows share it and none lacks
    it; an attribute named after a type refers to it if that type's keys hold all its values, and a type lies in another if the other's keys hold
    all values of its column there; any other attribute is text. It is required if no row lacks it. Only one row per attribute reaches the driver."""
    get = {name: table(spark, sf_dir, name) for name in COLUMNS}

    def missing(name: str, column: str, target: str):
        keys = get[target].select(F.col(COLUMNS[target]["key"]).alias("v"))
        return get[name].select(F.col(column).alias("v")).filter("v is not null").distinct().join(keys, "v", "left_anti").agg(F.count(F.lit(1)).alias("bad"))

    tests = []
    for name, columns in COLUMNS.items():
        ids = [F.count_distinct(columns["key"]).alias("n")] if "key" in columns else []
        row = get[name].agg(F.count(F.lit(1)).alias("rows"), *[F.count(c).alias(f"has_{a}") for a, c in columns.items()], *ids)
        cells = [F.struct(F.lit(a).alias("what"), (F.col("n") == F.col("rows") if a == "key" else F.lit(False)).alias("holds"), (F.col(f"has_{a}") == F.col("rows")).alias("whole")) for a in columns]
        tests.append(row.select(F.lit(name).alias("owner"), F.explode(F.array(*cells)).alias("x")).select("owner", F.lit("attribute").alias("test"), "x.*"))
        for a in (a for a in columns if a in COLUMNS):
            tests.append(missing(name, columns[a], a).select(F.lit(name).alias("owner"), F.lit("reference").alias("test"), F.lit(a).alias("what"), (F.col("bad") == 0).alias("holds"), F.lit(True).alias("whole")))
    for name, (outer, column) in LIES_IN.items():
        tests.append(missing(name, column, outer).select(F.lit(name).alias("owner"), F.lit("nesting").alias("test"), F.lit(outer).alias("what"), (F.col("bad") == 0).alias("holds"), F.lit(True).alias("whole")))
    found = {(r["owner"], r["test"], r["what"]): r for r in reduce(DataFrame.unionByName, tests).collect()}
    out = []
    for name, columns in COLUMNS.items():
        inner = [f"{x}*" for x, (outer, _) in LIES_IN.items() if outer == name and found[x, "nesting", outer]["holds"]]
        kinds = []
        for a in columns:
            own, refers = found[name, "attribute", a], found.get((name, "reference", a))
            kind = "ID" if own["holds"] and own["whole"] else "IDREF" if refers and refers["holds"] else "CDATA"
            kinds.append(f"{a} {kind} {'#REQUIRED' if own['whole'] else '#IMPLIED'}")
        out.append(f"<!ELEMENT {name} {f'({", ".join(inner)})' if inner else 'EMPTY'}> <!ATTLIST {name} {' '.join(kinds)}>")
    return "\n".join(out)


def catalog_of(spark: SparkSession, sf_dir: str) -> TypeCatalog:
    return parse(declared(spark, sf_dir))
