from kwgraph.sources import tables
from kwgraph.sources.xml_source import register


def test_typed_xml_source(spark, tmp_path):
    (tmp_path / "a.xml").write_text('<shop id="s"><item parts="s">x</item></shop>')
    register(spark)
    dtd = "<!ELEMENT shop (item*)> <!ATTLIST shop id ID #REQUIRED> <!ELEMENT item (#PCDATA)> <!ATTLIST item parts IDREFS #IMPLIED>"
    rows = spark.read.format("typed_xml").option("dtd", dtd).load(str(tmp_path)).collect()
    assert {(r["key"], r["tag"], r["role"]) for r in rows} == {("0", "shop", "object"), ("0.0", "item", "connector")}


def test_row_formats_round_trip(spark, sf, tmp_path):
    nodes = spark.read.parquet(f"{sf}/nation.parquet")
    for form in ("json", "csv"):
        path = str(tmp_path / form)
        nodes.write.format(form).option("header", True).save(path)
        back = spark.read.format(form).schema(nodes.schema).option("header", True).load(path)
        assert sorted(map(tuple, back.select(*nodes.columns).collect())) == sorted(map(tuple, nodes.collect()))
    nodes.write.format("xml").option("rowTag", "nation").save(str(tmp_path / "xml"))
    assert tables.xml_rows(spark, str(tmp_path / "xml"), "nation", nodes.schema).count() == 25


def test_bucketed_edges_are_joined_without_their_shuffle(spark, tmp_path):
    edges = spark.range(1000).selectExpr("id as src", "id % 50 as dst")
    spark.sql("DROP TABLE IF EXISTS bucketed_edges")
    tables.save_edges(edges, "bucketed_edges", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        plan = spark.range(50).withColumnRenamed("id", "dst").repartition(4, "dst").join(spark.table("bucketed_edges"), "dst")
        text = plan._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE bucketed_edges")
    scan = text[text.index("FileScan") - 400 :]
    assert text.count("Exchange") == 1 and "Bucketed: true" in scan


def test_links_of_pages(spark):
    pages = spark.createDataFrame([(1, "http://a", '<a href="http://b">x</a><a href="/no">'), (2, "http://b", None)], "page_id long, url string, html string")
    assert sorted((r["page_id"], r["href"], r["resolved"]) for r in tables.page_links(pages).collect()) == [(1, "/no", False), (1, "http://b", True)]
