"""The pipeline's language stage on documents without labels."""

from kwgraph.llm import langid


def test_letters_stay_where_nothing_can_be_learnt(spark):
    rows = [(1, "a clean document", None), (2, "12 34 !?", None), (3, "", None), (4, None, None), (5, "слово", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    kept = langid.keep_identified(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == [1, 5]
