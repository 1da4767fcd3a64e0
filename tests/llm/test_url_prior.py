"""The fitted prior is that of all labelled rows, whatever the sample's size."""

import math

import pytest
from pyspark.sql import functions as F

from kwgraph.llm import url_filter


def test_prior_of_all_rows_not_of_the_sample(spark):
    rows = spark.range(4000).select(F.concat(F.lit("http://host"), F.lpad(F.col("id").cast("string"), 4, "0"), F.lit(".com/page")).alias("url"), (F.col("id") % 20 == 0).cast("int").alias("label"))
    model = url_filter.fit(rows, max_rows=200, rounds=3)
    assert model.base == pytest.approx(math.log(0.05 / 0.95), abs=1e-6)
    assert model.suffix_rates["com"] == pytest.approx(0.05, abs=1e-6)
    pages = rows.select(F.monotonically_increasing_id().alias("page_id"), "url")
    got = url_filter.judge(pages, model, rules=()).agg(F.avg("score").alias("mean"), F.count_if(F.col("verdict") == "block").alias("blocked"), F.count("*").alias("n")).first()
    assert got["n"] == 4000 and got["mean"] < 0.15 and got["blocked"] < 200


def test_rates_of_all_suffixes(spark):
    rows = spark.range(2600).select(F.concat(F.lit("http://h."), F.concat(F.lit("s"), (F.col("id") % 260).cast("string")), F.lit("/")).alias("url"), (F.col("id") % 260 >= 230).cast("int").alias("label"))
    model = url_filter.fit(rows, rounds=1)
    assert len(model.suffix_rates) == 261 and min(model.suffix_rates[f"s{i}"] for i in range(230, 260)) > max(model.suffix_rates[f"s{i}"] for i in range(230))
    seen = url_filter.with_features(url_filter.with_parts(rows), model.suffix_rates).select("url", "suffix_rate").distinct().collect()
    assert {r["url"][9:-1]: r["suffix_rate"] for r in seen} == {k: v for k, v in model.suffix_rates.items() if k}
