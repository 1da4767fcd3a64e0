"""SQL surface of the query language, and a vectorised function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


@F.pandas_udf("long")
def text_length(s: pd.Series) -> pd.Series:
    return s.str.len()


@F.udtf(returnType="k int, term string, structure boolean")
class QueryWords:
    def eval(self, text: str):
        from kwgraph.text.query import parse

        for k, group in enumerate(parse(text).groups):
            for term in group.terms:
                yield k, term, group.structure


def register(spark: SparkSession) -> None:
    spark.udtf.register("query_words", QueryWords)
