"""The corpus pipeline: documents to packed training sequences.

STAGES are (name, function) pairs; each function takes (spark, docs, sf_dir) and returns a DataFrame, which run() writes as
Parquet in the shared folder and reads again as the next stage's docs. A stage's result must be written before the next stage of the same run
(same application, thread and sf_dir) begins: that one removes its working tables. All but the last return the columns of documents.

Every stage works on whole texts of all rows it is given. Null and empty texts have no letters and go in the first stage. Rows with a null id are
never compared with others; they pass exact, near and substrings unchanged and are packed. Extra columns travel along to the last stage. Empty
tables give empty results.
"""

from __future__ import annotations

import threading
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from kwgraph.llm import exact_dedup, langid, near_dedup, packing, substring_dedup
from kwgraph.llm.queries import tokenizer_path
from kwgraph.storage import materialize, remove, tracking

#: Working tables of the last stage begun, by application, thread and data folder, so that one run never removes another's.
_FINISHED: dict[tuple, list[str]] = {}


def stage(work: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """``work`` as a stage. Its input has been written, so working tables of the stage before, on the same folder and thread, go first."""

    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        run = (spark.sparkContext.applicationId, threading.get_ident(), sf_dir)
        remove(spark, _FINISHED.pop(run, []))
        with tracking() as made:
            out = work(spark, docs, sf_dir)
        _FINISHED[run] = made
        return out

    run_stage.__name__, run_stage.__doc__ = work.__name__, work.__doc__
    return run_stage


@stage
def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any letter (language ``und``: null, empty, digits only) go; every other document stays, null ids too."""
    return langid.keep_identified(docs)


@stage
def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts equal up to white space the smallest id stays."""
    return exact_dedup.drop_exact(docs)


@stage
def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five-word shingles, similarity 0.8) the smallest id stays."""
    return near_dedup.drop_near(docs)


@stage
def substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 40 words or more that also start in a document with a smaller id are cut out."""
    return substring_dedup.drop_repeated_windows(docs, k=40, m=3)


@stage
def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2,048 tokens; one row per piece (doc_id may be null, other columns end here)."""
    return packing.pack_documents(docs, tokenizer_path("word_bpe_49k.json"))


STAGES = [("language", language), ("exact", exact), ("near", near), ("substrings", substrings), ("packing", pack)]

#: SQL cannot express stages 1, 3 and 5; tests/llm/test_whole_pipeline.py compares run() with a plain version of all five.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialize(docs, name)
    return docs
