"""Scores of answers against the concatenated text of their nodes."""

import math
import re

import pytest

from kwgraph.rank import score
from kwgraph.text import index
from kwgraph.text.query import TOKEN

ALNUM = TOKEN.replace(r"\p{L}\p{N}", "0-9a-z")
NODES = [(1, "t", "red lamp", [("n", "red widget red")]), (2, "t", "desk", [("n", "long text without any of them"), ("m", "and more")]), (3, "t", None, [("n", "widget")]), (4, "t", "plain", [("n", "nothing here")])]
ANSWERS = [("a", [1, 2, 3]), ("b", [1, 3]), ("c", [4]), ("d", [1])]


def brute(ids, words, alpha=0.6, mu=10.0):
    text = {n: {"title": t or "", "content": " ".join(v for _, v in p)} for n, _, t, p in NODES}
    split = lambda s: re.findall(ALNUM, s.lower())
    value = 0.0
    for field, share in (("title", alpha), ("content", 1 - alpha)):
        everything = [x for t in text.values() for x in split(t[field])]
        own = split(" ".join(text[n][field] for n in ids))
        value += share * sum(math.log((own.count(w) + mu * max(everything.count(w), 0.5) / len(everything)) / (len(own) + mu)) for w in words)
    return value


def test_answer_is_scored_as_its_concatenated_text(spark):
    nodes = spark.createDataFrame(NODES, "node_id long, type string, title string, props array<struct<path:string,value:string>>")
    answers = spark.createDataFrame(ANSWERS, "canon string, nodes array<long>")
    words = ["red", "widget"]
    got = {r["canon"]: r["lm_value"] for r in score.answer_lm(answers, index.postings(nodes), index.node_lengths(nodes), index.field_lengths(nodes), words).collect()}
    assert got == pytest.approx({c: brute(ids, words) for c, ids in ANSWERS}, abs=1e-5)
    assert got["a"] < got["b"]  # a's further node has none of the words, but its text counts
