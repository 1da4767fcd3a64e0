"""Quality rules as a bitmask ledger.

Every rule is evaluated once per document; the ledger keeps the measurements and one failure bit per rule.
Policies are versioned bit masks over the ledger, so changing a policy or measuring what one rule adds needs
no second look at the texts. Measures are taken by numpy over whole texts, batch by batch.

Null text has no words and fails ``few_words``. Repeated rows give one ledger row each. Texts of any length
are measured whole; memory follows the longest document of a batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kwgraph.llm.common import Words, byte_values, gram_hashes, mix, slices_by_bytes, tidy

#: Rule names in bit order, with the test that a failing document meets.
RULES = (
    ("few_words", "n_words < 50"),
    ("repeated_phrases", "100 * n_repeat_words > 50 * n_words"),
    ("symbols", "10 * n_symbols > 3 * n_words"),
    ("repeated_lines", "n_dup_lines > 0 and 2 * n_dup_lines > n_lines"),
    ("word_length", "word_chars > 20 * n_words or word_chars < 2 * n_words"),
)
BIT = {name: 1 << i for i, (name, _) in enumerate(RULES)}
#: Policy versions as rule names.
POLICIES = {"v1": ("few_words", "repeated_phrases"), "v2": ("few_words", "repeated_phrases", "symbols", "repeated_lines", "word_length")}
MEASURES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long"
_SYMBOLS = np.zeros(256, dtype=bool)
_SYMBOLS[list(b"#*$%&|<>")] = True


def _measure(docs: list[bytes]) -> list[np.ndarray]:
    w = Words(docs)
    n = len(docs)
    count = np.diff(w.first)
    lead = np.concatenate([[0], np.cumsum((w.data & 0xC0) != 0x80)])
    chars = np.bincount(w.doc, weights=lead[w.ends] - lead[w.starts], minlength=n).astype(np.int64) if len(w.doc) else np.zeros(n, np.int64)
    marks = np.concatenate([[0], np.cumsum(_SYMBOLS[w.data])])
    symbols = marks[w.doc_starts[1:]] - marks[w.doc_starts[:-1]]
    repeat = np.zeros(n, np.int64)
    if len(w.doc) >= 3:
        grams = gram_hashes(w.hashes(), 3)
        inside = w.doc[:-2] == w.doc[2:]
        at = np.flatnonzero(inside)
        key = mix(grams[at] ^ (w.doc[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))
        order = np.argsort(key, kind="stable")
        ranked = key[order]
        same = np.zeros(len(ranked) + 1, bool)
        same[1:-1] = ranked[1:] == ranked[:-1]
        hit = at[order[same[:-1] | same[1:]]]
        covered = np.zeros(len(w.doc), bool)
        for j in range(3):
            covered[hit + j] = True
        repeat = np.bincount(w.doc[covered], minlength=n).astype(np.int64)
    dup, lines = np.zeros(n, np.int64), np.zeros(n, np.int64)
    for i, d in enumerate(docs):
        rows = [x for x in d.split(b"\n") if x.strip(b" \t\n\r\x0b\x0c")]
        lines[i] = len(rows)
        dup[i] = len(rows) - len(set(rows))
    return [count, chars, symbols, dup, repeat, lines]


def measure_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in MEASURES.split(", ")]
    for batch in batches:
        texts = byte_values(batch.column("text"))
        ids = batch.column("doc_id")
        for a, b in slices_by_bytes(texts):
            columns = [pa.array(x.astype(np.int64)) for x in _measure(texts[a:b])]
            yield pa.RecordBatch.from_arrays([ids.slice(a, b - a), *columns], names)


def ledger(docs: DataFrame) -> DataFrame:
    """doc_id, the measures, and ``failed``: bit i is set where rule i fails."""
    measured = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(tidy("quality", measure_batches), MEASURES)
    bits = [F.when(F.expr(test), F.lit(1 << i)).otherwise(F.lit(0)) for i, (_, test) in enumerate(RULES)]
    failed: Column = bits[0]
    for b in bits[1:]:
        failed = failed.bitwiseOR(b)
    return measured.withColumn("failed", failed)


def mask(policy: str) -> int:
    return sum(BIT[name] for name in POLICIES[policy])


def apply_policy(book: DataFrame, policy: str = "v2") -> DataFrame:
    """The ledger with ``kept``: no failed bit lies in the policy's mask."""
    return book.withColumn("kept", F.col("failed").bitwiseAND(F.lit(mask(policy))) == 0)


def ablation(book: DataFrame, policy: str = "v2") -> DataFrame:
    """Per rule of a policy: documents it fails, and those that it alone removes."""
    within = F.col("failed").bitwiseAND(F.lit(mask(policy)))
    sums = [F.struct(F.lit(r).alias("rule"), F.sum((F.col("failed").bitwiseAND(F.lit(BIT[r])) != 0).cast("long")).alias("n_failed"), F.sum((within == BIT[r]).cast("long")).alias("n_only")) for r in POLICIES[policy]]
    return book.agg(F.array(*sums).alias("x")).select(F.explode("x").alias("x")).select("x.*")
