"""Substring duplicates over word windows, by super-k-mer partitioning.

A window is ``k`` consecutive words. Its minimiser is the least hash among its ``m``-word runs; equal windows have
equal minimisers, so consecutive windows that share one travel together as one packed string (a super-k-mer)
to the bucket of that minimiser. There windows are sorted by hash, compared word for word, and those that also start in a
document with a smaller id are reported; nothing but those reports travels on.

Skew: before the shuffle each task keeps one row per distinct packed string - that of its smallest document - and reports
the others at once, since all their windows start in that document too. A passage that a third of all
documents share reaches its bucket once per task. What surrounds it differs from document to document; so that those windows don't meet in the
passage's bucket, runs that are frequent in a sample are ranked last as minimisers, and so are runs of short words. Buckets travel in
compressed blocks, some of them to a block; blocks are dealt to parts whose number grows with the input. Packed strings are cut after
``LONGEST`` windows, which bounds a row.

Null text has no words; empty tables give empty results; texts of any length are taken whole, memory follows the longest. Rows with a null id
are neither compared nor changed. Rows that repeat an id are copies or versions of one document: they never remove each other's words, each loses
what a document with a smaller id holds, and spans carry a hash of the text so that they return to the row they came from. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.llm import blobs
from kwgraph.llm.common import Frequent, Words, byte_values, frequent_hashes, gram_hashes, mix, pieces, prefix_sums, range_hashes, runs, slices_by_bytes, sliding_min, small_batches, tidy, with_tags
from kwgraph.storage import materialize

LONGEST = 256
PACKED = pa.schema([("packed", pa.binary()), ("doc_id", pa.int64()), ("tag", pa.int64()), ("start", pa.int32()), ("covered", pa.int32())])
SPANS = "doc_id long, tag long, start int, covered int"


def _keys(doc: np.ndarray, marks: np.ndarray) -> np.ndarray:
    return mix(marks ^ (doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))


def run_hashes(docs: list[bytes], m: int) -> np.ndarray:
    """Hashes of all runs of ``m`` words, as far as they can be minimisers."""
    return gram_hashes(Words(docs).hashes(), m) >> np.uint64(2)


def super_kmers(docs: list[bytes], k: int, m: int, often: Frequent) -> Iterator[tuple[int, int, int, int, bytes]]:
    """(document, first window, windows, minimiser, packed string) of texts whose words one space parts."""
    w = Words(docs)
    n = len(w.starts) - k + 1
    if n <= 0:
        return
    grams = gram_hashes(w.hashes(), m)
    short = (w.ends[m - 1 :] - w.starts[: len(w.ends) - m + 1]) < 5 * m
    names = grams >> np.uint64(2)
    ranked = names | (often(names).astype(np.uint64) << np.uint64(62)) | (short.astype(np.uint64) << np.uint64(63))
    least = sliding_min(ranked, k - m + 1)
    inside = np.flatnonzero(w.doc[:n] == w.doc[k - 1 :])
    if not len(inside):
        return
    doc, least = w.doc[inside], least[inside]
    first, last = runs(_keys(doc, least), LONGEST)
    begin, end = w.starts[inside[first]], w.ends[inside[last - 1] + k - 1]
    nth = inside[first] - w.first[doc[first]]
    text = w.buffer
    for d, i, c, mark, a, b in zip(doc[first].tolist(), nth.tolist(), (last - first).tolist(), least[first].view(np.int64).tolist(), begin.tolist(), end.tolist(), strict=True):
        yield d, i, c, mark, text[a:b]


def _sender(k: int, m: int, parts: int, often: Frequent, held: int = 16_000_000):
    """Documents to blocks of packed strings; copies within the task are resolved here (``covered`` > 0)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple[int, bytes], tuple[tuple[int, int], list[int]]] = {}
        done: list[tuple] = []
        loose: list[tuple] = []  # of rows that share an id with the string's first row
        size = 0

        def flush():
            rows = done + [(packed, *who, s, 0) for (_, packed), (who, starts) in best.items() for s in starts] + [x[1:] for x in loose]
            part = [r[1] % parts for r in done] + [mark % parts for (mark, _), (_, starts) in best.items() for _ in starts] + [x[0] % parts for x in loose]
            best.clear()
            done.clear()
            loose.clear()
            return blobs.blocks(rows, part, PACKED)

        for batch in pieces(batches):
            whos = list(zip(batch.column("doc_id").to_pylist(), batch.column("__tag").to_pylist(), strict=True))
            texts = [b" ".join(t.split()) for t in byte_values(batch.column("text"))]
            for lo, hi in slices_by_bytes(texts):
                for d, start, count, mark, packed in super_kmers(texts[lo:hi], k, m, often):
                    who, key = whos[lo + d], (mark, packed)
                    known = best.get(key)
                    if known is None:
                        best[key] = (who, [start])
                        size += len(packed)
                    elif who == known[0]:
                        known[1].append(start)
                    elif who[0] > known[0][0]:
                        done.append((b"", *who, start, count))
                    elif who[0] == known[0][0]:
                        loose.append((mark, packed, *who, start, 0))
                        size += len(packed)
                    else:
                        done += [(b"", *known[0], s, count) for s in known[1]]
                        best[key] = (who, [start])
                if size > held or len(done) > 100_000:
                    yield from flush()
                    size = 0
        yield from flush()

    return run


def _windows(packed: list[bytes], k: int) -> tuple[np.ndarray, ...]:
    """row, window, hash, first and last byte in the row of every window of the packed strings. Hashed some strings at a time: what numpy
    needs for each byte lasts for these only, and what stays is 24 bytes a window."""
    found = []
    for lo, hi in slices_by_bytes(packed):
        w = Words(packed[lo:hi])
        n = len(w.starts) - k + 1
        at = np.flatnonzero(w.doc[:n] == w.doc[k - 1 :]) if n > 0 else np.zeros(0, np.int64)
        begin, end, row = w.starts[at], w.ends[at + k - 1], w.doc[at]
        marks = range_hashes(prefix_sums(w.data), begin, end)  # one space parts words, so a window is a range of bytes
        base = w.doc_starts[row]
        found.append([(lo + row).astype(np.int32), (at - w.first[row]).astype(np.int32), marks, (begin - base).astype(np.int32), (end - base).astype(np.int32)])
    if not found:
        return tuple(np.zeros(0, t) for t in (np.int32, np.int32, np.uint64, np.int32, np.int32))
    return tuple(np.concatenate(c) for c in zip(*found, strict=True))


def repeated_windows(packed: list[bytes], docs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, window) of every window of the packed strings that also occurs in a row of a smaller document."""
    row, window, marks, begin, end = _windows(packed, k)
    if not len(row):
        return row.astype(np.int64), window.astype(np.int64)
    owner = docs[row]
    order = np.lexsort((owner, marks))
    ranked = marks[order]
    head = np.concatenate([[True], ranked[1:] != ranked[:-1]])
    leader = order[np.flatnonzero(head)[np.cumsum(head) - 1]]
    hit = np.flatnonzero(owner[order] > owner[leader])
    found = order[hit]
    text = lambda i: packed[row[i]][begin[i] : end[i]]
    same = [text(i) == text(j) for i, j in zip(found.tolist(), leader[hit].tolist(), strict=True)]
    if not all(same):  # equal hashes of different windows: such groups are settled by the words themselves
        mixed = set(ranked[hit[~np.array(same)]].tolist())
        keep = [i for i in found.tolist() if int(marks[i]) not in mixed]
        least: dict[bytes, int] = {}
        members = [i for i in range(len(row)) if int(marks[i]) in mixed]
        for i in members:
            key = text(i)
            least[key] = min(least.get(key, int(owner[i])), int(owner[i]))
        found = np.array(keep + [i for i in members if owner[i] > least[text(i)]], np.int64)
    found = np.sort(found)
    return row[found].astype(np.int64), window[found].astype(np.int64)


def spans_of(row: np.ndarray, window: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Consecutive windows of a row as (row, first window, windows)."""
    if not len(row):
        return row, row, row
    new = np.concatenate([[True], (row[1:] != row[:-1]) | (window[1:] != window[:-1] + 1)])
    first = np.flatnonzero(new)
    return row[first], starts[row[first]] + window[first], np.diff(np.append(first, len(row)))


def _bucket_reader(k: int, chunk: int = 1_000_000):
    """Blocks to spans. Parts are taken together until they make up ``chunk`` bytes; a part holds whole buckets."""

    def settle(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(held, PACKED).combine_chunks()
        ids, tags, at = (table.column(c).to_numpy() for c in ("doc_id", "tag", "start"))
        covered = table.column("covered").to_numpy()
        open_ = np.flatnonzero(covered == 0)
        packed = table.column("packed").take(pa.array(open_)).to_pylist()
        row, window = repeated_windows(packed, ids[open_], k)
        row, start, count = spans_of(row, window, at[open_])
        ready = np.flatnonzero(covered)
        rows = np.concatenate([open_[row], ready])
        columns = (ids[rows], tags[rows], np.concatenate([start, at[ready]]), np.concatenate([count, covered[ready]]))
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
        return pa.RecordBatch.from_arrays([pa.array(c.astype(t.to_pandas_dtype())) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "tag", "start", "covered"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for part in blobs.parts(batches, PACKED):
            held += part
            size += sum(b.nbytes for b in part)
            if size >= chunk:
                yield settle(held)
                held, size = [], 0
        yield settle(held)

    return run


def repeated_spans(docs: DataFrame, k: int = 13, m: int = 2) -> DataFrame:
    """doc_id, tag and an array of (start, covered) over ``docs(doc_id, text, __tag)``: windows that also start in a document with a smaller id.
    A written table, so that the packed strings' shuffle files are gone before texts are shuffled."""
    slim = docs.filter("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), "__tag")
    parts = blobs.parts_of(docs)
    often = Frequent(frequent_hashes(slim, lambda texts: run_hashes(texts, m), max(1 / 65536, 1 / (4 * parts))))
    sent = slim.mapInArrow(tidy("windows", _sender(k, m, parts, often)), blobs.BLOCK)
    spans = blobs.deal(sent, parts).mapInArrow(tidy("windows", _bucket_reader(k)), SPANS)
    spans = spans.groupBy("doc_id", "tag").agg(F.collect_list(F.struct("start", "covered")).alias("spans"))
    with small_batches(docs.sparkSession):
        return materialize(spans, "spans")


def kept_words(text: bytes, spans: list[dict] | None, k: int) -> tuple[list[bytes], int]:
    """Words that stay, and how many there were."""
    words = text.split()
    if not spans:
        return words, len(words)
    gone = np.zeros(len(words) + k, np.int32)
    start = np.array([s["start"] for s in spans])
    np.add.at(gone, start, 1)
    np.add.at(gone, start + np.array([s["covered"] for s in spans]) + k - 1, -1)
    stay = np.flatnonzero(np.cumsum(gone[: len(words)]) == 0)
    return [words[i] for i in stay.tolist()], len(words)


def _with_spans(docs: DataFrame, k: int, m: int) -> DataFrame:
    tagged = with_tags(docs)
    spans = repeated_spans(tagged, k, m).select(F.col("doc_id").alias("__doc"), F.col("tag").alias("__of"), F.col("spans").alias("__spans"))
    return tagged.join(spans, (F.col("doc_id").cast("long") == F.col("__doc")) & (F.col("__tag") == F.col("__of")), "left").drop("__doc", "__of", "__tag")


def window_dedup(docs: DataFrame, k: int = 13, m: int = 2) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            total, removed, digest = [], [], []
            for text, spans in zip(byte_values(batch.column("text")), batch.column("__spans").to_pylist(), strict=True):
                words, n = kept_words(text, spans, k)
                total.append(n)
                removed.append(n - len(words))
                digest.append(hashlib.sha256(b" ".join(words)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(digest, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return _with_spans(slim, k, m).mapInArrow(tidy("windows", run), "doc_id long, n_words long, n_removed long, kept_sha256 string")


def drop_repeated_windows(docs: DataFrame, k: int = 13, m: int = 2) -> DataFrame:
    """Pipeline stage: the documents with repeated passages cut out; a document with nothing removed keeps its text as it
    is, one with nothing left goes. ``n_chars`` follows the text where the column exists."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts, keep, changed = [], [], []
            for text, spans in zip(byte_values(batch.column("text")), batch.column("__spans").to_pylist(), strict=True):
                words = kept_words(text, spans, k)[0] if spans else None
                texts.append(None if words is None else b" ".join(words).decode("utf-8", "replace"))
                changed.append(words is not None)
                keep.append(words is None or bool(words))
            at = names.index("text")
            old = batch.column("text")
            columns = [batch.column(c) for c in names]
            columns[at] = pa.compute.if_else(pa.array(changed, pa.bool_()), pa.array(texts, old.type), old)
            if "n_chars" in names:
                i = names.index("n_chars")
                columns[i] = pa.compute.if_else(pa.array(changed, pa.bool_()), pa.compute.utf8_length(columns[at]).cast(columns[i].type), columns[i])
            yield pa.RecordBatch.from_arrays(columns, names).filter(pa.array(keep, pa.bool_()))

    import pyarrow.compute  # noqa: F401

    return _with_spans(docs, k, m).mapInArrow(tidy("windows", run), docs.schema)
