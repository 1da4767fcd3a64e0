"""Suffix-array duplicates of long byte strings.

A byte goes if it lies in a ``width``-byte string that also starts somewhere else in the collection. Strings are dealt to
shards by content: the least hash among a string's ``gram``-byte parts names its anchor, equal strings have
equal anchors, and consecutive strings with one anchor form a stretch. (1) Anchors alone, a few bytes per stretch, are
counted; only stretches whose anchor occurs twice go on (in other stretches or their own). (2) These are cut from the texts and sent to their anchor's shard, a
task sending one row for all its identical stretches. (3) A shard builds a suffix array of its distinct stretches by
Larsson-Sadakane refinement, common prefixes by Kasai's walk (many lanes in lock-step), and so finds the strings that
occur twice. If one anchor holds more than a shard's worth, it is given several shards, merged by binary search of
the one's strings in the others' arrays; anchors that don't fill a shard never need it. (4) Spans return to their documents.

A passage that very many documents share has its own parts as anchors, and what surrounds it is different everywhere. So that those stretches don't meet
in one shard, parts that are frequent in a sample are ranked last as anchors: a string takes one of them only if all its parts are frequent.
Blocks of stretches are dealt to parts whose number grows with the input.

No match crosses documents; both sides of a match are removed, also within one document. Null text has no bytes; empty tables give empty results;
texts of any length are taken whole, memory follows the longest. Texts shorter than ``width`` lose nothing. Repeated rows (equal ids) hold equal
strings and so lose their long strings like other copies; different texts under one id are kept apart by a hash of the text. Rows with a null
id take no part and stay whole. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.llm import blobs
from kwgraph.llm.common import Frequent, byte_values, frequent_hashes, hot_keys, id_and_text, mix, prefix_sums, range_hashes, runs, slices_by_bytes, sliding_min, spread_join, tidy, with_tags
from kwgraph.storage import materialize

LONGEST = 2048  # strings in one stretch
SEPARATOR = 0xFF  # no UTF-8 text has this byte
ANCHORS = "anchor long, doc_id long, __tag long, start long, strings int, twice boolean"
STRETCHES = pa.schema([("anchor", pa.int64()), ("packed", pa.binary()), ("doc_id", pa.int64()), ("tag", pa.int64()), ("start", pa.int64()), ("strings", pa.int32()), ("seen", pa.int32()), ("twice", pa.bool_())])
SPANS = "doc_id long, __tag long, start long, strings int"


# ---------------------------------------------------------------- suffix arrays
def suffix_order(text: np.ndarray) -> np.ndarray:
    """Suffix array of ``text``. The first pass sorts by seven bytes; each further pass doubles the depth and
    re-sorts only groups still tied. The order is complete: the walk that follows relies on it."""
    n = len(text)
    padded = np.zeros(n + 8, np.uint64)
    padded[:n] = text.astype(np.uint64) + np.uint64(1)
    key = np.zeros(n, np.uint64)
    for j in range(7):  # nine bits hold a byte or the end, so seven fit
        key = (key << np.uint64(9)) | padded[j : j + n]
    sa = np.argsort(key)
    ranked = key[sa]
    rank = np.empty(n, np.int64)
    head = np.concatenate([[True], ranked[1:] != ranked[:-1]])
    rank[sa] = np.flatnonzero(head)[np.cumsum(head) - 1]
    reach = 7
    while reach < n:
        tied = ~head
        tied[:-1] |= ~head[1:]
        slots = np.flatnonzero(tied)
        if not len(slots):
            break
        at = sa[slots]
        ahead = np.where(at + reach < n, rank[np.minimum(at + reach, n - 1)], -1)
        order = np.argsort(rank[at] * (n + 1) + ahead + 1)
        at, ahead, group = at[order], ahead[order], rank[at][order]
        sa[slots] = at
        new = np.concatenate([[True], (group[1:] != group[:-1]) | (ahead[1:] != ahead[:-1])])
        head[slots] = new
        rank[at] = slots[np.flatnonzero(new)[np.cumsum(new) - 1]]
        reach *= 2
    return sa


def common_prefixes(text: np.ndarray, sa: np.ndarray, cap: int, lanes: int = 2048) -> np.ndarray:
    """By text position: the common prefix with the suffix before it in ``sa``, at most ``cap``. Kasai's walk over text
    order loses one byte at most from a position to the next; ``lanes`` stretches of the text walk in lock-step."""
    n = len(text)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    out = np.zeros(n, np.int32)
    padded = np.concatenate([text.astype(np.int16), np.full(cap + 1, -1, np.int16)])
    bounds = np.linspace(0, n, min(lanes, n) + 1).astype(np.int64)
    at, stop = bounds[:-1].copy(), bounds[1:].copy()
    h = np.zeros(len(at), np.int64)
    while len(at):
        j = before[at]
        a, b = padded[at + h], padded[j + h]
        go = (j >= 0) & (h < cap) & (a == b) & (a >= 0)
        halt = ~go
        out[at[halt]] = h[halt]
        h += go
        at += halt
        h -= halt & (h > 0)
        live = at < stop
        if not live.all():
            at, stop, h = at[live], stop[live], h[live]
    return out


class Shard:
    """Distinct stretches as one text with its array; ``repeated`` marks positions of strings that occur twice."""

    def __init__(self, stretches: list[bytes], width: int):
        self.width = width
        self.text = np.frombuffer(b"\xff".join(stretches) + b"\xff", np.uint8)
        lengths = np.fromiter((len(s) + 1 for s in stretches), np.int64, len(stretches))
        self.starts = np.cumsum(lengths) - lengths
        self.sa = suffix_order(self.text)
        self.prefix = common_prefixes(self.text, self.sa, width)
        long = self.prefix >= width
        inside = np.ones(len(self.text) + 1, bool)
        inside[: len(self.text)] = self.text != SEPARATOR
        gap = np.minimum.accumulate(np.where(inside, len(self.text), np.arange(len(self.text) + 1))[::-1])[::-1][:-1]
        self.whole = gap - np.arange(len(self.text)) >= width  # strings that end inside their stretch
        long &= self.whole
        self.repeated = long.copy()
        slot = np.flatnonzero(long[self.sa])
        self.repeated[self.sa[slot - 1]] = True

    def keys(self) -> np.ndarray:
        """Matrix of eight-byte big-endian words of each whole string, for comparisons."""
        at = np.flatnonzero(self.whole)
        steps = -(-self.width // 8)
        padded = np.concatenate([self.text, np.zeros(8 * steps, np.uint8)])
        wide = np.lib.stride_tricks.sliding_window_view(padded, 8 * steps)[at].copy()
        wide[:, self.width :] = 0
        return wide.view(">u8").astype(np.uint64)

    def merge(self, other) -> None:
        """Marks, in both shards, the strings that occur in the two of them, by binary search in ``other``'s array."""
        mine = np.flatnonzero(self.whole)
        order = other.sa[other.whole[other.sa]]
        if not len(mine) or not len(order):
            return
        place = np.empty(len(other.text), np.int64)
        place[np.flatnonzero(other.whole)] = np.arange(int(other.whole.sum()))
        theirs, query = other.keys()[place[order]], self.keys()
        low, high = np.zeros(len(mine), np.int64), np.full(len(mine), len(order), np.int64)
        while (open_ := low < high).any():
            mid = (low + high) // 2
            less = _less(theirs[np.minimum(mid, len(order) - 1)], query)
            low = np.where(open_ & less, mid + 1, low)
            high = np.where(open_ & ~less, mid, high)
        hit = (low < len(order)) & (theirs[np.minimum(low, len(order) - 1)] == query).all(axis=1)
        self.repeated[mine[hit]] = True
        group = np.cumsum(np.concatenate([[True], (theirs[1:] != theirs[:-1]).any(axis=1)]))
        found = np.zeros(group[-1] + 1, bool)
        found[group[low[hit]]] = True
        other.repeated[order[found[group]]] = True


def _less(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row-wise a < b, word by word."""
    differs = a != b
    first = differs.argmax(axis=1)
    rows = np.arange(len(a))
    return differs.any(axis=1) & (a[rows, first] < b[rows, first])


def repeated_strings(stretches: list[bytes], width: int, shard_bytes: int) -> list[np.ndarray]:
    """For each distinct stretch the offsets of its strings that also start elsewhere among the stretches."""
    parts: list[list[bytes]] = [[]]
    size = 0
    for s in stretches:
        if size and size + len(s) > shard_bytes:
            parts.append([])
            size = 0
        parts[-1].append(s)
        size += len(s)
    shards = [Shard(p, width) for p in parts if p]
    for i, one in enumerate(shards):
        for other in shards[:i]:
            one.merge(other)
    out = []
    for shard in shards:
        marked = np.flatnonzero(shard.repeated)
        edges = np.searchsorted(marked, np.append(shard.starts, len(shard.text)))
        out += [marked[a:b] - s for a, b, s in zip(edges[:-1].tolist(), edges[1:].tolist(), shard.starts.tolist(), strict=True)]
    return out


# ---------------------------------------------------------------- stretches
def part_hashes(docs: list[bytes], gram: int) -> np.ndarray:
    """Hashes of all parts of ``gram`` bytes, as far as they can be anchors."""
    text = np.frombuffer(b"\xff".join(docs) + b"\xff", np.uint8)
    at = np.arange(max(0, len(text) - gram + 1))
    return range_hashes(prefix_sums(text), at, at + gram) >> np.uint64(1)


def stretches_of(docs: list[bytes], width: int, gram: int, often: Frequent) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document, first string, strings, anchor, twice) of all stretches of a few documents. ``twice``: the anchor
    occurs more than once in the stretch, as in periodic text, so that the stretch may repeat its own strings."""
    text = np.frombuffer(b"\xff".join(docs) + b"\xff", np.uint8)
    lengths = np.fromiter((len(d) + 1 for d in docs), np.int64, len(docs))
    starts = np.cumsum(lengths) - lengths
    n = len(text) - gram + 1
    empty = np.zeros(0, np.int64)
    if n < 1 or len(text) < width:
        return empty, empty, empty, empty, empty
    sums = prefix_sums(text)
    at = np.arange(n)
    parts = range_hashes(sums, at, at + gram) >> np.uint64(1)
    parts |= often(parts).astype(np.uint64) << np.uint64(63)
    least = sliding_min(parts, width - gram + 1)
    doc = np.repeat(np.arange(len(docs)), lengths)[: len(least)]
    begin = np.arange(len(least))
    inside = np.flatnonzero(begin + width <= starts[doc] + lengths[doc] - 1)
    if not len(inside):
        return empty, empty, empty, empty, empty
    doc, least = doc[inside], least[inside]
    key = mix(least ^ (doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)))
    first, last = runs(key, LONGEST)
    names, which = np.unique(least[first], return_inverse=True)
    slot = np.minimum(np.searchsorted(names, parts), len(names) - 1)
    hits = np.flatnonzero(names[slot] == parts)
    places = np.sort(slot[hits] * n + hits)
    low, high = which * n + inside[first], which * n + inside[last - 1] + width - gram
    twice = np.searchsorted(places, high, "right") - np.searchsorted(places, low) > 1
    return doc[first], inside[first] - starts[doc[first]], last - first, least[first].view(np.int64), twice


def _anchor_writer(width: int, gram: int, often: Frequent):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = byte_values(batch.column("text"))
            ids, tags = batch.column("doc_id").to_numpy(), batch.column("__tag").to_numpy()
            for lo, hi in slices_by_bytes(texts):
                doc, start, strings, anchor, twice = stretches_of(texts[lo:hi], width, gram, often)
                yield pa.RecordBatch.from_arrays([pa.array(anchor), pa.array(ids[lo + doc]), pa.array(tags[lo + doc]), pa.array(start), pa.array(strings.astype(np.int32)), pa.array(twice.astype(bool))], [x.split()[0] for x in ANCHORS.split(", ")])

    return run


def _stretch_sender(width: int, parts: int, held: int = 24_000_000):
    """Cuts the asked stretches from each text; identical ones of a task go out once, marked as seen (1), and the spans they
    settle go with them (2)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[tuple[int, bytes], list] = {}
        ready: list[tuple] = []
        size = 0

        def flush():
            rows = ready + [(anchor, packed, *x) for (anchor, packed), x in seen.items()]
            seen.clear()
            out = blobs.blocks(rows, [r[0] % parts for r in rows], STRETCHES)
            ready.clear()
            return out

        for batch in batches:
            whos = zip(batch.column("doc_id").to_pylist(), batch.column("__tag").to_pylist(), strict=True)
            texts, wanted = byte_values(batch.column("text")), batch.column("wanted")
            for who, text, spans in zip(whos, texts, wanted, strict=True):
                for x in spans.as_py():
                    start, strings, anchor = x["start"], x["strings"], x["anchor"]
                    key = (anchor, text[start : start + strings + width - 1])
                    known = seen.get(key)
                    if known is None:
                        seen[key] = [*who, start, strings, 0, x["twice"]]
                        size += len(key[1])
                    else:
                        if not known[4]:
                            ready.append((known[0], None, *known[:4], 2, False))
                            known[4] = 1
                        ready.append((who[0], None, *who, start, strings, 2, False))
                if size > held or len(ready) > 400_000:
                    yield from flush()
                    size = 0
        yield from flush()

    return run


def _shard_reader(width: int, shard_bytes: int):
    """Blocks to spans: a part is sorted by anchor, and anchors are taken together until they fill a shard."""

    def spans(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else ((),) * 4, (pa.int64(), pa.int64(), pa.int64(), pa.int32()), strict=True)], [x.split()[0] for x in SPANS.split(", ")])

    def settle(mixed: dict[bytes, tuple]) -> pa.RecordBatch:
        out = []
        for (row, tag, start), at in zip(mixed.values(), repeated_strings(list(mixed), width, shard_bytes), strict=True):
            if len(at):
                cut = np.flatnonzero(np.diff(at) != 1) + 1
                first, last = at[np.concatenate([[0], cut])], at[np.concatenate([cut - 1, [len(at) - 1]])]
                out += [(row, tag, start + a, b - a + 1) for a, b in zip(first.tolist(), last.tolist(), strict=True)]
        return spans(out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mixed: dict[bytes, tuple] = {}
        size = 0
        group: dict[bytes, list] = {}
        last = None
        whole: list[tuple] = []

        def close_anchor():
            nonlocal size
            if len(group) > 1 or any(x[4] for x in group.values()):
                for packed, (row, tag, start, _, _) in group.items():
                    mixed[packed] = (row, tag, start)
                    size += len(packed)
            group.clear()

        for part in blobs.parts(batches, STRETCHES):
            table = pa.Table.from_batches(part, STRETCHES)
            table = table.take(pa.array(np.argsort(table.column("anchor").to_numpy(), kind="stable")))
            for anchor, packed, row, tag, start, strings, seen, twice in zip(*[c.to_pylist() for c in table.columns], strict=True):
                if seen == 2:
                    whole.append((row, tag, start, strings))
                    continue
                if anchor != last:
                    close_anchor()
                    last = anchor
                    if size >= shard_bytes:
                        yield settle(mixed)
                        mixed, size = {}, 0
                known = group.get(packed)
                if known is None:
                    group[packed] = [row, tag, start, bool(seen), twice]
                else:  # an identical stretch from another task: all its strings occur twice
                    if not known[3]:
                        whole.append((*known[:3], strings))
                        known[3] = True
                    if not seen:
                        whole.append((row, tag, start, strings))
            yield spans(whole)
            whole = []
        close_anchor()
        yield settle(mixed)

    return run


def repeated_spans(docs: DataFrame, width: int = 200, gram: int = 32, shard_bytes: int = 400_000) -> DataFrame:
    """doc_id, __tag and an array of (start, strings) over ``docs(doc_id, text, __tag)``, ids not null."""
    parts = blobs.parts_of(docs)
    frequent = Frequent(frequent_hashes(docs, lambda texts: part_hashes(texts, gram), max(1 / 65536, 1 / (4 * parts)), 8 << 20))
    anchors = materialize(docs.mapInArrow(tidy("suffixes", _anchor_writer(width, gram, frequent)), ANCHORS), "anchors")
    often = anchors.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.max("twice").alias("own")).filter("n > 1 or own")
    often = materialize(often.select("anchor", "n"), "repeated_anchors")
    wanted = spread_join(anchors, often.select("anchor"), ["anchor"], "doc_id", hot_keys(often, "anchor", "n", anchors.count()))
    wanted = wanted.groupBy("doc_id", "__tag").agg(F.collect_list(F.struct("start", "strings", "anchor", "twice")).alias("wanted"))
    cut = docs.join(wanted, ["doc_id", "__tag"]).select("doc_id", "__tag", "text", "wanted").mapInArrow(tidy("suffixes", _stretch_sender(width, parts)), blobs.BLOCK)
    spans = blobs.deal(cut, parts).mapInArrow(tidy("suffixes", _shard_reader(width, shard_bytes)), SPANS)
    return spans.groupBy("doc_id", "__tag").agg(F.collect_list(F.struct("start", "strings")).alias("spans"))


def kept_bytes(text: bytes, spans: list[dict] | None, width: int) -> tuple[bytes, int]:
    """The bytes that stay, and the number of maximal removed runs."""
    if not spans:
        return text, 0
    gone = np.zeros(len(text) + 1, np.int32)
    start = np.array([s["start"] for s in spans])
    np.add.at(gone, start, 1)
    np.add.at(gone, start + np.array([s["strings"] for s in spans]) + width - 1, -1)
    out = np.cumsum(gone[:-1]) > 0
    n = int(out[0]) + int((out[1:] & ~out[:-1]).sum())
    return np.frombuffer(text, np.uint8)[~out].tobytes(), n


def suffix_dedup(docs: DataFrame, width: int = 200, gram: int = 32, shard_bytes: int = 400_000) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size, removed, runs_, digest = [], [], [], []
            for text, spans in zip(byte_values(batch.column("text")), batch.column("spans").to_pylist(), strict=True):
                kept, n = kept_bytes(text, spans, width)
                size.append(len(text))
                removed.append(len(text) - len(kept))
                runs_.append(n)
                digest.append(hashlib.sha256(kept).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(x, pa.int64()) for x in (size, removed, runs_)], pa.array(digest, pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    slim = id_and_text(docs)
    # Named texts are shuffled once: the joins inside repeated_spans and here have the same exchange, which Spark reuses.
    named = with_tags(slim.filter("doc_id is not null"))
    joined = named.join(repeated_spans(named, width, gram, shard_bytes), ["doc_id", "__tag"], "left").select("doc_id", "text", "spans")
    nameless = slim.filter("doc_id is null").withColumn("spans", F.lit(None).cast("array<struct<start:long,strings:int>>"))
    return joined.unionByName(nameless).mapInArrow(tidy("suffixes", run), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
