"""Cost-balanced packing of token sequences.

A piece of n tokens costs ``linear * n + quadratic * n * n`` (feed-forward and attention work). Documents longer
than a sequence give whole sequences of their own; what remains is packed block by block: the number of sequences
is the least that can hold the block, pieces are taken in descending order and each goes to the lowest-cost
sequence that still has room for it. A piece no sequence can take whole is cut and fills the roomiest ones, so
only the last sequence of a block has room left.

A first block is ``block_docs`` documents in the order of the input partition, so memory is bounded and texts are not
shuffled. The pieces of its last, unfilled sequence (under one sequence of ids) are set aside; those of all blocks are gathered and
packed again in balanced blocks. So padding does not depend on how the input is cut into files and partitions: it is less than one
sequence for every ``block_docs`` pieces set aside, and for a table of up to that many partitions less than one sequence in all.

Full sequences are written before the rest is gathered, so a lost task repeats its own rows only. Null and empty texts consist of the end
token alone; texts of any length are encoded whole; an empty table gives no pieces. Null ids are packed like others. Repeated rows are packed once
per row. Extra columns are ignored. ``sequence_id`` is unique over the whole result.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.llm.common import byte_values, slices_by_bytes, tidy
from kwgraph.llm.vocab import word_encoder
from kwgraph.storage import materialize

PIECES = "doc_id long, start long, length long, doc_tokens long, ids_crc32 long, sequence_id long, offset long, ids binary"


def piece_cost(n, linear: float = 1.0, quadratic: float = 1.0 / 2048):
    return linear * n + quadratic * n * n


def pack(lengths: list[int], room: int, cost: Callable = piece_cost) -> list[tuple[int, int, int, int, int]]:
    """Pieces (item, start, length, sequence, offset) that put every item of ``lengths`` (each below ``room``)
    into the fewest sequences of ``room`` tokens."""
    total = sum(lengths)
    n = -(-total // room)
    free = np.full(n, room, np.int64)
    if n:
        free[-1] = total - (n - 1) * room  # what is left over lies at the end of one sequence
    load = np.zeros(n)
    out = []
    put = lambda item, start, length, s: out.append((item, start, length, s, used(s)))
    filled = np.zeros(n, np.int64)
    used = lambda s: int(filled[s])
    for item in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
        start, left = 0, lengths[item]
        while left:
            fits = np.where(free >= left, load, np.inf)
            s = int(fits.argmin())
            take = left
            if free[s] < left:
                s = int(free.argmax())
                take = int(free[s])
            put(item, start, take, s)
            free[s] -= take
            filled[s] += take
            load[s] += cost(take)
            start, left = start + take, left - take
    return out


class _Blocks:
    """Packs pieces (document, start, ids, document's tokens) block by block. ``rows`` are finished pieces; with ``aside`` those of a block's
    unfilled sequence keep their ids instead of a place."""

    def __init__(self, room: int, block: int, base: int, aside: bool):
        self.room, self.block, self.serial, self.aside = room, block, base, aside
        self.rest: list[tuple] = []
        self.rows: list[tuple] = []

    def whole(self, doc, start: int, ids: bytes, total: int) -> None:
        self.rows.append((doc, start, self.room, total, zlib.crc32(ids), self.serial, 0, None))
        self.serial += 1

    def add(self, piece: tuple) -> None:
        self.rest.append(piece)
        if len(self.rest) >= self.block:
            self.close()

    def close(self) -> None:
        lengths = [len(ids) // 4 for _, _, ids, _ in self.rest]
        tokens = sum(lengths)
        unfilled = tokens // self.room if self.aside else -1
        for item, start, length, s, offset in pack(lengths, self.room):
            doc, before, ids, total = self.rest[item]
            part = ids[4 * start : 4 * (start + length)]
            place = (None, None, None, part) if s == unfilled else (zlib.crc32(part), self.serial + s, offset, None)
            self.rows.append((doc, before + start, length, total, *place))
        self.serial += tokens // self.room + (not self.aside and tokens % self.room > 0)
        self.rest.clear()

    def flush(self) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 7 + [pa.binary()]
        if self.rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*self.rows, strict=True), kinds, strict=True)], [x.split()[0] for x in PIECES.split(", ")])
        self.rows.clear()


def _packer(tokenizer: str, room: int, end_id: int, block_docs: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = word_encoder(tokenizer)
        end = np.uint32(end_id).tobytes()
        blocks = _Blocks(room, block_docs, TaskContext.get().partitionId() << 40, aside=True)
        for batch in batches:
            docs, texts = batch.column("doc_id").to_pylist(), byte_values(batch.column("text"))
            for lo, hi in slices_by_bytes(texts, 1_000_000):
                for doc, ids in zip(docs[lo:hi], encode(texts[lo:hi]), strict=True):
                    ids += end
                    total = len(ids) // 4
                    whole = total // room
                    for i in range(whole):
                        blocks.whole(doc, room * i, ids[4 * room * i : 4 * room * (i + 1)], total)
                    if total % room:
                        blocks.add((doc, whole * room, ids[4 * room * whole :], total))
                    if len(blocks.rows) >= 20_000:
                        yield from blocks.flush()
        blocks.close()
        yield from blocks.flush()

    return run


def _gatherer(room: int, block_docs: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks = _Blocks(room, block_docs, (1 << 62) + (TaskContext.get().partitionId() << 40), aside=False)
        for batch in batches:
            for piece in zip(*[batch.column(c).to_pylist() for c in ("doc_id", "start", "ids", "doc_tokens")], strict=True):
                blocks.add(piece)
            yield from blocks.flush()
        blocks.close()
        yield from blocks.flush()

    return run


def pack_documents(docs: DataFrame, tokenizer: str, room: int = 2048, end_id: int = 1, block_docs: int = 4096, gathered_bytes: int = 64 << 20) -> DataFrame:
    """One row per piece of every document of ``docs(doc_id, text)``; see the module's account. ``gathered_bytes`` is about what a task of the
    second packing reads.

    ``tokenizer`` is the path of a tokenizers JSON file that every executor can read."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    first = materialize(slim.mapInArrow(tidy("packing", _packer(tokenizer, room, end_id, block_docs)), PIECES), "pieces")
    left = first.filter("ids is not null")
    tasks = 1 + int((left.agg(F.sum("length")).first()[0] or 0) * 4 // gathered_bytes)
    second = left.repartition(tasks).mapInArrow(tidy("packing", _gatherer(room, block_docs)), PIECES)
    placed = first.filter("ids is null").unionByName(second)
    cost = piece_cost(F.col("length").cast("double"))
    return placed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", cost.alias("cost"))
