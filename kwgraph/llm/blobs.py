"""Compressed blocks of rows for a shuffle of many short strings.

Rows are dealt to ``part`` numbers; a task sends one Zstandard block per part and flush instead of single rows, which
takes less than half the shuffle space. There are several parts to a shuffle partition, so a reader holds one part at a time, not a
whole partition; their number grows with the input, so that a part stays as small on a large table as on a small one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession

from kwgraph.llm.common import input_bytes

BLOCK = "part int, block binary"


PER_PARTITION = 16


def parts_of(docs: DataFrame, part_bytes: int = 8 << 20) -> int:
    """Parts for the rows of ``docs``: one for every ``part_bytes`` it reads, PER_PARTITION at least for each shuffle partition."""
    return max(PER_PARTITION * _partitions(docs.sparkSession), -(-(input_bytes(docs) or 0) // part_bytes))


def _partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def blocks(rows: list[tuple], part: list[int], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """One compressed block per part, in batches of some megabytes."""
    if not rows:
        return
    where = np.array(part)
    order = np.argsort(where, kind="stable")
    table = pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema).take(pa.array(order))
    where = where[order]
    first = np.concatenate([[0], np.flatnonzero(np.diff(where)) + 1, [len(where)]])
    pack = zstandard.ZstdCompressor(level=3)
    names, out, size = [], [], 0
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        names.append(int(where[a]))
        out.append(pack.compress(table.slice(a, b - a).serialize()))
        size += len(out[-1])
        if size > 4_000_000:
            yield _batch(names, out)
            names, out, size = [], [], 0
    yield _batch(names, out)


def _batch(names: list[int], out: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array(out, pa.binary())], ["part", "block"])


def deal(sent: DataFrame, parts: int) -> DataFrame:
    """Blocks of a part together, parts in order."""
    wanted = -(-parts // PER_PARTITION)
    dealt = sent.repartition("part") if wanted <= _partitions(sent.sparkSession) else sent.repartition(wanted, "part")
    return dealt.sortWithinPartitions("part")


def parts(batches: Iterator[pa.RecordBatch], schema: pa.Schema) -> Iterator[list[pa.RecordBatch]]:
    """The row batches of one part after the other."""
    unpack = zstandard.ZstdDecompressor()
    current, held = None, []
    for batch in batches:
        for part, block in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if part != current and held:
                yield held
                held = []
            current = part
            held.append(pa.ipc.read_record_batch(pa.py_buffer(unpack.decompress(block.as_buffer())), schema))
    if held:
        yield held
