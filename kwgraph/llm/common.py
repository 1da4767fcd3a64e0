"""Helpers shared by the text operators: worker memory, text batches, vectorised hashing."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.storage import materialize

#: ASCII white space; every word operator splits on runs of these six characters only.
SPACE_CLASS = r"[\x20\x09-\x0D]"
_SPACES = np.zeros(256, dtype=bool)
_SPACES[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True


def id_and_text(docs: DataFrame) -> DataFrame:
    """doc_id (long) and text (string) of ``docs``; columns of these types are taken as they are, so that equal scans stay equal
    and Spark can reuse their exchanges."""
    kinds = dict(docs.select("doc_id", "text").dtypes)
    pick = lambda name, kind: F.col(name) if kinds[name] == kind else F.col(name).cast(kind).alias(name)
    return docs.select(pick("doc_id", "bigint"), pick("text", "string"))


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name), F.lit(""))


def with_tags(docs: DataFrame) -> DataFrame:
    """``docs`` with ``__tag``: 0 where no other row has the id, else a hash of the text, so that rows of one id with different
    texts stay apart. Ids alone are counted; texts move only where ids repeat and the repeated ones are too many to broadcast."""
    name = F.col("doc_id").cast("long")
    again = docs.filter("doc_id is not null").groupBy(name.alias("__id")).agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    again = materialize(again.select("__id"), "repeated_ids")
    if again.isEmpty():
        return docs.withColumn("__tag", F.lit(0).cast("long"))
    marked = docs.join(again, name == F.col("__id"), "left")
    return marked.withColumn("__tag", F.when(F.col("__id").isNotNull(), F.xxhash64("text")).otherwise(F.lit(0).cast("long"))).drop("__id")


# ---------------------------------------------------------------- skew
def input_bytes(df: DataFrame) -> int | None:
    """Size of the files and tables that ``df`` reads, as Spark knows it without running anything; None where it doesn't."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    return sum(sizes) if max(sizes, default=0) < 1 << 60 else None


#: A key is hot when it holds more than one in HOT_SHARE of all rows (and HOT_ROWS at least): so at most HOT_SHARE keys are.
HOT_SHARE, HOT_ROWS, SALTS = 512, 1000, 16


def hot_keys(sizes: DataFrame, key: str, n: str, total: int) -> DataFrame:
    """The hot ones of ``sizes(key, n)``, one row per key: at most HOT_SHARE rows, so they may be broadcast."""
    return sizes.filter((F.col(n) * HOT_SHARE > total) & (F.col(n) > HOT_ROWS)).select(F.col(key).alias("__hot"))


def spread_join(big: DataFrame, small: DataFrame, key: list[str], by: str, hot: DataFrame, how: str = "inner") -> DataFrame:
    """``big`` joined with ``small`` on ``key``. Rows of ``big`` with a hot first key are dealt over SALTS tasks by the hash of ``by``, and
    the matching rows of ``small`` go to each of these; all others meet as in a plain join."""
    few = F.broadcast(hot)
    first = key[0]
    salt = F.when(F.col("__hot").isNotNull(), F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int")).otherwise(F.lit(0))
    copies = F.when(F.col("__hot").isNotNull(), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    left = big.join(few, F.col(first) == F.col("__hot"), "left").withColumn("__salt", salt).drop("__hot")
    right = small.join(few, F.col(first) == F.col("__hot"), "left").withColumn("__salt", F.explode(copies)).drop("__hot")
    return left.join(right, [*key, "__salt"], how).drop("__salt")


def frequent_hashes(docs: DataFrame, hashes: Callable[[list[bytes]], np.ndarray], share: float, sample_bytes: int = 32 << 20) -> np.ndarray:
    """Sorted hashes that make up more than ``share`` of those in a sample of about ``sample_bytes`` of ``docs(text)``. They only steer
    which strings meet in one task; an operator's result is the same whatever is found here."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = byte_values(batch.column("text"))
            for lo, hi in slices_by_bytes(texts, 1_000_000):
                names, n = np.unique(hashes(texts[lo:hi]), return_counts=True)
                often = n > 1  # single ones matter for the total only
                rows = [pa.array([None, *names[often].view(np.int64).tolist()], pa.int64()), pa.array([int(n.sum()), *n[often].tolist()], pa.int64())]
                yield pa.RecordBatch.from_arrays(rows, ["h", "n"])

    size = input_bytes(docs)
    fraction = 0.05 if size is None else min(1.0, sample_bytes / max(1, size))
    part = docs.select("text") if fraction >= 1 else docs.select("text").sample(fraction, seed=17)
    counts = materialize(part.mapInArrow(count, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")), "gram_counts")
    total = counts.filter("h is null").agg(F.sum("n")).first()[0] or 0
    least = max(64, int(share * total))
    rows = counts.filter("h is not null").filter(F.col("n") > least).select("h").collect()  # at most 1 / share of them
    return np.sort(np.array([r["h"] for r in rows], np.int64).view(np.uint64))


class Frequent:
    """Tests many hashes against a short sorted list: a table over sixteen bits first, the list for what passes it."""

    def __init__(self, names: np.ndarray):
        self.names = names
        self.table = np.zeros(1 << 16, bool)
        self.table[(names & np.uint64(0xFFFF)).astype(np.int64)] = True

    def __call__(self, hashes: np.ndarray) -> np.ndarray:
        out = np.zeros(len(hashes), bool)
        if len(self.names):
            at = np.flatnonzero(self.table[(hashes & np.uint64(0xFFFF)).astype(np.int64)])
            slot = np.minimum(np.searchsorted(self.names, hashes[at]), len(self.names) - 1)
            out[at] = self.names[slot] == hashes[at]
        return out


# ---------------------------------------------------------------- memory of Python workers
_HELD: dict = {}
_OWNER: list = [None]


def worker_cache(owner: str) -> dict:
    """What a reused Python worker keeps for one operator. Another operator's task drops it first, so that the
    caches of a pipeline's stages don't add up."""
    if _OWNER[0] != owner:
        _HELD.clear()
        _OWNER[0] = owner
        release()
    return _HELD


def release() -> None:
    """Gives freed memory back to the system."""
    if len(_POWERS["up"]) > 1 << 18:
        _POWERS.update(up=np.ones(1, np.uint64), down=np.ones(1, np.uint64))
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library keeps its own policy
        pass


def tidy(owner: str, run: Callable) -> Callable:
    """``run`` for mapInArrow, with other operators' caches dropped before and freed memory returned after."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_cache(owner)
        yield from run(batches)
        release()

    return wrapped


_BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"


@contextmanager
def small_batches(spark: SparkSession, size: str = "4m") -> Iterator[None]:
    """Tables written within are sent to Python in batches of about ``size``, instead of ten thousand rows or 64 MB, which every running task
    holds twice: in the executor's direct memory and in its Python worker. A longer row is a batch of its own, whole. Versions of
    Spark without the setting ignore it."""
    before = spark.conf.get(_BATCH_BYTES, None)
    spark.conf.set(_BATCH_BYTES, size)
    try:
        yield
    finally:
        spark.conf.unset(_BATCH_BYTES) if before is None else spark.conf.set(_BATCH_BYTES, before)


# ---------------------------------------------------------------- text batches
def byte_values(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; null counts as empty."""
    return [v or b"" for v in column.cast(pa.large_binary()).to_pylist()]


def pieces(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """``batches`` cut into such of at most ``rows`` rows, without a copy: Python values are made of one piece at a time, not of the
    ten thousand rows of a batch."""
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)


def slices_by_bytes(values: list[bytes], limit: int = 150_000) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about ``limit`` bytes, so that numpy temporaries stay bounded. A longer
    document is a range of its own, whole."""
    start, total = 0, 0
    for i, v in enumerate(values):
        if total and total + len(v) > limit:
            yield start, i
            start, total = i, 0
        total += len(v) + 1
    if start < len(values):
        yield start, len(values)


# ---------------------------------------------------------------- hashing
_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15 | 1)
_BASE_INV = _U(pow(0x9E3779B97F4A7C15 | 1, -1, 1 << 64))
_STEP = _U(0xD6E8FEB86659FD93)


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser (public splitmix construction) over unsigned integers."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE_CODES = mix(np.arange(1, 257, dtype=np.uint64) * _STEP)
_POWERS: dict[str, np.ndarray] = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS["up"]) < n + 1:
        size = max(n + 1, 2 * len(_POWERS["up"]), 1 << 16)
        for name, base in (("up", _BASE), ("down", _BASE_INV)):
            x = np.full(size, base, np.uint64)
            x[0] = 1
            _POWERS[name] = np.cumprod(x, dtype=np.uint64)
    return _POWERS["up"][: n + 1], _POWERS["down"][: n + 1]


def prefix_sums(data: np.ndarray) -> np.ndarray:
    """Running polynomial sums of the bytes: the hash of any range is a difference of two of them."""
    up, _ = _powers(len(data))
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE_CODES[data] * up[: len(data)], out=out[1:])
    return out


def range_hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte ranges [start, end)."""
    _, down = _powers(len(sums) - 1)
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


class Words:
    """Words of a few documents, found at once: byte buffer, spans, document of each word, hashes."""

    def __init__(self, docs: list[bytes]):
        self.buffer = b"\n".join(docs) + b"\n"
        data = np.frombuffer(self.buffer, np.uint8)
        lengths = np.fromiter((len(d) + 1 for d in docs), np.int64, len(docs))
        self.doc_starts = np.concatenate([[0], np.cumsum(lengths)])
        inside = ~_SPACES[data]
        edges = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        if inside[0]:
            edges = np.concatenate([[0], edges])
        self.starts, self.ends = edges[0::2], edges[1::2]
        self.doc = np.searchsorted(self.doc_starts, self.starts, "right") - 1
        self.first = np.searchsorted(self.doc, np.arange(len(docs) + 1))  # of each document's words
        self.data = data

    def hashes(self, sums: np.ndarray | None = None) -> np.ndarray:
        return range_hashes(prefix_sums(self.data) if sums is None else sums, self.starts, self.ends)


def gram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of each k consecutive word hashes, document borders not regarded."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for j in range(k):
        out = out * _STEP + words[j : j + n]
    return mix(out)


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` consecutive values, by doubling."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    span, out = 1, values
    while span * 2 <= width:
        out = np.minimum(out[:-span], out[span:])
        span *= 2
    rest = width - span
    return np.minimum(out[:n], out[rest : rest + n])


def runs(keys: np.ndarray, longest: int) -> tuple[np.ndarray, np.ndarray]:
    """Bounds [first, last) of runs of equal keys, cut into pieces of at most ``longest``."""
    if not len(keys):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = np.concatenate([[0], np.flatnonzero(keys[1:] != keys[:-1]) + 1])
    last = np.concatenate([first[1:], [len(keys)]])
    pieces = -(-(last - first) // longest)
    if pieces.max() > 1:
        base = np.repeat(first, pieces)
        nth = np.arange(len(base)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        stop = np.repeat(last, pieces)
        first = base + nth * longest
        last = np.minimum(first + longest, stop)
    return first, last
