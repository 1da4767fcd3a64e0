"""Near-duplicates by fast similarity sketching, banding and exact verification.

Sketch: ``bins`` coordinates are filled in rounds. In each of the first ``bins`` rounds every element of the set is thrown
into a hashed bin, keeping the least hash of the earliest round; each of the next ``bins`` rounds is kept for one bin, so that
every coordinate is filled for any set that isn't empty. Rounds stop as soon as all bins are full, which for most sets is after
the first few. Equal coordinates estimate the Jaccard similarity as well as independent minima do.

Links: documents with one shingle set form a class with one representative; everything below is about representatives.
Those that share a band (``rows`` equal coordinates) are candidates. Within a bucket candidates are first compared with a
centre only, which is linear in the bucket; classes already connected need no more comparing. Centres change from round
to round while rounds go on finding links. Documents with too many shingles of their own to be similar to any other are then out of
the question. What is left are pairs of different components that share a rare shingle, found through it, and pairs of a bucket that
share none, most of which their numbers of rare shingles rule out; these are compared one by one. Every comparison is made on full sets of 64-bit shingle hashes. No bucket is capped and no pair is dropped.

With 40 bands of 5 a pair of similarity 0.8 shares no band with probability below 2e-7.

A bucket, class or component that holds over one in 512 of all rows is dealt over several tasks wherever it is joined (``spread_join``).
Star rounds end: each asks only pairs not asked before, and a round must find links for a quarter of its pairs for another one to follow.

Null text and text without words have an empty set and are linked with nothing. Rows with a null id take no part, have a null component and
are kept. Rows that repeat an id are one document: it has each of their sets, and is linked where one of them is. An empty table gives an
empty result; texts of any length are taken whole, memory follows the longest. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.llm.common import Words, byte_values, gram_hashes, hot_keys, mix, pieces, slices_by_bytes, small_batches, spread_join, tidy
from kwgraph.llm.components import components
from kwgraph.storage import materialize

_U = np.uint64
#: Shingles found in so few documents are looked up directly; any value gives the same links.
RARE = 8
_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
SIGNED = "doc_id long, n_shingles long, set_id string, bands array<long>"


def shingle_sets(docs: list[bytes], size: int) -> Iterator[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer words than ``size`` make one shingle."""
    w = Words([d.translate(_LOWER) for d in docs])
    hashes = w.hashes()
    grams = gram_hashes(hashes, size)
    for i in range(len(docs)):
        a, b = int(w.first[i]), int(w.first[i + 1])
        if a == b:
            yield np.zeros(0, np.uint64)
        elif b - a < size:
            yield mix(gram_hashes(hashes[a:b], b - a) + _U(b - a))
        else:
            yield np.unique(grams[a : b - size + 1])


def sketch(elements: np.ndarray, bins: int) -> np.ndarray:
    """``bins`` coordinates; a coordinate names its round and the element's hash in it."""
    out = np.full(bins, np.iinfo(np.uint64).max, np.uint64)
    n, done = len(elements), 0
    if not n:
        return out
    step = max(1, min(bins, 2048 // n))
    while done < 2 * bins:
        rounds = np.arange(done, min(2 * bins, done + step), dtype=np.uint64)
        h = mix(elements[None, :] + (rounds[:, None] + _U(1)) * _U(0x9E3779B97F4A7C15))
        value = (rounds[:, None] << _U(48)) | (h >> _U(16))
        free = rounds[:, None] < bins
        place = np.where(free, (h & _U(0xFFFF)) % _U(bins), rounds[:, None] - np.minimum(rounds[:, None], _U(bins)))
        np.minimum.at(out, place.astype(np.int64).ravel(), value.ravel())
        done += len(rounds)
        if (out != np.iinfo(np.uint64).max).all():
            break
        step = min(2 * step, bins)
    return out


def band_keys(coordinates: np.ndarray, rows: int) -> np.ndarray:
    """One hash per band of ``rows`` coordinates, distinct between bands."""
    table = coordinates.reshape(-1, rows)
    out = np.arange(1, len(table) + 1, dtype=np.uint64)
    for j in range(rows):
        out = mix(out * _U(0xD6E8FEB86659FD93) + table[:, j])
    return out.view(np.int64)


def _name(elements: np.ndarray) -> str | None:
    return hashlib.blake2b(elements.tobytes(), digest_size=16).hexdigest() if len(elements) else None


def _signer(size: int, bands: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = byte_values(batch.column("text"))
            for lo, hi in slices_by_bytes(texts):
                counts, names, keys = [], [], []
                for s in shingle_sets(texts[lo:hi], size):
                    counts.append(len(s))
                    names.append(_name(s))
                    keys.append(band_keys(sketch(s, bands * rows), rows) if len(s) else None)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.array(counts, pa.int64()), pa.array(names, pa.string()), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "n_shingles", "set_id", "bands"])

    return run


def _set_maker(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            texts = byte_values(batch.column("text"))
            for lo, hi in slices_by_bytes(texts):
                sets = list(shingle_sets(texts[lo:hi], size))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.array([_name(s) for s in sets], pa.string()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], ["rep", "set_id", "shingles"])

    return run


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of ``pairs(a, b)`` whose full sets are similar enough."""
    one = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.join(one, "a").join(two, "b")
    common = F.size(F.array_intersect("sa", "sb"))
    return both.filter(100 * common >= percent * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def _classes(known: DataFrame) -> DataFrame:
    """One row per distinct set: set_id, rep (its smallest document), rows, and a number of its own, ``node``."""
    grouped = known.groupBy("set_id").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("rows"))
    return materialize(grouped.withColumn("node", F.monotonically_increasing_id()), "classes")


def _same_document(known: DataFrame, classes: DataFrame) -> DataFrame:
    """Links between the classes of rows that share an id."""
    several = known.groupBy("doc_id").agg(F.min(F.xxhash64("set_id")).alias("low"), F.max(F.xxhash64("set_id")).alias("high")).filter("low <> high").select("doc_id")
    of = materialize(known.join(several, "doc_id", "left_semi").select("doc_id", "set_id").distinct().join(classes, "set_id").select("doc_id", "node"), "same_document")
    least = of.groupBy("doc_id").agg(F.min("node").alias("a"))
    return of.join(least, "doc_id").select("a", F.col("node").alias("b"))


def near_groups(docs: DataFrame, shingle: int = 5, percent: int = 80, bands: int = 40, rows: int = 5) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of ``docs(doc_id, text)``."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    with small_batches(docs.sparkSession):
        signed = materialize(slim.mapInArrow(tidy("near", _signer(shingle, bands, rows)), SIGNED), "signed")
    known = signed.filter("set_id is not null and doc_id is not null")
    classes = _classes(known)
    # Buckets of representatives: identical sets have identical bands, so the class's rows give the same keys.
    mine = classes.select("set_id", F.col("rep").alias("doc_id"), "node")
    bands_of = known.join(mine, ["doc_id", "set_id"]).select("node", "bands", F.col("n_shingles").alias("size")).dropDuplicates(["node"])
    member = known.join(mine, ["doc_id", "set_id"]).select("node", F.explode("bands").alias("bucket")).distinct()
    shared = member.groupBy("bucket").agg(F.min("node").alias("centre"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = materialize(shared, "buckets")
    hot = materialize(hot_keys(shared, "bucket", "n", shared.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]), "hot_buckets")
    members = materialize(spread_join(member, shared.select("bucket", "centre"), ["bucket"], "node", hot).select("bucket", "node", "centre"), "members")
    pairs = members.filter("node <> centre").select(F.col("centre").alias("a"), F.col("node").alias("b")).distinct()
    asked = materialize(pairs, "asked")
    wanted = members.select("node").distinct().join(classes, "node").select("rep", "set_id", "node")
    made = slim.join(wanted.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi").mapInArrow(tidy("near", _set_maker(shingle)), "rep long, set_id string, shingles array<long>")
    with small_batches(docs.sparkSession):
        sets = materialize(made.dropDuplicates(["rep", "set_id"]).join(wanted, ["rep", "set_id"]).select("node", "shingles"), "sets")
    links = materialize(_linked(asked, sets, percent).unionByName(_same_document(known, classes)), "linked")
    round_ = 0
    while True:
        label = components(links)
        named = members.join(label, "node", "left").select("bucket", "node", F.coalesce("root", "node").alias("root"))
        still = materialize(_split(named, hot), "split_buckets")
        own = materialize(_own_shingles(still, sets), "own")
        still = materialize(_split(_linkable(still, own, percent), hot), "linkable")
        pairs = _star_pairs(still, asked, round_, hot) if round_ >= 0 else _new(_rare_pairs(still, own).unionByName(_bucket_pairs(still, bands_of, percent, hot)), asked)
        pairs = materialize(pairs, "pairs")
        found = materialize(_linked(pairs, sets, percent), "linked")
        asked, links = asked.unionByName(pairs), links.unionByName(found)
        if round_ < 0:
            label = components(links)
            break
        tried, hits = pairs.count(), found.count()
        round_ = round_ + 1 if tried and 4 * hits >= tried else -1
    return _labelled(signed, classes, label)


def _labelled(signed: DataFrame, classes: DataFrame, label: DataFrame) -> DataFrame:
    """Every row with its component: the smallest document of the component's classes."""
    rooted = classes.join(label, "node", "left").select("set_id", "rep", "rows", F.coalesce("root", "node").alias("root"))
    rooted = materialize(rooted, "rooted")
    least = materialize(rooted.groupBy("root").agg(F.min("rep").alias("component"), F.count(F.lit(1)).alias("n")), "components")
    of = spread_join(rooted, least.select("root", "component"), ["root"], "set_id", hot_keys(least, "root", "n", rooted.count())).select("set_id", "component")
    named = signed.filter("doc_id is not null").select("doc_id", "n_shingles", "set_id")
    linked = spread_join(named.filter("set_id is not null"), of, ["set_id"], "doc_id", hot_keys(classes, "set_id", "rows", signed.count()))
    linked = linked.select("doc_id", "n_shingles", F.col("component").alias("component_id"))
    alone = named.filter("set_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    nameless = signed.filter("doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    out = linked.unionByName(alone).unionByName(nameless)
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def _split(named: DataFrame, hot: DataFrame) -> DataFrame:
    """Rows (bucket, node, root, ...) of buckets with more than one component."""
    split = named.groupBy("bucket").agg(F.min("root").alias("low"), F.max("root").alias("high")).filter("low <> high").select("bucket")
    return spread_join(named, split, ["bucket"], "node", hot, "left_semi")


def _own_shingles(still: DataFrame, sets: DataFrame) -> DataFrame:
    """node, s, n, df of the shingles of documents in split buckets; df counts those documents, and only rows with df up to RARE are kept."""
    own = sets.join(still.select("node").distinct(), "node", "left_semi")
    each = own.select("node", F.size("shingles").cast("long").alias("n"), F.explode("shingles").alias("s"))
    rare = each.groupBy("s").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") <= RARE)
    return each.join(rare, "s")


def _linkable(still: DataFrame, own: DataFrame, percent: int) -> DataFrame:
    """Adds n (set size) and u (shingles that at most RARE documents of split buckets have), and leaves out documents with so many
    shingles that no other has that they can't be similar enough to any: their similarity is at most (n - alone) / n."""
    counts = own.groupBy("node").agg(F.first("n").alias("n"), F.count(F.lit(1)).alias("u"), F.sum((F.col("df") == 1).cast("long")).alias("alone"))
    apart = counts.filter(100 * (F.col("n") - F.col("alone")) < percent * F.col("n")).select("node")
    rest = still.join(apart, "node", "left_anti")
    return rest.join(counts.select("node", "n", "u"), "node", "left").withColumn("u", F.coalesce("u", F.lit(0).cast("long")))


def _new(pairs: DataFrame, asked: DataFrame) -> DataFrame:
    """Distinct pairs (centre, node) not asked before, as (a, b)."""
    pairs = pairs.select(F.least("centre", "node").alias("a"), F.greatest("centre", "node").alias("b")).distinct()
    return pairs.join(asked.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti")


def _main(still: DataFrame, round_: int) -> DataFrame:
    """bucket, main, centre: each bucket's largest component and one member of it, another one each round."""
    size = still.groupBy("bucket", "root").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct(F.xxhash64("node", F.lit(round_)), "node")).alias("c"))
    return size.groupBy("bucket").agg(F.max(F.struct("n", "root", "c.node")).alias("top")).select("bucket", F.col("top.root").alias("main"), F.col("top.node").alias("centre"))


def _star_pairs(still: DataFrame, asked: DataFrame, round_: int, hot: DataFrame) -> DataFrame:
    """Each member outside its bucket's largest component meets one member of it."""
    return _new(spread_join(still, _main(still, round_), ["bucket"], "node", hot).filter("root <> main").select("centre", "node"), asked)


def _rare_pairs(still: DataFrame, own: DataFrame) -> DataFrame:
    """Pairs of different components that share a rare shingle: at most RARE rows meet in one."""
    root = still.select("node", "root").distinct()
    rows = own.filter("df > 1").join(root, "node").select("s", "node", "root")
    other = rows.select("s", F.col("node").alias("centre"), F.col("root").alias("main"))
    return rows.join(other, "s").filter("root < main").select("centre", "node")


def _bucket_pairs(still: DataFrame, bands_of: DataFrame, percent: int, hot: DataFrame) -> DataFrame:
    """Pairs of different components of a bucket that may be similar though they share no rare shingle: what is rare in one set then
    lies outside the intersection and inside the union. A pair comes from the first bucket it shares only. One of the two is outside the
    bucket's largest component, so only those outside it are copied for a hot bucket's tasks."""
    sized = still.join(bands_of, "node").withColumn("n", F.coalesce("n", "size")).drop("size")
    sized = spread_join(sized, _main(still, 0).select("bucket", "main"), ["bucket"], "node", hot)
    other = sized.filter("root <> main").select("bucket", F.col("node").alias("centre"), F.col("root").alias("root2"), F.col("n").alias("n2"), F.col("u").alias("u2"), F.col("bands").alias("bands2"))
    common = F.least(F.col("n") - F.col("u"), F.col("n2") - F.col("u2"))
    union = F.greatest(F.col("n") + F.col("u2"), F.col("n2") + F.col("u"))
    first = F.array_min(F.array_intersect("bands", "bands2")) == F.col("bucket")
    allowed = ((F.col("root") == F.col("main")) | (F.col("root") < F.col("root2"))) & (F.col("root") != F.col("root2")) & (100 * common >= percent * union) & first
    return spread_join(sized, other, ["bucket"], "node", hot).filter(allowed).select("centre", "node")


def drop_near(docs: DataFrame) -> DataFrame:
    """Pipeline stage: one document of each group stays (that with the smallest id), columns as they were; shingles of five
    words, similarity 0.8. Rows with a null id stay, and so do all rows of an id that stays."""
    kept = near_groups(docs).filter("kept and doc_id is not null").select(F.col("doc_id").alias("__keep")).distinct()
    return docs.filter("doc_id is not null").join(kept, F.col("doc_id").cast("long") == F.col("__keep"), "left_semi").unionByName(docs.filter("doc_id is null"))
