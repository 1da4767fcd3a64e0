import math
from datetime import datetime, timedelta

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from kwgraph.build.relational import commerce
from kwgraph.evaluation.metrics import rank_correlation
from kwgraph.graph import StoredGraph
from kwgraph.ocp.catalog import COMMERCE_DTD, declared
from kwgraph.ocp.classify import classify
from kwgraph.ocp.dtd import parse
from kwgraph.search import assemble
from kwgraph.search.paths import all_paths, parked_paths
from kwgraph.search.reach import explore, nearby
from kwgraph.storage import materialize, tracking


def test_shuffles_go_when_a_table_is_written(spark):
    import time

    disk = spark._jsc.sc().env().blockManager().diskBlockManager()
    spark._jvm.System.gc()
    time.sleep(3)
    before = disk.getAllFiles().size()
    df = spark.range(100_000).repartition(7).groupBy((F.col("id") % 1000).alias("g")).count()
    out = materialize(df, "t")
    assert out.columns == ["g", "count"]
    for _ in range(40):
        if disk.getAllFiles().size() <= before:
            break
        time.sleep(0.25)
    assert disk.getAllFiles().size() <= before
    assert out.count() == 1000
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", "false") == "false"


def test_correlation_of_one_rank_is_undefined(spark):
    one = rank_correlation(spark.createDataFrame([(1, 5), (1, 6)], "height long, weight long"), "height", "weight").first()
    assert math.isnan(one["spearman"]) and one["n"] == 2
    assert rank_correlation(spark.createDataFrame([], "height long, weight long"), "height", "weight").first()["spearman"] == 0.0


def test_second_answer_of_a_pattern_may_not_exist(spark, monkeypatch):
    from kwgraph.plans import text_queries

    lone = spark.createDataFrame([("1-2", 0.5, "a(b)", [1, 2])], "canon string, score double, pattern string, nodes array<long>")
    monkeypatch.setattr(text_queries, "_patterned", lambda *_: lone)
    assert text_queries.m122(spark, "-").collect() == []


def test_stateful_takes_a_users_pieces_in_order_of_time(spark, tmp_path):
    from kwgraph.streaming.events import s_stateful

    t = datetime(2024, 1, 1)
    rows = [(1, t + timedelta(hours=5), 1, "view", 0.0, ""), (2, t + timedelta(hours=9), 1, "click", 0.0, ""), (3, t, 1, "view", 0.0, ""), (4, t + timedelta(hours=1), 1, "click", 0.0, "")]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    try:
        assert [tuple(r) for r in s_stateful(spark, str(tmp_path)).collect()] == [(1, 4)]
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_catalog_follows_the_tables(spark, sf, tmp_path):
    assert sorted(classify(parse(declared(spark, sf)))) == sorted(classify(parse(COMMERCE_DTD)))
    import os

    for name in os.listdir(sf):
        if name != "orders.parquet":
            os.symlink(f"{sf}/{name}", tmp_path / name)
    twice = spark.read.parquet(f"{sf}/orders.parquet")
    twice.unionByName(twice).write.parquet(f"{tmp_path}/orders.parquet")
    roles = {(c, o): r for c, o, r in classify(parse(declared(spark, str(tmp_path))))}
    assert roles["orders", ""] == "connector" and roles["key", "orders"] == "property" and roles["customer", "orders"] == "connector"


def test_nodes_and_back_edges_are_not_written_for_a_search(spark, sf):
    with tracking() as made:
        g = StoredGraph(commerce(spark, sf), "t")
        edges = {tuple(r) for r in g.edges.select("src", "dst", "solid").collect()}
    assert len(made) == 1 and edges == {tuple(r) for r in commerce(spark, sf).edges.select("src", "dst", "solid").collect()}


@pytest.mark.parametrize("w", [1, 0])
def test_search_on_near_edges_only(spark, w):
    """Weights of nought are taken too; far edges are left out; roots with one child go, answers stay."""
    rng = np.random.default_rng(5)
    n, m = (14, 40) if w else (6, 10)  # without weight paths are as long as the graph allows
    rows = [(int(a), 0, int(b), 0, int(x)) for a, b, x in zip(rng.integers(0, n, m), rng.integers(0, n, m), rng.integers(w, 4, m), strict=True) if a != b]
    e = materialize(spark.createDataFrame(sorted(set(rows)), "src long, src_lane int, dst long, dst_lane int, w long"), "e")
    s = spark.createDataFrame([(0, 1, 0, 0), (1, 2, 0, 0)], "k int, node long, lane int, w long")
    dist, steps = explore(e, s, 4)
    want = {}
    for k, word in ((0, 1), (1, 2)):
        d = {word: 0}
        for _ in range(20):
            for a, _, b, _, x in rows:
                if b in d and d[b] + x <= 4 and d[b] + x < d.get(a, 9):
                    d[a] = d[b] + x
        want |= {(k, a): v for a, v in d.items()}
    assert {(r["k"], r["node"]): r["d"] for r in dist.collect()} == want
    met = {(r["k"], r["src"], r["dst"], r["w"], r["d"]) for r in steps.collect()}
    assert met == {(k, a, b, x, want[k, b]) for k in (0, 1) for a, _, b, _, x in rows if (k, b) in want and want[k, b] + x <= 4}
    assert nearby(e, s, 4).count() == len({m[1:4] for m in met})
    key = lambda paths: sorted((r["root"], sorted(map(tuple, r["edges"]))) for r in assemble.meet(paths, 2).collect())
    assert key(all_paths(e, s, 4)) == key(parked_paths(e, s, 2, 4)) == key(parked_paths(e, s, 2, 4, two_children=True))


def test_pieces_hold_every_row_once():
    import pyarrow as pa

    from kwgraph.llm.common import pieces

    batch = pa.RecordBatch.from_pandas(pd.DataFrame({"a": range(1300)}))
    cut = list(pieces([batch, batch.slice(0, 0)]))
    assert [b.num_rows for b in cut] == [512, 512, 276] and [x for b in cut for x in b.column("a").to_pylist()] == list(range(1300))


def test_windows_are_hashed_some_strings_at_a_time():
    """Three megabytes of packed strings, as a part of a large table holds: found windows are those of brute force, memory is bounded."""
    import tracemalloc

    from kwgraph.llm import common
    from kwgraph.llm.substring_dedup import repeated_windows

    rng, k = np.random.default_rng(3), 13
    words = [f"w{i}" for i in range(3000)]
    texts = [[words[j] for j in rng.integers(0, 3000, int(n))] for n in rng.integers(5, 900, 1200)]
    texts += [texts[i] for i in range(0, 1200, 5)] + [["z" * 400_000] * 14] * 2  # two rows are longer than what is hashed at once
    packed, docs = [" ".join(t).encode() for t in texts], np.arange(len(texts)) % 900
    least = {}
    for i, t in enumerate(texts):
        for j in range(len(t) - k + 1):
            key = hash(tuple(t[j : j + k]))
            least[key] = min(least.get(key, docs[i]), docs[i])
    want = [(i, j) for i, t in enumerate(texts) for j in range(len(t) - k + 1) if docs[i] > least[hash(tuple(t[j : j + k]))]]
    row, window = repeated_windows(packed, docs, k)
    assert list(zip(row.tolist(), window.tolist(), strict=True)) == want
    short, of = packed[:-2], docs[:-2]
    common.release()
    common._POWERS.update(up=np.ones(1, np.uint64), down=np.ones(1, np.uint64))
    tracemalloc.start()
    repeated_windows(short, of, k)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 20 * sum(map(len, short))


def test_written_texts_reach_python_in_small_batches(spark):
    import pyarrow as pa

    from kwgraph.llm.common import small_batches

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "bytes"])

    text = F.when(F.col("id") == 77, F.repeat(F.lit("y"), 6_000_000)).otherwise(F.repeat(F.lit("x"), 2000))
    docs = spark.range(0, 9000, 1, 1).select("id", text.alias("text"))
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(name, None)
    with small_batches(spark):
        got = materialize(docs.mapInArrow(sizes, "n long, bytes long"), "sizes").collect()
    assert spark.conf.get(name, None) == before
    assert sum(r["n"] for r in got) == 9000 and max(r["bytes"] for r in got) < 12_000_000 and len(got) > 3


def test_spans_are_written_before_texts_are_shuffled(spark):
    from kwgraph.llm.substring_dedup import drop_repeated_windows

    docs = spark.createDataFrame([(1, "a b c d e f g h"), (2, "x a b c d e f g h y"), (None, "a b c d e f g h")], "doc_id long, text string")
    with tracking() as made:
        out = drop_repeated_windows(docs, k=5)
    assert any(path.endswith("_spans") for path in made)
    assert sorted(map(tuple, out.collect()), key=str) == [(1, "a b c d e f g h"), (2, "x y"), (None, "a b c d e f g h")]
