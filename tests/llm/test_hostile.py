"""The opN_ queries on tables with null and repeated ids, clashing extra columns, empty and megabyte texts, against plain versions."""

import collections
import hashlib
import random
import re
import zlib

import pytest

from kwgraph.llm import common, queries

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SPACES = re.compile(r"[\x20\x09-\x0D]+")


def hostile_rows():
    r = random.Random(11)
    vocab = ["".join(r.choice("abcdefgé") for _ in range(r.randint(2, 8))) for _ in range(900)]
    text = lambda n: " ".join(r.choice(vocab) for _ in range(n))
    a, b, c = text(100), text(100), text(60)
    rows = [(5, a), (7, a), (7, "two words"), (7, b + " " + c), (3, c), (None, a), (None, None), (None, "x"), (9, b), (9, b), (11, ""), (12, None), (13, "123 !?"), (14, a + " tail"), (14, c)]
    rows += [(20, text(170_000)), (21, "head " + a), (22, ("word " * 400).strip()), (23, a.replace(" ", "\n", 5)), (24, text(3000))]
    passage = text(70)
    rows += [(100 + i, text(40) + " " + passage + " " + text(40)) for i in range(80)]
    return [(i, t, "en" if n % 2 else "de", n, n, "x", "y", 1, b"z") for n, (i, t) in enumerate(rows)]


SCHEMA = "doc_id long, text string, lang string, tag long, node long, set_id string, bucket string, part int, ids binary"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("hostile"))
    spark.createDataFrame(hostile_rows(), SCHEMA).repartition(5).write.parquet(f"{path}/documents.parquet")
    pages = [(1, "http://a.org/x", "h" * 1500), (2, "http://b.example.net/en/1", "h" * 1500), (3, None, None), (None, "no scheme", "h" * 1500), (3, "http://c.de/?q=1#f", "short"), (4, "http://d.com", "é" * 800), (5, "http://e.com", "w" * 1_200_000)]
    spark.createDataFrame([(*p, 1, "x", "y") for p in pages], "page_id long, url string, html string, n long, key string, last string").repartition(2).write.parquet(f"{path}/pages.parquet")
    return path


@pytest.fixture(scope="module")
def rows():
    return [(r[0], r[1] or "") for r in hostile_rows()]


def table(df, *names):
    return collections.Counter(tuple(r[c] for c in names) for r in df.collect())


def sha(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()


def test_exact(spark, folder, rows):
    groups = collections.defaultdict(list)
    for i, t in rows:
        groups[SPACES.sub(" ", t)].append(i)
    want = collections.Counter()
    for t, ids in groups.items():
        named = [i for i in ids if i is not None]
        keep = min(named) if named else None
        for i in ids:
            want[(i, keep, len(ids), i == keep, sha(t.encode()))] += 1
    assert table(queries.op6_exact_dedup(spark, folder), "doc_id", "keep_id", "group_size", "kept", "text_sha256") == want


def test_near(spark, folder, rows):
    """Rows of one id are one document with several sets; null ids take no part."""
    def shingles(t):
        w = WORD.findall(t.translate({c: c + 32 for c in range(65, 91)}))
        return frozenset(tuple(w[i : i + 4]) for i in range(len(w) - 3)) if len(w) >= 4 else frozenset([tuple(w)] if w else [])

    sets = [(i, shingles(t)) for i, t in rows]
    root = {i: i for i, _ in sets if i is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    named = [(i, s) for i, s in sets if i is not None and s]
    for x, (i, s) in enumerate(named):
        for j, t in named[x + 1 :]:
            if 100 * len(s & t) >= 80 * len(s | t):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    want = collections.Counter((i, len(s), None if i is None else find(i), True if i is None else find(i) == i) for i, s in sets)
    assert table(queries.op7_near_dedup(spark, folder), "doc_id", "n_shingles", "component_id", "kept") == want


def test_windows(spark, folder, rows):
    least = {}
    grams = [[tuple(w[j : j + 13]) for j in range(len(w) - 12)] for w in (WORD.findall(t) for _, t in rows)]
    for (i, _), g in zip(rows, grams, strict=True):
        for x in g if i is not None else ():
            least[x] = min(least.get(x, i), i)
    want = collections.Counter()
    for (i, t), g in zip(rows, grams, strict=True):
        w = WORD.findall(t)
        gone = [False] * len(w)
        for j, x in enumerate(g):
            if i is not None and least[x] < i:
                gone[j : j + 13] = [True] * 13
        kept = [x for x, lost in zip(w, gone, strict=True) if not lost]
        want[(i, len(w), len(w) - len(kept), sha(" ".join(kept).encode()))] += 1
    assert table(queries.op8_substring_dedup(spark, folder), "doc_id", "n_words", "n_removed", "kept_sha256") == want


def test_suffixes(spark, folder, rows):
    starts = collections.Counter()
    raw = [t.encode() for _, t in rows]
    for (i, _), b in zip(rows, raw, strict=True):
        if i is not None:
            starts.update(hash(b[j : j + 200]) for j in range(len(b) - 199))
    want = collections.Counter()
    for (i, _), b in zip(rows, raw, strict=True):
        gone, end = bytearray(len(b)), 0
        for j in range(len(b) - 199 if i is not None else 0):
            if starts[hash(b[j : j + 200])] > 1:
                for p in range(max(j, end), j + 200):
                    gone[p] = 1
                end = j + 200
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(1 for p in range(len(b)) if gone[p] and (p == 0 or not gone[p - 1]))
        want[(i, len(b), len(b) - len(kept), spans, sha(kept))] += 1
    assert table(queries.op9_suffix_dedup(spark, folder), "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256") == want


def test_packing_is_whole(spark, folder, rows):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(queries.tokenizer_path("word_bpe_49k.json"))
    tok.no_truncation()
    tok.no_padding()
    want = collections.Counter()
    for i, t in rows:
        ids = [*tok.encode(t, add_special_tokens=False).ids, 1]
        want[(i, len(ids), zlib.crc32(b"".join(x.to_bytes(4, "little") for x in ids)))] += 1
    pieces = queries.op2_packing(spark, folder).collect()
    by_sequence = collections.defaultdict(list)
    for p in pieces:
        by_sequence[p["sequence_id"]].append((p["offset"], p["length"]))
    for spans in by_sequence.values():
        end = 0
        for offset, length in sorted(spans):
            assert offset == end
            end += length
        assert end <= 2048
    total = sum(n for _, n, _ in want.elements())
    assert sum(p["length"] for p in pieces) == total and len(by_sequence) == -(-total // 2048)  # five partitions, one sequence with room
    single = {(i, n, c) for i, n, c in want if n <= 2048}
    assert {(p["doc_id"], p["length"], p["ids_crc32"]) for p in pieces if p["length"] == p["doc_tokens"]} <= single


def test_language(spark, folder, rows):
    got = queries.op3_language_id(spark, folder).collect()
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 3 == 1
    assert collections.Counter((r["doc_id"], r["held_out"]) for r in got) == collections.Counter((i, held(i)) for i, _ in rows)
    letters = lambda t: any(c.isalpha() for c in t)
    assert sum(r["lang_pred"] == "und" for r in got) == sum(not letters(t) for _, t in rows)
    assert all(0 <= r["score"] <= 1 for r in got) and {r["lang_pred"] for r in got} <= {"en", "de", "und"}


def test_bpe(spark, folder, rows):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(queries.tokenizer_path("byte_bpe_50k.json"))
    tok.no_truncation()
    tok.no_padding()
    want = collections.Counter()
    for i, t in rows:
        ids = tok.encode(t, add_special_tokens=False).ids
        want[(i, len(ids), sha(",".join(map(str, ids)).encode()), sha(tok.decode(ids, skip_special_tokens=False).encode()))] += 1
    assert table(queries.op5_bpe(spark, folder), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == want


def test_quality(spark, folder, rows):
    want = collections.Counter()
    for i, t in rows:
        w = WORD.findall(t)
        grams = [tuple(w[j : j + 3]) for j in range(len(w) - 2)]
        count = collections.Counter(grams)
        hit = {j + d for j, g in enumerate(grams) if count[g] > 1 for d in range(3)}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        base = len(w) < 50 or 100 * len(hit) > 50 * len(w)
        letters, marks, dup = sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines))
        tests = (len(w) < 50, 100 * len(hit) > 50 * len(w), 10 * marks > 3 * len(w), dup > 0 and 2 * dup > len(lines), not 2 * len(w) <= letters <= 20 * len(w))
        bits = sum(1 << k for k, fails in enumerate(tests) if fails)
        want[(i, len(w), letters, marks, dup, len(hit), base, not bits, len(lines), bits)] += 1
    got = queries.op10_quality_rules(spark, folder)
    assert table(got, "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines", "failed") == want


def test_pages(spark, folder):
    got = {(r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in queries.op4_warc(spark, folder).collect()}
    assert got == {(1, 1500, "revisit", 2), (2, 1500, "response", None), (3, 0, "response", None), (None, 1500, "revisit", 2), (3, 5, "response", None), (4, 1600, "response", None), (5, 1_200_000, "response", None)}
    judged = {(r["page_id"], r["host"], r["path"], r["rule"]) for r in queries.op1_url_filter(spark, folder).collect()}
    assert judged == {(1, "a.org", "/x", None), (2, "b.example.net", "/en/1", "example.net/en/"), (3, "", "", None), (None, "", "", None), (3, "c.de", "/", None), (4, "d.com", "", None), (5, "e.com", "", None)}


def test_hot_keys_are_dealt_over_tasks(spark, monkeypatch):
    """Every bucket and class counts as hot: the joins are salted and the groups stay the same."""
    from kwgraph.llm import near_dedup

    words = [f"w{i}" for i in range(300)]
    df = spark.createDataFrame([(i, " ".join(words[i % 30 * 2 : i % 30 * 2 + 120])) for i in range(90)] + [(90, "apart from all the others here")], "doc_id long, text string")
    monkeypatch.setattr(common, "HOT_ROWS", 0)
    monkeypatch.setattr(common, "HOT_SHARE", 1 << 40)
    assert sorted((r["doc_id"], r["component_id"]) for r in near_dedup.near_groups(df, shingle=4).collect()) == [(i, 0) for i in range(90)] + [(90, 90)]


def test_frequent_runs_change_no_result(spark, folder, monkeypatch):
    """Minimisers and anchors are chosen apart from frequent ones: the results are the same with all runs that occur often as with none."""
    from kwgraph.llm import substring_dedup, suffix_dedup

    docs = spark.read.parquet(f"{folder}/documents.parquet").filter("doc_id >= 100")
    found, real = [], common.frequent_hashes
    for share in (1.0, 0.0):
        sizes = []

        def chosen(d, h, _s, *x, share=share, sizes=sizes):
            sizes.append(real(d, h, share, *x))
            return sizes[-1]

        for module in (substring_dedup, suffix_dedup):
            monkeypatch.setattr(module, "frequent_hashes", chosen)
        windows = sorted(map(tuple, substring_dedup.window_dedup(docs).collect()))
        found.append((windows, sorted(map(tuple, suffix_dedup.suffix_dedup(docs).collect()))))
        assert all((len(x) > 0) == (share == 0) for x in sizes)
    assert found[0] == found[1]
    assert {w[2] for w in found[0][0] if w[0] > 100} <= {70, 71, 72} and {w[2] for w in found[0][0] if w[0] == 100} == {0}
