"""Each text operator against a plain version of its contract, on a small table with nulls, empty, long and repeated texts."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from kwgraph.llm import bpe, exact_dedup, langid, near_dedup, packing, quality, substring_dedup, suffix_dedup, url_filter, warc
from kwgraph.llm.components import components
from kwgraph.llm.queries import tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, spans string, bucket int, digest string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def sample_docs():
    r = random.Random(5)
    vocab = ["".join(r.choice("abcdeéß") for _ in range(r.randint(1, 7))) for _ in range(400)]
    base = [" ".join(r.choice(vocab) for _ in range(r.randint(30, 160))) for _ in range(20)]
    texts = [None, "", "   ", "one", "A.\nB.\nA.", "x " * 700, base[0], base[0], base[0].replace(" ", "\t\n", 3), base[1] + " " + base[2], "intro " + base[2], "123 456 !!!", "日本語 テキスト 🙂", "<|endoftext|> a <|endoftext|>"]
    for b in base[3:8]:
        w = b.split()
        texts += [b, " ".join(w[:2] + ["zz"] + w[3:]), b.upper(), " ".join(w) + " tail"]
    texts += [" ".join(r.choice(vocab) for _ in range(6000))] + base
    return [(i * 3 % 101, t, ["en", "de", None][i % 3], "s", len(t or ""), "x", 1, "y") for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(sample_docs(), SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def rows():
    return [(r[0], r[1] or "") for r in sample_docs()]


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df, *cols):
    return {r["doc_id"]: tuple(r[c] for c in cols) for r in df.collect()}


def exact_truth(rows):
    groups = collections.defaultdict(list)
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t)
    for i, t in rows:
        groups[norm(t)].append(i)
    return {i: (min(g), len(g), i == min(g), hashlib.sha256(t.encode()).hexdigest()) for t, g in groups.items() for i in g}


def test_exact_groups(docs, rows):
    cols = ("keep_id", "group_size", "kept", "text_sha256")
    want = exact_truth(rows)
    assert by_id(exact_dedup.exact_groups(docs), *cols) == want
    clashing = lambda c: F.pmod(F.length(c).cast("long"), F.lit(3))
    assert by_id(exact_dedup.exact_groups(docs, digest=clashing), *cols) == want  # digests that clash change nothing
    both = exact_dedup.exact_groups(docs, digest=clashing, sha=lambda c: clashing(c).cast("string"))
    assert by_id(both, *cols[:3]) == {i: w[:3] for i, w in want.items()}  # nor do clashes of both
    kept = exact_dedup.drop_exact(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {i for i, w in want.items() if w[2]}


def test_exact_repeated_rows_and_null_ids(spark):
    df = spark.createDataFrame([(1, "a"), (1, "a"), (None, "a"), (2, "a ")], "doc_id long, text string")
    got = sorted((r["doc_id"] or 0, r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_groups(df).collect())
    assert got == [(0, 1, 3, False), (1, 1, 3, True), (1, 1, 3, True), (2, 2, 1, True)]
    assert exact_dedup.drop_exact(df).count() == 3


def shingles(text, k):
    w = WORD.findall(text.translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


@pytest.mark.parametrize("k", [4, 5])
def test_near_groups(docs, rows, k):
    sets = {i: shingles(t, k) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and sets[a] and sets[b] and 100 * both >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    want = {i: (len(s), find(i), find(i) == i) for i, s in sets.items()}
    assert by_id(near_dedup.near_groups(docs, shingle=k), "n_shingles", "component_id", "kept") == want
    if k == 5:
        assert {r["doc_id"] for r in near_dedup.drop_near(docs).collect()} == {i for i, w in want.items() if w[2]}


def test_near_chain_of_a_large_group(spark):
    """Members that are similar to neighbours only: one component though no centre is similar to all."""
    words = [f"w{i}" for i in range(400)]
    df = spark.createDataFrame([(i, " ".join(words[i * 2 : i * 2 + 120])) for i in range(120)], "doc_id long, text string")
    assert {r["component_id"] for r in near_dedup.near_groups(df, shingle=4).collect()} == {0}


def test_sketch_estimates_similarity():
    r = np.random.default_rng(1)
    a = r.integers(0, 1 << 62, 900).astype(np.uint64)
    for share in (0.2, 0.8):
        n = int(900 * share)
        b = np.concatenate([a[:n], r.integers(0, 1 << 62, 900 - n).astype(np.uint64)])
        same = (near_dedup.sketch(a, 1024) == near_dedup.sketch(b, 1024)).mean()
        assert abs(same - n / (1800 - n)) < 0.06
    for n in (1, 3, 50):  # every coordinate is filled
        assert (near_dedup.sketch(a[:n], 200) != np.iinfo(np.uint64).max).all()


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (10, 9), (7, 7), (4, 5), (20, 10)], "a long, b long")
    assert {(r["node"], r["root"]) for r in components(links).collect()} == {(1, 1), (2, 1), (3, 1), (4, 1), (5, 1), (9, 9), (10, 9), (20, 9)}


def windows_truth(rows, k):
    first = {}
    for i, t in rows:
        w = WORD.findall(t)
        for j in range(len(w) - k + 1):
            key = tuple(w[j : j + k])
            first[key] = min(first.get(key, i), i)
    out = {}
    for i, t in rows:
        w = WORD.findall(t)
        gone = set()
        for j in range(len(w) - k + 1):
            if first[tuple(w[j : j + k])] < i:
                gone |= set(range(j, j + k))
        kept = [x for j, x in enumerate(w) if j not in gone]
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("k", [13, 3])
def test_window_dedup(docs, rows, k):
    assert by_id(substring_dedup.window_dedup(docs, k), "n_words", "n_removed", "kept_sha256") == windows_truth(rows, k)


def test_windows_stage_keeps_columns(docs, rows):
    out = substring_dedup.drop_repeated_windows(docs)
    assert out.schema == docs.schema
    want = windows_truth(rows, 13)
    assert {r["doc_id"] for r in out.collect()} == {i for i, t in rows if not (want[i][1] and want[i][1] == want[i][0])}


def test_equal_hashes_of_windows_are_settled_by_words(monkeypatch):
    monkeypatch.setattr(substring_dedup, "range_hashes", lambda sums, a, b: np.zeros(len(a), np.uint64))
    row, window = substring_dedup.repeated_windows([b"a b c d", b"x b c d"], np.array([1, 2]), 3)
    assert list(zip(row.tolist(), window.tolist(), strict=True)) == [(1, 1)]


def bytes_truth(rows, w):
    texts = [(i, t.encode()) for i, t in rows]
    c = collections.Counter(t[j : j + w] for _, t in texts for j in range(len(t) - w + 1))
    out = {}
    for i, t in texts:
        gone = np.zeros(len(t) + 1, int)
        for j in range(len(t) - w + 1):
            if c[t[j : j + w]] > 1:
                gone[j] += 1
                gone[j + w] -= 1
        x = np.cumsum(gone[:-1]) > 0
        kept = np.frombuffer(t, np.uint8)[~x].tobytes()
        out[i] = (len(t), int(x.sum()), int((np.diff(np.concatenate([[0], x.astype(int)])) == 1).sum()), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize(("width", "shard"), [(200, 400_000), (200, 700), (60, 2_000)])
def test_suffix_dedup(docs, rows, width, shard):
    got = by_id(suffix_dedup.suffix_dedup(docs, width=width, gram=16, shard_bytes=shard), "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert got == bytes_truth(rows, width)


def test_suffix_array_and_prefixes():
    r = random.Random(2)
    text = bytes(r.choice(b"ab") for _ in range(400)) + b"abab" * 50
    data = np.frombuffer(text, np.uint8)
    sa = suffix_dedup.suffix_order(data)
    assert sa.tolist() == sorted(range(len(text)), key=lambda i: text[i:])
    prefix = suffix_dedup.common_prefixes(data, sa, 30, lanes=7)
    for a, b in zip(sa[:-1], sa[1:], strict=True):
        n = 0
        while n < 30 and b + n < len(text) and a + n < len(text) and text[a + n] == text[b + n]:
            n += 1
        assert prefix[b] == n


def test_packing(docs, rows):
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    pieces = packing.pack_documents(docs, path).collect()
    parts, seqs = collections.defaultdict(list), collections.defaultdict(list)
    for p in pieces:
        parts[p["doc_id"]].append(p)
        seqs[p["sequence_id"]].append(p)
    for i, t in rows:
        ids = tok.encode(t, add_special_tokens=False).ids + [1]
        at = 0
        for p in sorted(parts[i], key=lambda p: p["start"]):
            assert p["start"] == at and p["doc_tokens"] == len(ids)
            assert p["ids_crc32"] == zlib.crc32(np.array(ids[at : at + p["length"]], "<u4").tobytes())
            at += p["length"]
        assert at == len(ids)
    for s in seqs.values():
        at = 0
        for p in sorted(s, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 2048
    total = sum(p["length"] for p in pieces)
    assert len(seqs) <= total // 2048 + 3  # at most one sequence with room per input partition


def test_packing_balances_cost():
    r = random.Random(1)
    lengths = [r.randint(1, 1500) for _ in range(600)]
    placed = packing.pack(lengths, 2048)
    used = collections.Counter()
    for item, _, n, s, _ in placed:
        used[s] += n
    assert sorted(used.values())[1:] == [2048] * (len(used) - 1)
    assert collections.Counter({i: n for i, n in enumerate(lengths)}) == sum((collections.Counter({p[0]: p[2]}) for p in placed), collections.Counter())


def test_bpe_round_trip(docs, rows):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    got = by_id(bpe.round_trip(docs, path), "n_tokens", "ids_sha256", "decoded_sha256")
    for i, t in rows:
        ids = tok.encode(t, add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        assert got[i] == (len(ids), sha(",".join(map(str, ids))), sha(tok.decode(ids, skip_special_tokens=False)))
    back = bpe.decode_documents(bpe.encode_documents(docs, path), path)
    assert {r["doc_id"]: r["text"] for r in back.collect()} == dict(rows)


def test_bpe_on_random_strings():
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    tok, own = Tokenizer.from_file(path), bpe.codec(path)
    r = random.Random(3)
    for _ in range(400):
        t = "".join(r.choice("etaoin shrdlu'.,\n\t\xa0éß日🙂0123ABC<|>") for _ in range(r.randint(0, 60)))
        assert own.encode(t).tolist() == tok.encode(t, add_special_tokens=False).ids, repr(t)


def test_language_on_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.identify(docs, langid.sample_texts(docs, langid.learns())).join(docs.select("doc_id", "lang", (~langid.learns()).alias("held_out")), "doc_id")
    held = got.filter("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in held) / len(held) > 0.97
    assert all(0 <= r["score"] <= 1 for r in held)


def test_language_edges(docs, empty):
    samples = {"en": "the quick brown fox jumps over the dog and the cat " * 4, "de": "der schnelle braune fuchs springt über den hund und die katze " * 4}
    got = by_id(langid.identify(docs, samples), "lang_pred", "score")
    for i, t, *_ in sample_docs():
        assert (got[i] == ("und", 0.0)) == (not any(map(str.isalpha, t or "")))
    assert langid.Parser(samples).judge(["the brown dog", "der braune hund"])[0][0] == "en"
    assert {r["lang_pred"] for r in langid.identify(docs, {}).collect()} == {"und"}
    assert langid.keep_identified(docs).columns == docs.columns
    assert langid.keep_identified(empty).count() == 0


def test_suffix_automaton_knows_all_substrings():
    text = "abcbcabccab"
    steps = langid.suffix_automaton(text)

    def known(s):
        at = 0
        for c in s:
            if c not in steps[at]:
                return False
            at = steps[at][c]
        return True

    subs = {text[i:j] for i in range(len(text)) for j in range(i, len(text) + 1)}
    assert all(known(s) for s in subs) and not known("aa") and not known("cabca" + "b" * 3)


def test_quality(docs, rows):
    got = by_id(quality.ledger(docs), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "failed")
    for i, t in rows:
        w = WORD.findall(t)
        grams = collections.Counter(tuple(w[j : j + 3]) for j in range(len(w) - 2))
        rep = {j + d for j in range(len(w) - 2) if grams[tuple(w[j : j + 3])] > 1 for d in range(3)}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(rep))
        assert got[i][:5] == want, i
        assert bool(got[i][5] & quality.mask("v1")) == (len(w) < 50 or 100 * len(rep) > 50 * len(w))
    book = quality.ledger(docs).cache()
    cut = {r["rule"]: (r["n_failed"], r["n_only"]) for r in quality.ablation(book).collect()}
    assert cut == {name: (sum(1 for g in got.values() if g[5] & bit), sum(1 for g in got.values() if g[5] == bit)) for name, bit in quality.BIT.items()}
    assert quality.apply_policy(book, "v1").filter("kept").count() >= quality.apply_policy(book, "v2").filter("kept").count()


PAGES = [
    (1, "https://A.Example.net/en/x?a=1#t", "<p>" + "a" * 2000), (2, "http://x.example.com/de/1", "<p>" + "a" * 2000), (3, "no scheme", "short"),
    (4, None, None), (5, "ftp://org/fr/", "<p>" + "b" * 3000), (6, "https://spam-farm.example.org/en/3", "short"), (7, "http://net", "<p>" + "a" * 2000), (8, "http://example.nett/en/", ""),
]


def test_url_rules(spark):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.filter_urls(spark, pages).collect()}
    assert got[1] == ("a.example.net", "/en/x", "example.net/en/", "allow")
    assert got[2] == ("x.example.com", "/de/1", "example.com/de/", "block")
    assert got[3][:3] == ("", "", None) and got[4][:3] == ("", "", None)
    assert got[5] == ("org", "/fr/", "org/fr/", "allow")
    assert got[7][:3] == ("net", "", None)  # the url's path doesn't start with the rule's
    assert got[8][2] is None and {v[3] for v in got.values()} <= {"allow", "block"}


def test_url_trees_learn(spark):
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet")
    labelled = url_filter.seed_labels(pages).withColumn("fold", F.pmod(F.xxhash64("url"), F.lit(2)))
    model = url_filter.fit(labelled.filter("fold = 0"), rounds=4)
    scored = url_filter.judge(pages, model, rules=()).join(pages.select("page_id", "url"), "page_id").join(labelled.filter("fold = 1").select("url", "label"), "url")
    hits = scored.select((F.col("verdict") == "block").cast("int").alias("v"), "label").groupBy("v", "label").count().collect()
    table = {(r["v"], r["label"]): r["count"] for r in hits}
    assert table.get((1, 1), 0) / (table.get((1, 1), 0) + table.get((0, 1), 0)) > 0.8
    assert table.get((1, 0), 0) / (table.get((1, 0), 0) + table.get((0, 0), 1)) < 0.05


def test_warc_round_trip(spark):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string").repartition(2)
    got = {r["page_id"]: (r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.archive_round_trip(spark, pages).collect()}
    sha = lambda t: hashlib.sha1((t or "").encode()).hexdigest()
    for i, _, html in PAGES:
        copy = i in (1, 2)
        assert got[i] == (len(html or ""), sha(html), "revisit" if copy else "response", 7 if copy else None)
    assert warc.archive_round_trip(spark, pages.filter("page_id < 0")).count() == 0


def test_warc_rejects_damage():
    import zstandard

    good = warc.record(1, "http://a", b"body", hashlib.sha1(b"body").hexdigest(), None)
    assert warc.parse_record(good)["payload"] == b"body"
    for bad in (good.replace(b"body", b"bodi"), good[:-2], good.replace(b"WARC/1.1", b"WARC/9")):
        with pytest.raises(ValueError):
            warc.parse_record(bad)
    pack = zstandard.ZstdCompressor(write_checksum=True)
    frames = [pack.compress(b"x" * n) for n in (0, 10, 300_000)] + [pack.compress(bytes(random.Random(1).randbytes(200_000)))]
    data = warc.dictionary_frame(b"dict") + b"".join(frames)
    assert [b - a for a, b, skip in warc.frames(data) if not skip] == [len(f) for f in frames]
    with pytest.raises(ValueError):
        list(warc.frames(data[:-5]))


@pytest.mark.parametrize("call", [exact_dedup.exact_groups, near_dedup.near_groups, substring_dedup.window_dedup, suffix_dedup.suffix_dedup, quality.ledger, exact_dedup.drop_exact, near_dedup.drop_near, substring_dedup.drop_repeated_windows])
def test_empty_tables(empty, call):
    assert call(empty).count() == 0


def test_empty_tables_of_others(spark, empty):
    assert packing.pack_documents(empty, tokenizer_path("word_bpe_49k.json")).count() == 0
    assert bpe.round_trip(empty, tokenizer_path("byte_bpe_50k.json")).count() == 0
    assert url_filter.filter_urls(spark, spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pipeline_stages(spark, sf, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    start = {r["doc_id"]: r["text"] for r in docs.collect()}
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
    kept = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert set(kept) <= set(start) and len(kept) > 0.8 * len(start)
    pieces = pipeline.STAGES[-1][1](spark, docs, sf).collect()
    assert {p["doc_id"] for p in pieces} == set(kept)
    whole = pipeline.run(spark, sf)
    assert sum(p["length"] for p in whole.collect()) == sum(p["length"] for p in pieces)
