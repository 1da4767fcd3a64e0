"""run() against a plain version of all five stages on a small table with planted copies, near copies and shared passages."""

import collections
import random
import re
import zlib

import pytest

from kwgraph.llm.queries import tokenizer_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SPACES = re.compile(r"[\x20\x09-\x0D]+")


def rows():
    r = random.Random(3)
    vocab = ["".join(r.choice("abcdefgh") for _ in range(r.randint(2, 8))) for _ in range(1500)]
    text = lambda n: " ".join(r.choice(vocab) for _ in range(n))
    base = [text(r.randint(60, 200)) for _ in range(12)]
    passage = text(60)
    out = [*base, base[0], base[1].replace(" ", "\n", 4), base[2] + " tail", "new head " + base[3], "12 34 ...", None, ""]
    out += [f"{text(30)} {passage} {text(30)}" for _ in range(4)] + [passage, text(2500)]
    r.shuffle(out)
    return [(i, t) for i, t in enumerate(out)]


def plain(docs):
    docs = {i: t for i, t in docs if t and any(c.isalpha() for c in t)}
    seen = {}
    for i in sorted(docs):
        seen.setdefault(SPACES.sub(" ", docs[i]), i)
    docs = {i: docs[i] for i in seen.values()}
    words = {i: WORD.findall(t) for i, t in docs.items()}
    sets = {i: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for i, w in words.items()}
    root = {i: i for i in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    words = {i: words[i] for i in sorted(docs) if find(i) == i}
    least = {}
    for i, w in words.items():
        for j in range(len(w) - 39):
            least.setdefault(tuple(w[j : j + 40]), i)
    out = {}
    for i, w in words.items():
        gone = {p for j in range(len(w) - 39) if least[tuple(w[j : j + 40])] < i for p in range(j, j + 40)}
        kept = [x for p, x in enumerate(w) if p not in gone]
        if not gone:
            out[i] = docs[i]
        elif kept:
            out[i] = " ".join(kept)
    return out


def test_run_equals_the_plain_version(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    from tokenizers import Tokenizer

    docs = rows()
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in docs], "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(str(tmp_path / "documents.parquet"))
    tok = Tokenizer.from_file(tokenizer_path("word_bpe_49k.json"))
    tok.no_truncation()
    want = {}
    for i, t in plain(docs).items():
        ids = [*tok.encode(t, add_special_tokens=False).ids, 1]
        want[i] = (len(ids), zlib.crc32(b"".join(x.to_bytes(4, "little") for x in ids)))
    pieces = collections.defaultdict(list)
    for p in pipeline.run(spark, str(tmp_path)).collect():
        pieces[p["doc_id"]].append(p)
    assert {i: sum(p["length"] for p in ps) for i, ps in pieces.items()} == {i: n for i, (n, _) in want.items()}
    assert all(ps[0]["ids_crc32"] == want[i][1] for i, ps in pieces.items() if len(ps) == 1)
    assert 10 < len(want) < len(docs) - 5
