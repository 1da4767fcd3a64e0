"""Byte-pair encoding by backtracking, and decoding by an offset table.

Encoding follows the merge rules exactly without merging: an Aho-Corasick automaton over the vocabulary finds, for
each position of a word, the longest token that starts there. Tokens are taken greedily; a token is accepted
after another only if the pair is compatible, that is if merging their joint bytes would leave just these two. If not,
the next shorter token is tried, and when none is left the walk steps back. Each (position, token) is given up at
most once, so the work is linear in the word.

Decoding concatenates byte strings of tokens through one blob and its offsets, vectorised.

Null text counts as empty. Any text is encoded whole; repeated rows alike. Words (the pieces the pre-tokenizer
makes) repeat, so a bounded two-generation cache holds the ids of recent ones.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kwgraph.llm.common import byte_values, tidy, worker_cache
from kwgraph.llm.vocab import WordCache

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
#: Fixed value: the published pattern of byte-level pre-tokenizers.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_letters() -> dict[str, int]:
    """Letter -> byte of the byte-level alphabet: printable Latin-1 bytes stand for themselves, the others follow
    from code point 256 on in ascending order."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Backtracker:
    """Vocabulary, merge ranks and the walk over one word's bytes (as a Latin-1 string)."""

    def __init__(self, path: str):
        import ahocorasick

        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        to_byte = byte_letters()
        self.specials = {t["content"]: t["id"] for t in spec["added_tokens"]}
        plain = lambda s: "".join(chr(to_byte[c]) for c in s)
        self.token_id = {plain(s): i for s, i in spec["model"]["vocab"].items() if s not in self.specials}
        self.rank: dict[tuple[str, str], int] = {}
        self.parts: dict[str, tuple[str, str]] = {}
        for r, pair in enumerate(spec["model"]["merges"]):
            a, b = (plain(x) for x in (pair.split(" ") if isinstance(pair, str) else pair))
            self.rank.setdefault((a, b), r)
            self.parts.setdefault(a + b, (a, b))
        self.reachable = {t for t in self.token_id if len(t) == 1 or t in self.parts}
        self.automaton = ahocorasick.Automaton()
        for t in self.reachable:
            self.automaton.add_word(t, len(t))
        self.automaton.make_automaton()
        self.pair_table: dict[tuple[str, str], bool] = {}

    def compatible(self, left: str, right: str) -> bool:
        """Whether merging the joint bytes leaves exactly these two tokens: walking down their inner edges, no
        merge across the border may come before the merges that form the two sides."""
        known = self.pair_table.get((left, right))
        if known is not None:
            return known
        rank, parts = self.rank, self.parts
        a, b, limit, ok = left, right, len(rank), True
        while True:
            across = rank.get((a, b))
            if across is not None and across < limit:
                ok = False
                break
            ra = rank[parts[a]] if a in parts else -1
            rb = rank[parts[b]] if b in parts else -1
            if ra < 0 and rb < 0:
                break
            # Undo the later of the two inner merges; the border pair before it had to wait for it.
            if ra > rb or rb < 0:
                limit, a = ra, parts[a][1]
            else:
                limit, b = rb + 1, parts[b][0]
        if len(self.pair_table) > 1_000_000:
            self.pair_table.clear()
        self.pair_table[left, right] = ok
        return ok

    def encode(self, word: str) -> list[int]:
        token_id = self.token_id
        if word in self.reachable:
            return [token_id[word]]
        n = len(word)
        choices: list[list[int]] = [[] for _ in range(n)]  # lengths of the tokens at each position, ascending
        for end, length in self.automaton.iter(word):
            choices[end + 1 - length].append(length)
        open_ = [len(c) for c in choices]  # how many of them haven't been given up
        out: list[str] = []
        at = 0
        while at < n:
            here, k = choices[at], open_[at]
            while k:
                token = word[at : at + here[k - 1]]
                if (at + len(token) == n or open_[at + len(token)]) and (not out or self.compatible(out[-1], token)):
                    break
                k -= 1
            if k:
                open_[at] = k
                out.append(token)
                at += len(token)
            else:
                open_[at] = 0
                at -= len(out.pop())
                open_[at] -= 1
        return [token_id[t] for t in out]


class ByteLevelCodec:
    """Encoder and decoder of one byte-level vocabulary file; results equal the tokenizers library's."""

    def __init__(self, path: str, cache: int = 400_000):
        import regex

        self.bpe = Backtracker(path)
        self.pieces = regex.compile(PIECES)
        self.special = re.compile("|".join(map(re.escape, sorted(self.bpe.specials, key=len, reverse=True)))) if self.bpe.specials else None
        self.units = re.compile(rb"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+|[\x20\x09-\x0D]+")
        self.wide_space = re.compile("[\x1c-\x1f\x85\xa0  -     　]")
        self.unit_cache = WordCache(self._learn_units, cache)
        self.piece_cache = WordCache(self._learn_pieces, cache)
        tokens = {i: t.encode("latin-1") for t, i in self.bpe.token_id.items()} | {i: t.encode() for t, i in self.bpe.specials.items()}
        size = max(tokens) + 1
        lengths = np.array([len(tokens.get(i, b"")) for i in range(size)], np.int64)
        self.offsets = np.concatenate([[0], np.cumsum(lengths)])
        self.blob = np.frombuffer(b"".join(tokens.get(i, b"") for i in range(size)), np.uint8)

    def _learn_pieces(self, pieces: list[bytes]) -> list[bytes]:
        return [np.array(self.bpe.encode(p.decode("latin-1")), "<u4").tobytes() for p in pieces]

    def _learn_units(self, units: list[bytes]) -> list[bytes]:
        split = [[p.encode() for p in self.pieces.findall(u.decode())] for u in units]
        ids = iter(self.piece_cache.values([p for s in split for p in s]))
        return [b"".join([next(ids) for _ in s]) for s in split]

    def encode(self, text: str) -> np.ndarray:
        """Ids of the whole text. A unit is white space and the word that follows; no piece crosses from one unit
        into the next unless other kinds of white space meet ASCII ones, in which case pieces are found in the whole text."""
        out = []
        at = 0
        for m in self.special.finditer(text) if self.special else ():
            out += [self._plain(text[at : m.start()]), np.array([self.bpe.specials[m[0]]], "<u4").tobytes()]
            at = m.end()
        out.append(self._plain(text[at:] if at else text))
        return np.frombuffer(b"".join(out), "<u4")

    def _plain(self, text: str) -> bytes:
        if self.wide_space.search(text):
            return b"".join(self.piece_cache.values([p.encode() for p in self.pieces.findall(text)]))
        return b"".join(self.unit_cache.values(self.units.findall(text.encode())))

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        starts, stops = self.offsets[ids], self.offsets[ids.astype(np.int64) + 1]
        lengths = stops - starts
        total = int(lengths.sum())
        if not total:
            return b""
        before = np.cumsum(lengths) - lengths
        return self.blob[np.repeat(starts - before, lengths) + np.arange(total)].tobytes()

    def decode(self, ids: np.ndarray) -> str:
        return self.decode_bytes(ids).decode("utf-8", "replace")


def codec(path: str) -> ByteLevelCodec:
    held = worker_cache("bpe")
    if path not in held:
        held[path] = ByteLevelCodec(path)
    return held[path]


def encode_documents(docs: DataFrame, vocabulary: str) -> DataFrame:
    """doc_id and ids (array) of every text of ``docs(doc_id, text)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary)
        for batch in batches:
            ids = [c.encode(t or "").astype(np.int32) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return _slim(docs).mapInArrow(tidy("bpe", run), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, vocabulary: str) -> DataFrame:
    """doc_id and text of ``encoded(doc_id, ids)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary)
        for batch in batches:
            texts = [c.decode(np.array(x or [], np.int64)) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(tidy("bpe", run), "doc_id long, text string")


def _slim(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def round_trip(docs: DataFrame, vocabulary: str) -> DataFrame:
    """Per document: token count and digests of ids and of the decoded text, in one pass over the texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary)
        names = [str(i).encode() for i in range(len(c.offsets))]
        for batch in batches:
            n, digest, decoded = [], [], []
            for text in byte_values(batch.column("text")):
                ids = c.encode(text.decode("utf-8", "replace"))
                n.append(len(ids))
                digest.append(hashlib.sha256(b",".join([names[i] for i in ids.tolist()])).hexdigest())
                decoded.append(hashlib.sha256(c.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(digest, pa.string()), pa.array(decoded, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return _slim(docs).mapInArrow(tidy("bpe", run), SCHEMA)
