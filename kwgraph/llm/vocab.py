"""Fast exact use of a tokenizers file whose pre-tokenizer never joins what ASCII white space separates."""

from __future__ import annotations

import os
from collections.abc import Callable
from itertools import chain

import numpy as np

from kwgraph.llm.common import worker_cache


class WordCache:
    """word -> bytes in two generations: when the young one is full it becomes the old one, and words still in use
    move back. Bounded memory; results never depend on what is kept."""

    def __init__(self, learn: Callable[[list[bytes]], list[bytes]], size: int = 500_000):
        self.young: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        self.learn, self.size = learn, size

    def values(self, words: list[bytes]) -> list[bytes]:
        found = list(map(self.young.get, words))
        if None not in found:
            return found
        at = [i for i, v in enumerate(found) if v is None]
        need = dict.fromkeys([words[i] for i in at])
        fresh = []
        for w in need:
            if (v := self.old.get(w)) is None:
                fresh.append(w)
            else:
                need[w] = v
        for i in range(0, len(fresh), 2_000):
            need.update(zip(fresh[i : i + 2_000], self.learn(fresh[i : i + 2_000]), strict=True))
        for i in at:
            found[i] = need[words[i]]
        if len(self.young) > self.size:
            self.old, self.young = self.young, {}
        self.young.update(need)
        return found


def word_encoder(path: str) -> Callable[[list[bytes]], list[bytes]]:
    """Texts -> their ids as little-endian unsigned 32-bit integers, equal to ``encode(text, add_special_tokens=False)`` of
    a tokenizer that drops white space. Words repeat, so each distinct word is encoded once; new words of several texts
    are encoded in one call."""
    held = worker_cache("packing")
    if path in held:
        return held[path]
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.no_padding()
    tokenizer.no_truncation()
    ids_of = lambda text: np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4")
    symbols = (chr(c) for block in ((0x2190, 0x2800), (0x1F300, 0x1F700), (0x4E00, 0x5000)) for c in range(*block))
    mark = next(m for m in symbols if len(ids_of(m)) == 1)  # parts the words of one call
    mark_id = ids_of(mark)[0]

    vocabulary = tokenizer.get_vocab()
    ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
    ends_word[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
    tails: dict[bytes, bytes] = {}

    def cut(ids: np.ndarray, ends: np.ndarray, gap: int) -> list[bytes]:
        """Ids of single words from those of joined ones; ``gap`` ids lie between two words."""
        whole, out, start = ids.tobytes(), [], 0
        for end in (ends * 4).tolist():
            out.append(whole[start:end])
            start = end + 4 * gap
        return out

    def encode_marked(texts: list[str]) -> list[bytes]:
        plain = [t for t in texts if mark not in t]
        ids = ids_of(f" {mark} ".join(plain))
        found = iter(cut(ids, np.append(np.flatnonzero(ids == mark_id), len(ids)), 1))
        return [ids_of(t).tobytes() if mark in t else next(found) for t in texts]

    def encode_letters(texts: list[str]) -> list[bytes]:
        """Words of letters are one piece each, so the tokens that end a piece part them; where normalising makes more
        pieces of a word, a mark between the words tells."""
        ids = ids_of(" ".join(texts))
        ends = np.flatnonzero(ends_word[ids]) + 1
        return cut(ids, ends, 0) if len(ends) == len(texts) else encode_marked(texts)

    def learn(words: list[bytes]) -> list[bytes]:
        """Letters followed by punctuation are two pieces to the tokenizer, so the letters are looked up alone."""
        out: list[bytes] = [b""] * len(words)
        letters, others, stems = [], [], []
        for i, w in enumerate(words):
            if w.decode("utf-8", "replace").lower().isalpha():
                letters.append(i)
            elif w.rstrip(b".,;:!?|").decode("utf-8", "replace").lower().isalpha():
                stems.append(i)
            else:
                others.append(i)
        for group, how in ((letters, encode_letters), (others, encode_marked)):
            if group:
                for i, ids in zip(group, how([words[i].decode("utf-8", "replace") for i in group]), strict=True):
                    out[i] = ids
        cores = [words[i].rstrip(b".,;:!?|") for i in stems]
        for i, core, ids in zip(stems, cores, cache.values(cores), strict=True):
            tail = words[i][len(core) :]
            if (end := tails.get(tail)) is None:
                end = ids_of(tail.decode()).tobytes()
                if len(tails) < 10_000:
                    tails[tail] = end
            out[i] = ids + end
        return out

    cache = WordCache(learn)

    def encode(texts: list[bytes]) -> list[bytes]:
        # Lower-casing ASCII first changes no id, but could make a special token of other text.
        words = [(t if b"<|" in t else t.lower()).split() for t in texts]
        ids = cache.values(list(chain.from_iterable(words)))
        out, at = [], 0
        for w in words:
            out.append(b"".join(ids[at : at + len(w)]))
            at += len(w)
        return out

    held[path] = encode
    return encode
