"""Language identification by cross-parsing entropy.

For each language a suffix automaton is built over a bounded sample of labelled text. A text is cut greedily into
the longest phrases that the automaton knows; text in the automaton's language needs few phrases. Phrase
counts are normalised to bits per letter (each phrase costs the logarithm of the sample's length) and the lowest wins.

The automata are dense transition tables, stacked, and all segments of a batch walk them in lock-step with numpy: a
step costs a few vector operations however many texts there are. Texts are parsed whole, in segments of
``SEGMENT`` characters so that one very long text does not hold up a batch; a segment's end also ends a phrase.

Only letters count: every run of other characters is one word break, in samples and texts alike, so that markup,
digits and noise say nothing about the language.

Null text, or text without any letter, gives ``und`` with score 0. Ties go to the first language in
alphabetical order. Repeated rows are judged alike; extra columns are ignored. With no labelled text at all every
row is ``und``.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kwgraph.llm.common import tidy, worker_cache

SEGMENT = 2048
SCHEMA = "doc_id long, lang_pred string, score double, bits double"


def suffix_automaton(text: str) -> list[dict[str, int]]:
    """Transitions of the minimal automaton of all substrings of ``text`` (online construction)."""
    step: list[dict[str, int]] = [{}]
    link, length = [-1], [0]
    last = 0
    for c in text:
        new = len(step)
        step.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = new
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                twin = len(step)
                step.append(dict(step[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = twin
                    p = link[p]
                link[q] = link[new] = twin
        last = new
    return step


_LETTER: list[np.ndarray] = []


def letters_only(text: str) -> np.ndarray:
    """Code points of the lower-cased text; a run of anything but letters becomes one space."""
    if not _LETTER:
        _LETTER.append(np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000))
    points = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
    letter = _LETTER[0][points]
    keep = letter.copy()
    keep[1:] |= letter[:-1]  # of a run of others the first stays
    return np.where(letter, points, 32)[keep]


class Parser:
    """The stacked tables of all languages. A missing step holds the bit complement of the state in which the next
    phrase goes on, so one table look-up tells both whether a phrase ends and where to continue."""

    def __init__(self, samples: dict[str, str]):
        samples = {k: "".join(map(chr, letters_only(v).tolist())) for k, v in samples.items()}
        self.langs = sorted(samples)
        letters = sorted(set("".join(samples.values())))
        self.code = np.zeros(0x110000, np.int16)
        self.code[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.width = len(letters) + 1
        tables, self.roots, self.weight = [], [], []
        index = {c: i + 1 for i, c in enumerate(letters)}
        base = 0
        for lang in self.langs:
            steps = suffix_automaton(samples[lang])
            start = np.full(self.width, base, np.int32)  # a character unseen in this language: a phrase by itself
            for c, s in steps[0].items():
                start[index[c]] = base + s
            table = np.tile(~start, (len(steps), 1))
            for i, moves in enumerate(steps):
                for c, s in moves.items():
                    table[i, index[c]] = base + s
            tables.append(table)
            self.roots.append(base)
            self.weight.append(math.log2(max(2, len(samples[lang]))))
            base += len(steps)
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)

    def phrases(self, segments: list[np.ndarray]) -> np.ndarray:
        """Phrase counts (segments x languages) of character-code arrays sorted by descending length."""
        n, k = len(segments), len(self.langs)
        longest = len(segments[0])
        grid = np.zeros((longest, n), np.int32)
        for i, s in enumerate(segments):
            grid[: len(s), i] = s
        alive = n - np.searchsorted(np.array([len(s) for s in segments])[::-1], np.arange(longest), "right")
        state = np.repeat(np.array(self.roots, np.int32)[:, None], n, 1)
        count = np.zeros((k, n), np.int32)
        for t in range(longest):
            m = alive[t]
            at = state[:, :m] * self.width + grid[t, :m]
            nxt = self.table.take(at)
            ended = nxt >> 31
            count[:, :m] -= ended
            np.bitwise_xor(nxt, ended, out=nxt)
            state[:, :m] = nxt
        return count.T + 1  # the last phrase

    @staticmethod
    def has_letters(text: str | None) -> bool:
        return bool(text) and any(map(str.isalpha, text))

    def judge(self, texts: list[str | None]) -> list[tuple[str, float, float | None]]:
        out: list = [("und", 0.0, None)] * len(texts)
        jobs, owner, sizes = [], [], {}
        for i, text in enumerate(texts):
            if not self.langs or not self.has_letters(text):
                continue
            codes = self.code[letters_only(text)]
            sizes[i] = len(codes)
            for a in range(0, len(codes), SEGMENT):
                jobs.append(codes[a : a + SEGMENT])
                owner.append(i)
        if not jobs:
            return out
        order = sorted(range(len(jobs)), key=lambda j: -len(jobs[j]))
        counts = self.phrases([jobs[j] for j in order])
        total = np.zeros((len(texts), len(self.langs)))
        np.add.at(total, [owner[j] for j in order], counts)
        bits = total * np.array(self.weight)
        for i, size in sizes.items():
            row = bits[i] / size
            best = int(row.argmin())
            rest = float(np.delete(row, best).min()) if len(row) > 1 else float(row[best])
            out[i] = (self.langs[best], rest / (rest + float(row[best])), float(row[best]))
        return out


def _judger(samples: dict[str, str], chunk_chars: int = 2_000_000):
    key = hash(tuple(sorted(samples.items())))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = worker_cache("langid")
        if key not in held:
            held.clear()
            held[key] = Parser(samples)
        parser = held[key]
        for batch in batches:
            texts = batch.column("text").to_pylist()
            found, part, size = [], [], 0
            for text in texts:
                part.append(text)
                size += len(text or "")
                if size >= chunk_chars:
                    found += parser.judge(part)
                    part, size = [], 0
            found += parser.judge(part)
            lang, score, bits = zip(*found, strict=True) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(bits, pa.float64())], ["doc_id", "lang_pred", "score", "bits"])

    return run


def sample_texts(docs: DataFrame, learn: Column, docs_per_language: int = 48, chars_per_doc: int = 512, languages: int = 200) -> dict[str, str]:
    """Labelled text per language. Documented bound: from each language the ``docs_per_language`` rows of the
    lowest id hash, ``chars_per_doc`` characters from the middle of each, for at most ``languages`` languages
    (those with most rows)."""
    known = docs.filter(learn & F.col("lang").isNotNull() & (F.length(F.trim("text")) > 0)).select("lang", "doc_id", "text")
    slim = known.select("lang", "doc_id", F.expr(f"substring(text, greatest(1, int(length(text) / 2) - {chars_per_doc // 2}), {chars_per_doc})").alias("part"))
    first = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    top = slim.withColumn("nth", F.row_number().over(first)).filter(F.col("nth") <= docs_per_language)
    common = known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(languages).select("lang")
    rows = top.join(F.broadcast(common), "lang").collect()
    out: dict[str, list[str]] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["nth"])):
        out.setdefault(r["lang"], []).append(r["part"].lower())
    return {k: "\n".join(v) for k, v in out.items()}


def learns(doc_id: Column | None = None) -> Column:
    """Rows that may be learnt from: crc32 of the id as text, modulo 3, is not 1."""
    key = F.col("doc_id") if doc_id is None else doc_id
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 3 != 1, F.lit(True))


def identify(docs: DataFrame, samples: dict[str, str]) -> DataFrame:
    """doc_id, lang_pred, score (0 to 1: the runner-up's share of the two best costs), bits per character."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return slim.mapInArrow(tidy("langid", _judger(samples)), SCHEMA)


def keep_identified(docs: DataFrame) -> DataFrame:
    """Pipeline stage: documents in no known language (``und``) go; all others stay with their columns. Where no labelled text
    can be learnt from, only documents without letters go."""
    samples = sample_texts(docs, learns())
    names = docs.columns
    judge = _judger(samples)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not samples:
                yield batch.filter(pa.array([Parser.has_letters(t) for t in batch.column("text").to_pylist()], pa.bool_())).select(names)
                continue
            found = next(judge(iter([batch])))
            keep = pa.compute.not_equal(found.column("lang_pred"), "und")
            yield batch.filter(keep).select(names)

    import pyarrow.compute  # noqa: F401

    return docs.mapInArrow(tidy("langid", run), docs.schema)
