"""Ground truth for small graphs, in plain Python: every answer by exhaustive search."""

from __future__ import annotations

from itertools import product

import pandas as pd
from pyspark.sql import DataFrame


def simple_paths(edges: list[tuple], seeds: list[tuple], bound: int) -> dict[int, list[tuple]]:
    """word -> paths as tuples of (node, lane), keyword last as (-1-k, 0). ``edges``: (src, src_lane, dst, dst_lane, w)."""
    into: dict[tuple, list[tuple]] = {}
    for s, sl, d, dl, w in edges:
        into.setdefault((d, dl), []).append(((s, sl), w))
    out: dict[int, list[tuple]] = {}
    for k, node, lane, w in seeds:
        stack = [(((node, lane), (-1 - k, 0)), w)] if w <= bound else []
        while stack:
            path, length = stack.pop()
            out.setdefault(k, []).append((path, length))
            for state, w2 in into.get(path[0], []):
                if length + w2 <= bound and state[0] not in {n for n, _ in path}:
                    stack.append(((state, *path), length + w2))
    return out


def all_answers(edges: list[tuple], seeds: list[tuple], k: int, bound: int) -> set[tuple]:
    """(root, lane, frozenset of node pairs, height) of all answers."""
    paths = simple_paths(edges, seeds, bound)
    by_root: dict[tuple, dict[int, list]] = {}
    for word, found in paths.items():
        for path, length in found:
            by_root.setdefault(path[0], {}).setdefault(word, []).append((path, length))
    out = set()
    for root, words in by_root.items():
        if len(words) < k:
            continue
        for combo in product(*[words[i] for i in range(k)]):
            nodes = {n for p, _ in combo for n, _ in p}
            pairs = {(p[i][0], p[i + 1][0]) for p, _ in combo for i in range(len(p) - 1)}
            if len(pairs) == len(nodes) - 1 and len({p[1][0] for p, _ in combo}) >= 2:
                out.add((*root, frozenset(pairs), max(length for _, length in combo)))
    return out


def is_minimal(pairs: frozenset, root: int, words: set[int]) -> bool:
    """No proper subtree holds all words: every leaf is a word and the root has two children."""
    children: dict[int, set[int]] = {}
    for a, b in pairs:
        children.setdefault(a, set()).add(b)
    nodes = {n for p in pairs for n in p}
    leaves = {n for n in nodes if n not in children}
    return leaves == words and len(children.get(root, ())) >= 2


def _canon(pairs: set, root: int) -> str:
    return "|".join(sorted({f"{min(p)}-{max(p)}" for p in pairs if min(p) >= 0})) or str(root)


def combinations(paths: DataFrame, k: int) -> DataFrame:
    """root, canon, reduced: every union of one path per word at a state that is a tree, and whether no proper subtree holds all words.

    A state's paths are combined in one task, in plain Python: a check for graphs and bounds where that is few, not a search method."""

    def one(group: pd.DataFrame) -> pd.DataFrame:
        root = int(group["head"].iloc[0])
        by: dict[int, list] = {}
        for word, path in zip(group["k"], group["path"], strict=True):
            by.setdefault(int(word), []).append([int(n) for n in path])
        out = []
        for combo in product(*[by.get(i, []) for i in range(k)]):
            pairs = {pair for p in combo for pair in zip(p, p[1:], strict=False)}
            if len(pairs) == len({n for p in combo for n in p}) - 1:
                out.append((root, _canon(pairs, root), is_minimal(frozenset(pairs), root, {-1 - i for i in range(k)})))
        return pd.DataFrame(out, columns=["root", "canon", "reduced"])

    return paths.groupBy("head", "lane").applyInPandas(one, "root long, canon string, reduced boolean")
