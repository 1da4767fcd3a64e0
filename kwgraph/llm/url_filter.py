"""URL filter: host and path rules first, gradient-boosted trees on lexical features for the rest.

Everything runs as DataFrame expressions. Training builds gradient histograms with one small aggregation
per tree level over a bounded labelled sample; the fitted trees become nested CASE expressions, so scoring is one
code-generated projection without any shuffle.

Null, empty and ``://``-less urls have empty host and path, match no rule and are judged by the trees on
their (zero) features. Repeated rows are judged alike, one output row each. Extra columns are ignored.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kwgraph.storage import materialize

#: The rules of the contract (verdict, host suffix, path prefix).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Seed words that label a URL as unwanted when one is a whole part of its host's names.
SEED_WORDS = ("ads", "adult", "bets", "casino", "pills", "porn", "spam", "track", "xxx")
FEATURES = ("url_len", "host_len", "path_len", "depth", "digit_ratio", "host_entropy", "params", "hyphens", "labels", "longest_label", "suffix_rate")


def with_parts(pages: DataFrame) -> DataFrame:
    """Adds host and path as the contract cuts them."""
    rest = F.when(F.col("url").contains("://"), F.expr("substring(url, locate('://', url) + 3)")).otherwise("")
    out = pages.withColumn("_rest", F.coalesce(rest, F.lit("")))
    host = F.regexp_extract("_rest", r"^[^/?#]*", 0)
    out = out.withColumn("_host", host)
    path = F.regexp_extract(F.expr("substring(_rest, length(_host) + 1)"), r"^[^?#]*", 0)
    lowered = F.translate("_host", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return out.withColumn("path", path).withColumn("host", lowered).drop("_rest", "_host")


def rule_columns(rules=RULES) -> tuple[Column, Column]:
    """The longest rule (host and path together) that fits, and its verdict; nulls where none fits."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, host, path in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        name = F.when(fits, F.lit(host + path)).otherwise(name)
        verdict = F.when(fits, F.lit(kind)).otherwise(verdict)
    return name, verdict


def _entropy(col: Column) -> Column:
    chars = F.filter(F.split(col, ""), lambda c: c != "")
    n = F.greatest(F.size(chars), F.lit(1))
    share = lambda c: F.size(F.filter(chars, lambda d: d == c)) / n
    return F.aggregate(F.array_distinct(chars), F.lit(0.0), lambda acc, c: acc - share(c) * F.log2(share(c)))


def with_features(parts: DataFrame, suffix_rates: dict[str, float]) -> DataFrame:
    """Lexical features of (url, host, path); ``suffix_rates`` is the smoothed share of unwanted URLs per suffix."""
    url = F.coalesce(F.col("url"), F.lit(""))
    query = F.regexp_extract(url, r"\?([^#]*)", 1)
    labels = F.split("host", r"\.")
    # At most as many suffixes as labelled rows: a small table, sent to all.
    entries = F.from_json(F.lit(json.dumps({k: v for k, v in suffix_rates.items() if k})), "map<string,double>")
    rates = parts.sparkSession.range(1).select(F.explode(entries).alias("_suffix", "_rate"))
    parts = parts.withColumn("_suffix", F.element_at(labels, -1)).join(F.broadcast(rates), "_suffix", "left")
    rate = F.coalesce("_rate", F.lit(suffix_rates.get("", 0.5)))
    length = lambda c: F.length(c).cast("double")
    return parts.withColumns({
        "url_len": length(url),
        "host_len": length(F.col("host")),
        "path_len": length(F.col("path")),
        "depth": length(F.regexp_replace("path", "[^/]", "")),
        "digit_ratio": length(F.regexp_replace(url, "[^0-9]", "")) / F.greatest(F.length(url), F.lit(1)),
        "host_entropy": _entropy(F.col("host")),
        "params": F.when(query == "", F.lit(0.0)).otherwise(length(F.regexp_replace(query, "[^&]", "")) + 1),
        "hyphens": length(F.regexp_replace("host", "[^-]", "")),
        "labels": F.size(labels).cast("double"),
        "longest_label": F.aggregate(labels, F.lit(0), lambda a, x: F.greatest(a, F.length(x))).cast("double"),
        "suffix_rate": rate,
    }).drop("_suffix", "_rate")


@dataclass
class Trees:
    """Base margin, suffix statistics, and trees as (feature, threshold, left, right) or leaf numbers."""

    base: float = 0.0
    suffix_rates: dict[str, float] = field(default_factory=dict)
    trees: list = field(default_factory=list)

    def margin(self) -> Column:
        def grow(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            name, cut, left, right = node
            return F.when(F.col(name) <= F.lit(cut), grow(left)).otherwise(grow(right))

        return reduce(lambda a, b: a + b, [grow(t) for t in self.trees], F.lit(float(self.base)))


def seed_labels(pages: DataFrame, words=SEED_WORDS) -> DataFrame:
    """Labelled URLs from a seed word list: label 1 where a part of the host's names is a seed word."""
    parts = with_parts(pages.select("url")).filter("host != ''")
    hit = F.arrays_overlap(F.split("host", r"[.\-]"), F.array(*[F.lit(w) for w in words]))
    return parts.select("url", hit.cast("int").alias("label"))


def fit(labelled: DataFrame, max_rows: int = 20_000, rounds: int = 8, depth: int = 2, bins: int = 16, rate: float = 0.5, smooth: float = 20.0) -> Trees:
    """Trees from ``labelled(url, label)``. Documented bound: at most ``max_rows`` labelled rows, half from
    each class, chosen by URL hash. A sampled row stands for (labelled rows of its class / sampled rows of its class), so prior,
    suffix rates and leaves are those of all labelled rows. The driver sees histograms of features x bins x nodes only."""
    known = labelled.filter("label is not null and url is not null")
    half = [known.filter(f"label = {k}").orderBy(F.xxhash64("url"), "url").limit(max_rows // 2) for k in (0, 1)]
    sample = materialize(with_parts(half[0].unionByName(half[1])).coalesce(4), "labelled")
    model = Trees()
    everything = {r["label"]: r["count"] for r in known.groupBy("label").count().collect()}
    taken = {r["label"]: r["count"] for r in sample.groupBy("label").count().collect()}
    stands_for = [everything.get(k, 0) / taken[k] if taken.get(k) else 0.0 for k in (0, 1)]
    suffixes = sample.groupBy(F.element_at(F.split("host", r"\."), -1).alias("s")).agg(F.count_if(F.col("label") == 0).alias("n0"), F.count_if(F.col("label") == 1).alias("n1")).collect()
    n, p = everything.get(0, 0) + everything.get(1, 0), everything.get(1, 0)
    if not n or p in (0, n):
        model.base = -2.0 if not p else 2.0
        model.suffix_rates = {"": 0.5}
        return model
    prior = p / n
    each = sorted((r["s"], r["n0"] * stands_for[0], r["n1"] * stands_for[1]) for r in suffixes if r["s"])
    model.suffix_rates = {"": prior} | {s: round((n1 + smooth * prior) / (n0 + n1 + smooth), 6) for s, n0, n1 in each}
    model.base = math.log(prior / (1 - prior))
    data = materialize(with_features(sample, model.suffix_rates).select("label", *FEATURES), "features")
    quantiles = data.select(*[F.percentile_approx(f, [i / bins for i in range(1, bins)], 1000).alias(f) for f in FEATURES]).first()
    cuts = {f: sorted(set(quantiles[f])) for f in FEATURES}
    binned = F.array(*[
        F.struct(F.lit(i).alias("f"), reduce(lambda a, b: a + b, [(F.col(f) > c).cast("int") for c in cuts[f]]).alias("b"))
        for i, f in enumerate(FEATURES)
    ])
    for _ in range(rounds):
        prob = 1 / (1 + F.exp(-model.margin()))
        weight = F.when(F.col("label") == 1, F.lit(stands_for[1])).otherwise(F.lit(stands_for[0]))
        grads = data.select("*", (weight * (F.col("label") - prob)).alias("g"), (weight * prob * (1 - prob)).alias("h"))
        model.trees.append(_tree(grads, binned, cuts, depth, rate))
    return model


def _tree(grads: DataFrame, binned: Column, cuts: dict, depth: int, rate: float):
    """One regression tree, level by level: a histogram aggregation per level, splits chosen on the driver."""
    splits: dict[int, tuple[str, float]] = {}
    leaves: dict[int, float] = {}
    frontier = [1]
    for level in range(depth + 1):
        node = F.lit(1)
        for key in sorted(splits):
            name, cut = splits[key]
            node = F.when(node == key, F.when(F.col(name) <= F.lit(cut), 2 * key).otherwise(2 * key + 1)).otherwise(node)
        rows = grads.select(node.alias("node"), "g", "h", F.explode(binned).alias("x")).filter(F.col("node").isin(frontier))
        hist: dict = {}
        for r in rows.groupBy("node", "x.f", "x.b").agg(F.sum("g").alias("g"), F.sum("h").alias("h")).collect():
            hist.setdefault(r["node"], {}).setdefault(r["f"], {})[r["b"]] = (r["g"], r["h"])
        following = []
        for key in frontier:
            cells = hist.get(key, {})
            total_g = sum(g for g, _ in cells.get(0, {}).values())
            total_h = sum(h for _, h in cells.get(0, {}).values())
            leaves[key] = round(rate * total_g / (total_h + 1.0), 9)
            best = None
            for f, by_bin in sorted(cells.items()) if level < depth else ():
                g = h = 0.0
                for b, cut in enumerate(cuts[FEATURES[f]]):
                    g, h = g + by_bin.get(b, (0, 0))[0], h + by_bin.get(b, (0, 0))[1]
                    if min(h, total_h - h) < 0.5:
                        continue
                    gain = g * g / (h + 1) + (total_g - g) ** 2 / (total_h - h + 1) - total_g**2 / (total_h + 1)
                    if best is None or round(gain, 6) > best[0]:
                        best = (round(gain, 6), FEATURES[f], float(cut))
            if best and best[0] > 1e-3:
                splits[key] = best[1:]
                following += [2 * key, 2 * key + 1]
        frontier = following
        if not frontier:
            break
    build = lambda k: (*splits[k], build(2 * k), build(2 * k + 1)) if k in splits else leaves[k]
    return build(1)


def judge(pages: DataFrame, model: Trees, rules=RULES, threshold: float = 0.5) -> DataFrame:
    """page_id, host, path, rule, verdict, score: the rule's verdict where one fits, else the trees'."""
    scored = with_features(with_parts(pages.select("page_id", "url")), model.suffix_rates)
    score = 1 / (1 + F.exp(-model.margin()))
    name, verdict = rule_columns(rules)
    out = scored.select("page_id", "host", "path", name.alias("rule"), verdict.alias("_by_rule"), F.round(score, 6).alias("score"))
    other = F.when(F.col("score") > threshold, "block").otherwise("allow")
    return out.withColumn("verdict", F.coalesce("_by_rule", other)).select("page_id", "host", "path", "rule", "verdict", "score")


def filter_urls(spark: SparkSession, pages: DataFrame) -> DataFrame:
    """Fits on seed-labelled URLs of ``pages`` and judges every row."""
    return judge(pages, fit(seed_labels(pages)))
