"""URL filters: allow and block rules, and gradient-boosted trees on lexical features for the URLs no rule fits.

The trees learn from the URLs that the rules label, a bounded sample of them, and are scored as one SQL expression.
"""

from __future__ import annotations

import string
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The fit reads at most SAMPLE labelled URLs, those of smallest hash; the SUFFIXES most frequent host suffixes of the sample get a rate of their own.
SAMPLE, SUFFIXES = 20_000, 256
TREES, DEPTH, RATE, BINS, LAMBDA, LEAST = 30, 3, 0.3, 24, 1.0, 8


@dataclass(frozen=True)
class Rule:
    """verdict is 'allow' or 'block'. Fits a host and all its subdomains where the path starts with path."""

    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


RULES = [Rule("block", "com", "/en/"), Rule("allow", "example.com", "/en/7"), Rule("allow", "net", "/de/"), Rule("block", "example.net", "/de/8"), Rule("block", "org", "/es/")]
FEATURES = ["length", "host_length", "host_labels", "depth", "path_length", "digit_ratio", "entropy", "parameters", "marks", "suffix_rate"]


def parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or where there is no '://'."""
    url = F.coalesce(url, F.lit(""))
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.translate(host, string.ascii_uppercase, string.ascii_lowercase), path


def matched(host: Column, path: Column, rules: list[Rule]) -> tuple[Column, Column]:
    """Text and verdict of the longest rule that fits (of equally long ones the first in order of text), null where none does."""
    text, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r.text), [-ord(c) for c in r.text])):
        fits = ((host == rule.host) | F.endswith(host, F.lit("." + rule.host))) & F.startswith(path, F.lit(rule.path))
        text = F.when(fits, F.lit(rule.text)).otherwise(text)
        verdict = F.when(fits, F.lit(rule.verdict)).otherwise(verdict)
    return text, verdict


def lexical(url: Column, host: Column, path: Column) -> dict[str, Column]:
    """The features but the suffix rate, as doubles."""
    url = F.coalesce(url, F.lit(""))
    n = F.length(url)
    count = lambda text, pattern: F.length(text) - F.length(F.regexp_replace(text, pattern, ""))
    each = F.transform(F.array_distinct(F.split(url, "")), lambda c: (F.length(url) - F.length(F.replace(url, c, F.lit("")))).cast("double"))
    spread = F.aggregate(F.filter(each, lambda k: k > 0), F.lit(0.0), lambda total, k: total + k * F.log2(k))
    query = F.regexp_extract(url, r"\?([^#]*)", 1)
    out = {
        "length": n,
        "host_length": F.length(host),
        "host_labels": F.size(F.split(host, r"\.")),
        "depth": F.size(F.filter(F.split(path, "/"), lambda x: x != "")),
        "path_length": F.length(path),
        "digit_ratio": F.when(n > 0, count(url, "[0-9]") / n).otherwise(0.0),
        "entropy": F.when(n > 0, F.log2(n.cast("double")) - spread / n).otherwise(0.0),
        "parameters": F.when(query == "", 0).otherwise(count(query, "&") + 1),
        "marks": count(url, "[-_.~%]"),
    }
    return {k: F.round(v.cast("double"), 9) for k, v in out.items()}


@dataclass
class Trees:
    """Boosted trees: a node is (feature, threshold, left, right) or a number; suffix_rate: share of block by host suffix."""

    base: float = 0.0
    trees: list = field(default_factory=list)
    suffix_rate: dict[str, float] = field(default_factory=dict)
    prior: float = 0.5


def boost(x: np.ndarray, y: np.ndarray) -> tuple[float, list]:
    """Second-order boosting of the logistic loss with histogram splits."""
    share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
    base, trees = float(np.log(share / (1 - share))), []
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS + 1)[1:-1], method="lower")) for f in range(x.shape[1])]
    bins = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], 1)  # bin k: value <= cut k
    margin = np.full(len(y), base)

    def grow(rows: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int):
        total_g, total_h = g[rows].sum(), h[rows].sum()
        best = (1e-6, None)
        if depth and len(rows) >= 2 * LEAST:
            for f, c in enumerate(cuts):
                many = len(c) + 1
                left_g = np.cumsum(np.bincount(bins[rows, f], g[rows], many))[:-1]
                left_h = np.cumsum(np.bincount(bins[rows, f], h[rows], many))[:-1]
                left_n = np.cumsum(np.bincount(bins[rows, f], minlength=many))[:-1]
                gain = left_g**2 / (left_h + LAMBDA) + (total_g - left_g) ** 2 / (total_h - left_h + LAMBDA) - total_g**2 / (total_h + LAMBDA)
                gain[(left_n < LEAST) | (len(rows) - left_n < LEAST)] = -1
                if len(gain) and gain.max() > best[0]:
                    best = (gain.max(), (f, int(gain.argmax())))
        if best[1] is None:
            value = RATE * total_g / (total_h + LAMBDA)
            margin[rows] += value
            return float(value)
        f, k = best[1]
        low = bins[rows, f] <= k
        return (f, float(cuts[f][k]), grow(rows[low], g, h, depth - 1), grow(rows[~low], g, h, depth - 1))

    for _ in range(TREES):
        p = 1 / (1 + np.exp(-margin))
        trees.append(grow(np.arange(len(y)), y - p, p * (1 - p), DEPTH))
    return base, trees


def suffix(host: Column) -> Column:
    return F.element_at(F.split(host, r"\."), -1)


def fit(pages: DataFrame) -> Trees:
    """pages(page_id, url, host, path, label 'allow'/'block'): label from rules or people. With one class the score is constant; with none, allow."""
    features = lexical(F.col("url"), F.col("host"), F.col("path"))
    labelled = pages.where(F.col("label").isNotNull()).withColumn("_order", F.xxhash64("page_id", "url"))
    many = labelled.count()
    # The hash is bounded by the number of URLs first, so that tasks send the driver little more than the sample.
    some = labelled.where(F.col("_order") <= min(2**63 - 1, int(1.2 * SAMPLE / max(1, many) * 2**64) - 2**63))
    rows = some.select("label", suffix(F.col("host")).alias("suffix"), "_order", *[c.alias(k) for k, c in features.items()]).orderBy("_order", "label").limit(SAMPLE).collect()
    y = np.array([float(r["label"] == "block") for r in rows])
    if not len(y) or y.min() == y.max():
        return Trees(base=-1.0 if not len(y) or y[0] == 0 else 1.0)
    prior = float(y.mean())
    tally: dict[str, list[float]] = {}
    for r, label in zip(rows, y):
        tally.setdefault(r["suffix"], []).append(label)
    frequent = sorted(tally, key=lambda s: (-len(tally[s]), s))[:SUFFIXES]
    rate = {s: round((sum(tally[s]) + 10 * prior) / (len(tally[s]) + 10), 9) for s in frequent}
    x = np.array([[*[r[k] for k in features], rate.get(r["suffix"], prior)] for r in rows])
    return Trees(*boost(x, y), rate, prior)


def margin(model: Trees) -> Column:
    """The sum of all trees over the columns _f_*; over 0: block."""
    names = {k: F.col(f"_f_{k}") for k in FEATURES}

    def walk(node) -> Column:
        if isinstance(node, float):
            return F.lit(node)
        f, cut, left, right = node
        return F.when(names[FEATURES[f]] <= cut, walk(left)).otherwise(walk(right))

    total = F.lit(model.base)
    for tree in model.trees:
        total = total + walk(tree)
    return total


def judge(pages: DataFrame, rules: list[Rule] = RULES, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """One row per row of pages: page_id, host, path, rule, verdict, score (share of block by the trees, also where a rule decides).

    A null or odd URL has empty parts and is judged by the trees; ids may be null or repeat, each row is judged by its own URL.
    Of rules that fit and are equally long the first in order of text decides. Columns of pages beside the two named are not
    read. An empty table gives an empty result.
    """
    host, path = parts(F.col("url"))
    split = pages.select(F.col(f"`{id_col}`").alias("page_id"), F.col(f"`{url_col}`").alias("url")).withColumn("host", host).withColumn("path", path)
    text, verdict = matched(F.col("host"), F.col("path"), rules)
    ruled = split.withColumn("rule", text).withColumn("label", verdict)
    model = fit(ruled)
    features = lexical(F.col("url"), F.col("host"), F.col("path"))
    known = F.create_map(*[F.lit(x) for pair in model.suffix_rate.items() for x in pair]) if model.suffix_rate else F.lit(None).cast("map<string,double>")
    rates = F.coalesce(F.try_element_at(known, suffix(F.col("host"))), F.lit(model.prior))
    ready = ruled.select("*", *[c.alias(f"_f_{k}") for k, c in features.items()], rates.alias("_f_suffix_rate"))
    scored = ready.withColumn("score", F.round(1 / (1 + F.exp(-margin(model))), 9))
    return scored.select("page_id", "host", "path", "rule", F.coalesce("label", F.when(F.col("score") > 0.5, "block").otherwise("allow")).alias("verdict"), "score")
