"""URL filters: an ordered rule list, and boosted trees over lexical features for the rest.

Rules name a host suffix and a path prefix; of those that fit, the longest decides. URLs that rules decide are
the labelled data: boosted regression trees (logistic loss) are trained on at most ``sample_rows`` of them, those with the smallest
hashes of key and url; a threshold from their count cuts the rest on the executors, so the driver receives little more than the sample.
The trees become one sum of conditional expressions over the features, so scoring stays in the JVM.

Suffix statistics are smoothed block rates of the last one and two host labels, counted over all labelled urls and
joined by suffix; suffixes without a labelled url get the overall rate. A fifth of the urls, by hash, is held out: the trees
are fitted and their accuracy is measured with rates that leave it out, and scores use the rates of all.

Defined cases: a null url, or one without ``://``, has empty host and path and is judged by the trees; without
labelled urls, or with one verdict alone, the trees are that constant (allow if there is none); rules of equal length
that both fit: the first listed decides; repeated rows are judged one by one; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, text_of

NUMERIC = ("url_chars", "host_chars", "path_chars", "depth", "digit_ratio", "entropy", "params", "host_labels", "hyphens", "fragment", "encoded")
#: Suffix tables up to this size are broadcast.
BROADCAST_ROWS = 50_000
FEATURES = (*NUMERIC, "suffix1_rate", "suffix2_rate")


@dataclass(frozen=True)
class UrlRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    def fits(self, host: Column, path: Column) -> Column:
        return ((host == self.host) | F.endswith(host, F.lit("." + self.host))) & F.startswith(path, F.lit(self.path))


def parse_rules(lines: Sequence[str]) -> list[UrlRule]:
    """``allow net/`` or ``block example.net/a/``."""
    rules = []
    for line in lines:
        verdict, name = line.split()
        host, slash, path = name.partition("/")
        rules.append(UrlRule(verdict, host, slash + path))
    return rules


def url_parts(url: str | Column) -> Column:
    """A struct of host (A-Z lower-cased), path, query and fragment."""
    whole = text_of(url)
    rest = F.when(F.instr(whole, "://") > 0, F.substring(whole, F.instr(whole, "://") + 3, F.char_length(whole))).otherwise("")
    pattern = r"(?s)^([^/?#]*)([^?#]*)(?:\?([^#]*))?(#.*)?$"
    group = lambda k: F.regexp_extract(rest, pattern, k)
    return F.struct(ascii_lower(group(1)).alias("host"), group(2).alias("path"), group(3).alias("query"), group(4).alias("fragment"))


def rule_of(host: Column, path: Column, rules: Sequence[UrlRule]) -> Column:
    """A struct of rule and verdict of the longest rule that fits; both null if none does."""
    name = verdict = F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: -len(r.name))[::-1]:
        name = F.when(rule.fits(host, path), F.lit(rule.name)).otherwise(name)
        verdict = F.when(rule.fits(host, path), F.lit(rule.verdict)).otherwise(verdict)
    return F.struct(name.alias("rule"), verdict.alias("verdict"))


def entropy(text: Column) -> Column:
    """Bits per character."""
    chars = F.filter(F.split(text, ""), lambda c: c != "")
    n = F.char_length(text).cast("double")

    def term(c: Column) -> Column:
        p = (n - F.char_length(F.replace(text, c, F.lit("")))) / n
        return -p * F.log2(p)

    return F.aggregate(F.transform(F.array_distinct(chars), term), F.lit(0.0), lambda a, x: a + x)


def numeric_features(url: Column, p: Column) -> dict[str, Column]:
    count = lambda text, pattern: F.regexp_count(text, F.lit(pattern)).cast("double")
    size = F.char_length(url).cast("double")
    return {
        "url_chars": size,
        "host_chars": F.char_length(p["host"]).cast("double"),
        "path_chars": F.char_length(p["path"]).cast("double"),
        "depth": count(p["path"], "/+[^/]"),
        "digit_ratio": F.coalesce(F.try_divide(count(url, "[0-9]"), size), F.lit(0.0)),
        "entropy": F.when(size > 0, entropy(url)).otherwise(0.0),
        "params": count(p["query"], "[^&]+"),
        "host_labels": count(p["host"], "[^.]+"),
        "hyphens": count(p["host"], "-"),
        "fragment": F.char_length(p["fragment"]).cast("double"),
        "encoded": count(url, "%"),
    }


def suffix(host: Column, labels: int) -> Column:
    return F.substring_index(host, ".", -labels)


class Boosted:
    """Regression trees for log-odds, over quantised thresholds."""

    def __init__(self, trees: int = 30, depth: int = 3, rate: float = 0.3, cuts: int = 32, least: int = 20, ridge: float = 1.0):
        self.n_trees, self.depth, self.rate, self.cuts, self.least, self.ridge = trees, depth, rate, cuts, least, ridge
        self.start, self.trees = 0.0, []

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        if not len(y) or y.min() == y.max():
            self.start = -5.0 if not len(y) or y.max() == 0 else 5.0
            return self
        mean = y.mean()
        self.start = float(np.log(mean / (1 - mean)))
        edges = [self._edges(x[:, j]) for j in range(x.shape[1])]
        bins = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)
        score = np.full(len(y), self.start)
        for _ in range(self.n_trees):
            p = 1 / (1 + np.exp(-score))
            tree = self._grow(bins, edges, y - p, p * (1 - p), np.arange(len(y)), self.depth)
            self.trees.append(tree)
            score += self._score(tree, x)
        return self

    def _edges(self, values: np.ndarray) -> np.ndarray:
        """Midpoints between neighbouring values, near the quantiles."""
        known = np.unique(values)
        at = np.unique(np.searchsorted(known, np.quantile(values, np.linspace(0, 1, self.cuts + 1)[:-1], method="lower")))
        at = at[at + 1 < len(known)]
        return (known[at] + known[at + 1]) / 2

    def _grow(self, bins, edges, gradient, weight, rows, depth):
        g, w = gradient[rows].sum(), weight[rows].sum()
        leaf = float(self.rate * g / (w + self.ridge))
        if depth == 0 or len(rows) < 2 * self.least:
            return leaf
        best, best_gain = None, 1e-6
        for j, e in enumerate(edges):
            if not len(e):
                continue
            size = len(e) + 1
            b = bins[rows, j]
            gs, ws, ns = (np.bincount(b, v, size).cumsum()[:-1] for v in (gradient[rows], weight[rows], None))
            gain = gs**2 / (ws + self.ridge) + (g - gs) ** 2 / (w - ws + self.ridge) - g**2 / (w + self.ridge)
            gain[(ns < self.least) | (len(rows) - ns < self.least)] = 0
            k = int(gain.argmax())
            if gain[k] > best_gain:
                best, best_gain = (j, k), gain[k]
        if best is None:
            return leaf
        j, k = best
        low = bins[rows, j] <= k
        below = self._grow(bins, edges, gradient, weight, rows[low], depth - 1)
        above = self._grow(bins, edges, gradient, weight, rows[~low], depth - 1)
        return (j, float(edges[j][k]), below, above)

    def _score(self, tree, x) -> np.ndarray:
        if isinstance(tree, float):
            return np.full(len(x), tree)
        j, cut, below, above = tree
        return np.where(x[:, j] <= cut, self._score(below, x), self._score(above, x))

    def score(self, x: np.ndarray) -> np.ndarray:
        return self.start + sum((self._score(t, x) for t in self.trees), np.zeros(len(x)))

    def column(self, names: Sequence[str], of: dict[str, Column]) -> Column:
        def walk(tree) -> Column:
            if isinstance(tree, float):
                return F.lit(tree)
            j, cut, below, above = tree
            return F.when(of[names[j]] <= cut, walk(below)).otherwise(walk(above))

        total = F.lit(self.start)
        for tree in self.trees:
            total = total + walk(tree)
        return total


@dataclass
class UrlModel:
    trees: Boosted
    rates: tuple[DataFrame, DataFrame]
    base_rate: float
    #: Of the held-out fifth: the trees' accuracy, and that of the commoner verdict alone.
    accuracy: float
    majority: float


def _rates(labelled: DataFrame, k: int) -> DataFrame:
    """Counts of labelled and blocked urls by suffix, of all and of those not held out; written once to the shared folder."""
    bad = (F.col("__r.verdict") == "block").cast("long")
    kept = (~F.col("__held")).cast("long")
    each = labelled.select(suffix(F.col("__p.host"), k).alias(f"__s{k}"), bad.alias("bad"), kept.alias("kept"))
    return cut(each.groupBy(f"__s{k}").agg(F.count("*").alias("n_all"), F.sum("bad").alias("bad_all"), F.sum("kept").alias("n_kept"), F.sum(F.col("bad") * F.col("kept")).alias("bad_kept")))


def with_rates(rows: DataFrame, rates: Sequence[DataFrame], base: float, over: str, prior: float = 10.0) -> DataFrame:
    """``rows`` with suffix1_rate and suffix2_rate; ``over`` is all or kept. Small tables are broadcast, others shuffled."""
    for k, table in enumerate(rates, 1):
        rate = (F.col(f"bad_{over}") + prior * base) / (F.col(f"n_{over}") + prior)
        known = table.filter(F.col(f"n_{over}") > 0).select(f"__s{k}", rate.alias(f"suffix{k}_rate"))
        known = F.broadcast(known) if table.count() <= BROADCAST_ROWS else known
        rows = rows.withColumn(f"__s{k}", suffix(F.col("__p.host"), k)).join(known, f"__s{k}", "left").withColumn(f"suffix{k}_rate", F.coalesce(f"suffix{k}_rate", F.lit(base)))
    return rows


def parsed(pages: DataFrame, rules: Sequence[UrlRule], key: str = "page_id", url: str = "url") -> DataFrame:
    rows = pages.select(F.col(key), text_of(url).alias("__url")).withColumn("__p", url_parts("__url"))
    return rows.withColumn("__r", rule_of(F.col("__p.host"), F.col("__p.path"), rules))


def train(pages: DataFrame, rules: Sequence[UrlRule], url: str = "url", key: str = "page_id", sample_rows: int = 20_000, **options) -> UrlModel:
    """Suffix rates over all urls that rules decide, trees on a bounded sample of them; a fifth is held out to measure accuracy."""
    labelled = parsed(pages.select(F.col(key).alias("__key"), F.col(url)), rules, "__key", url).filter(F.col("__r.verdict").isNotNull())
    labelled = labelled.withColumn("__hash", F.xxhash64("__key", "__url")).withColumn("__held", F.pmod(F.xxhash64(F.lit("held"), F.col("__url")), F.lit(5)) == 0)
    rates = tuple(_rates(labelled, k) for k in (1, 2))
    total = rates[0].agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n_all", "bad_all", "n_kept", "bad_kept"))).first()
    base, base_kept = ((total[f"bad_{over}"] + 0.5) / (total[f"n_{over}"] + 1) for over in ("all", "kept"))
    # As many rows as the sample and six deviations more lie below the threshold; rows that repeat key and url share a hash.
    share = (sample_rows + 6 * math.sqrt(sample_rows) + 10) / max(total["n_all"], 1)
    near = labelled.filter(F.col("__hash") < int((min(share, 1.0) - 0.5) * 2**64)) if share < 1 else labelled
    rows = with_rates(near.orderBy("__hash", "__url").limit(sample_rows), rates, base_kept, "kept")
    of = numeric_features(F.col("__url"), F.col("__p"))
    held = rows.select("__hash", (F.col("__r.verdict") == "block").cast("double").alias("y"), F.col("__held").alias("held"), *(of[n].alias(n) for n in NUMERIC), "suffix1_rate", "suffix2_rate").collect()
    held.sort()
    y = np.array([r["y"] for r in held], dtype=float)
    part = np.array([r["held"] for r in held], dtype=bool)
    x = np.array([[r[n] for n in FEATURES] for r in held], dtype=float).reshape(len(y), len(FEATURES))
    trees = Boosted(**options).fit(x[~part], y[~part])
    right = float(((trees.score(x[part]) > 0) == (y[part] > 0.5)).mean()) if part.any() else math.nan
    return UrlModel(trees, rates, base, right, float(max(y[part].mean(), 1 - y[part].mean())) if part.any() else math.nan)


def judge_urls(pages: DataFrame, rules: Sequence[UrlRule], model: UrlModel, key: str = "page_id", url: str = "url") -> DataFrame:
    """key, host, path, rule, verdict and the trees' score. JVM-only; map-only while the suffix tables are small."""
    rows = parsed(pages, rules, key, url)
    of = numeric_features(F.col("__url"), F.col("__p"))
    rows = rows.withColumns({f"__f_{n}": c for n, c in of.items()})
    rows = with_rates(rows, model.rates, model.base_rate, "all")
    rows = rows.withColumn("score", model.trees.column(FEATURES, {**{n: F.col(f"__f_{n}") for n in of}, "suffix1_rate": F.col("suffix1_rate"), "suffix2_rate": F.col("suffix2_rate")}))
    verdict = F.coalesce(F.col("__r.verdict"), F.when(F.col("score") > 0, "block").otherwise("allow"))
    return rows.select(key, F.col("__p.host").alias("host"), F.col("__p.path").alias("path"), F.col("__r.rule").alias("rule"), verdict.alias("verdict"), "score")
