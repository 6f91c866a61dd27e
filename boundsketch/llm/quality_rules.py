"""Quality rules: text statistics as column expressions, and decision lists learned from labels.

Learning is sequential covering: from a bounded sample of labelled rows (``sample_rows``, the rows with the
smallest hashes of their keys), rules that describe bad documents are grown one threshold condition at a
time by information gain on two thirds of the sample, pruned on the other third, and kept while their held-out
precision stays high. The list becomes one ordered conditional expression over the statistics; no row leaves the JVM.

Defined cases: a null or empty text has no words and all counts are 0; texts of any length are read whole; null
labels are ignored; without labels the list is empty and accepts all; ties between conditions go to the first
feature and the lowest threshold; repeated rows are judged one by one; an empty table gives an empty result;
other columns pass through.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, text_of

SPACE = " \t\n\x0b\f\r"
FEATURES = ("n_words", "mean_word", "symbol_ratio", "dup_line_ratio", "repeat_ratio", "distinct_ratio", "digit_ratio", "stop_ratio", "line_words")


def word_list(text: Column) -> Column:
    """Maximal runs without white space."""
    return F.filter(F.split(text, "[\\x20\\x09-\\x0D]+", -1), lambda w: w != "")


def repeated_words(words: Column) -> Column:
    """How many words lie in three-word windows that occur twice or more.

    Windows are compared by the strings themselves. Only if some repeat, they are sorted with their
    places; neighbours that agree are repeats, and each place adds the words that the one before has not covered.
    """
    n = F.size(words)
    windows = F.transform(F.sequence(F.lit(1), n - 2), lambda i: F.concat_ws(" ", F.get(words, i - 1), F.get(words, i), F.get(words, i + 1)))

    def places(found: Column) -> Column:
        def agree(ordered: Column) -> Column:
            def twice(x: Column, i: Column) -> Column:
                return (F.get(ordered, i - 1)["w"] == x["w"]) | F.coalesce(F.get(ordered, i + 1)["w"] == x["w"], F.lit(False))

            return F.sort_array(F.transform(F.filter(ordered, lambda x, i: F.coalesce(twice(x, i), F.get(ordered, i + 1)["w"] == x["w"], F.lit(False))), lambda x: x["i"]))

        return let(F.sort_array(F.transform(found, lambda w, i: F.struct(w.alias("w"), i.alias("i")))), agree)

    def covered(at: Column) -> Column:
        steps = F.transform(at, lambda p, k: F.when(k == 0, 3).otherwise(F.least(F.lit(3), p - F.get(at, k - 1))))
        return F.aggregate(steps, F.lit(0), lambda a, s: a + s)

    def count(found: Column) -> Column:
        return F.when(F.size(F.array_distinct(found)) == F.size(found), F.lit(0)).otherwise(let(places(found), covered))

    return F.when(n < 3, F.lit(0)).otherwise(let(windows, count))


def statistics(text: str | Column) -> Column:
    """A struct of counts and of FEATURES."""

    def of_words(body: Column, words: Column) -> Column:
        lines = F.filter(F.split(body, "\n", -1), lambda x: F.btrim(x, F.lit(SPACE)) != "")
        n = F.size(words)
        return F.struct(
            n.cast("long").alias("n_words"),
            F.char_length(F.array_join(words, "")).cast("long").alias("word_chars"),
            F.regexp_count(body, F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
            let(lines, lambda x: F.struct(F.size(x).cast("long").alias("lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup"))).alias("line"),
            repeated_words(words).cast("long").alias("n_repeat_words"),
            F.size(F.array_distinct(words)).cast("long").alias("n_distinct"),
            F.regexp_count(body, F.lit("[0-9]")).cast("long").alias("n_digits"),
            F.size(F.filter(words, lambda w: F.char_length(w) <= 3)).cast("long").alias("n_short"),
        )

    return let(text_of(text), lambda body: let(word_list(body), lambda words: of_words(body, words)))


def features(s: Column) -> dict[str, Column]:
    """The statistics that rules may use, as doubles; 0 where there are no words."""
    share = lambda a, b: F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))
    return {
        "n_words": s["n_words"].cast("double"),
        "mean_word": share(s["word_chars"], s["n_words"]),
        "symbol_ratio": share(s["n_symbols"], s["word_chars"]),
        "dup_line_ratio": share(s["line"]["dup"], s["line"]["lines"]),
        "repeat_ratio": share(s["n_repeat_words"], s["n_words"]),
        "distinct_ratio": share(s["n_distinct"], s["n_words"]),
        "digit_ratio": share(s["n_digits"], s["word_chars"]),
        "stop_ratio": share(s["n_short"], s["n_words"]),
        "line_words": share(s["n_words"], s["line"]["lines"]),
    }


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    threshold: float

    def holds(self, row: dict) -> bool:
        return row[self.feature] > self.threshold if self.above else row[self.feature] <= self.threshold

    def column(self, of: dict[str, Column]) -> Column:
        return of[self.feature] > self.threshold if self.above else of[self.feature] <= self.threshold


Rule = tuple[Condition, ...]


def _counts(rule: Rule, rows: list[dict]) -> tuple[int, int]:
    hit = [r["bad"] for r in rows if all(c.holds(r) for c in rule)]
    return sum(hit), len(hit)


def _grow(rows: list[dict], names: Sequence[str], cuts: int, longest: int) -> Rule:
    """Add the condition with the largest information gain until the rule covers only bad rows."""
    rule: list[Condition] = []
    inside = rows
    while len(rule) < longest:
        bad, total = sum(r["bad"] for r in inside), len(inside)
        if not bad or bad == total:
            break
        best, best_gain = None, 0.0
        for name in names:
            values = sorted((r[name], r["bad"]) for r in inside)
            step = max(1, total // cuts)
            below = seen = 0
            for k, (value, is_bad) in enumerate(values):
                below += is_bad
                seen += 1
                if k + 1 == total or values[k + 1][0] == value or (k + 1) % step and total > 2 * cuts:
                    continue
                middle = (value + values[k + 1][0]) / 2
                for above, p, n in ((False, below, seen), (True, bad - below, total - seen)):
                    gain = p * (math.log2(p / n) - math.log2(bad / total)) if p else 0.0
                    if gain > best_gain + 1e-12:
                        best, best_gain = Condition(name, above, middle), gain
        if best is None:
            break
        rule.append(best)
        inside = [r for r in inside if best.holds(r)]
    return tuple(rule)


def _prune(rule: Rule, rows: list[dict]) -> Rule:
    """The shortest prefix with the best (bad - good) / covered on the held-out third."""

    def worth(r: Rule) -> float:
        bad, total = _counts(r, rows)
        return (2 * bad - total) / total if total else -1.0

    return max((rule[:k] for k in range(1, len(rule) + 1)), key=lambda r: (round(worth(r), 9), -len(r)), default=())


def learn_list(rows: list[dict], names: Sequence[str] = FEATURES, min_precision: float = 0.95, min_covered: int = 5, max_rules: int = 12, longest: int = 4, cuts: int = 64) -> list[Rule]:
    """Ordered rules for rows with ``bad`` true. ``rows`` is a bounded sample."""
    grow, held = [r for k, r in enumerate(rows) if k % 3], rows[::3]
    found: list[Rule] = []
    open_names = list(names)
    while len(found) < max_rules and open_names and any(r["bad"] for r in grow):
        rule = _prune(_grow(grow, open_names, cuts, longest), held)
        if not rule:
            break
        bad, total = _counts(rule, held)
        if total < min_covered or bad < min_precision * total:
            open_names.remove(rule[0].feature)  # its lead does not generalise; try another statistic
            continue
        found.append(rule)
        grow, held = ([r for r in part if not all(c.holds(r) for c in rule)] for part in (grow, held))
    return found


def list_expression(rules: Sequence[Rule], of: dict[str, Column]) -> Column:
    """The number of the first rule that holds, from 1; 0 if none does."""
    if not rules:
        return F.lit(0)
    case = None
    for k, rule in enumerate(rules, 1):
        test = F.lit(True)
        for c in rule:
            test = test & c.column(of)
        case = F.when(test, F.lit(k)) if case is None else case.when(test, F.lit(k))
    return case.otherwise(F.lit(0))


def labelled_sample(docs: DataFrame, labels: DataFrame, key: str, text: str, label: str, sample_rows: int) -> list[dict]:
    """Statistics of at most ``sample_rows`` labelled rows; only their texts are read into words."""
    keys = labels.filter(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("__key")).agg(F.min(label).alias("__label"))
    keys = keys.orderBy(F.xxhash64("__key"), "__key").limit(sample_rows)
    held = docs.select(F.col(key).alias("__key"), F.col(text).alias("__body")).join(F.broadcast(keys), "__key")
    of = features(F.col("__s"))
    rows = held.select("__key", (F.col("__label") == 0).alias("bad"), statistics("__body").alias("__s")).select("__key", "bad", *(of[n].alias(n) for n in FEATURES))
    return [r.asDict() for r in rows.orderBy(F.xxhash64("__key"), "__key", *FEATURES).limit(sample_rows).collect()]


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", sample_rows: int = 6000, **options) -> list[Rule]:
    return learn_list(labelled_sample(docs, labels, key, text, label, sample_rows), **options)


def judge(docs: DataFrame, rules: Sequence[Rule], text: str = "text") -> DataFrame:
    """Columns of ``docs`` plus __s (statistics), __base_failed, __rule and __kept. Map-only, JVM-only."""
    s = F.col("__s")
    base = (s["n_words"] < 50) | (100 * s["n_repeat_words"] > 50 * s["n_words"])
    out = docs.withColumn("__s", statistics(text)).withColumn("__base_failed", base).withColumn("__rule", list_expression(rules, features(s)))
    return out.withColumn("__kept", ~F.col("__base_failed") & (F.col("__rule") == 0))


def keep_good(docs: DataFrame, rules: Sequence[Rule], text: str = "text") -> DataFrame:
    return judge(docs, rules, text).filter("__kept").select(*docs.columns)
