"""Quality rules: a learned decision list of threshold conjunctions, emitted as one ordered Spark conditional.

Sequential covering: each rule grows on two thirds of the labelled rows, one threshold at a time by information gain,
is pruned on the other third, and takes the rows that it covers out of play. The statistics are built-in expressions computed in
one pass over the texts; learning sees the numbers (no text) of at most ``max_labelled`` labelled documents on the driver, a documented
bound, and gives the same list whatever the number of partitions. The list rejects; what no rule covers is kept.

Defined cases: null and empty texts have no words and fail the base rule; without labels of both kinds the list is
empty and the base rule alone decides; rows of equal text get equal results, repeated rows included; rows of null doc_id get
results and are never labelled; extra columns, whatever their names, are carried in ``row``; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_right
from math import log2

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textstats import FEATURES, labelled_rows, with_features, with_stats

NAMES = tuple(FEATURES)

#: A condition is (feature, ">=" or "<=", whole-number threshold); a rule is a list of them.
Rule = list[tuple[str, str, int]]


def condition(feature: str, op: str, at: int) -> Column:
    c = F.col(f"_ft_{feature}")
    return c >= F.lit(at) if op == ">=" else c <= F.lit(at)


def conjunction(rule: Rule) -> Column:
    out = F.lit(True)
    for c in rule:
        out = out & condition(*c)
    return out


def verdict(rules: list[Rule]) -> Column:
    """Ordered conditional over the ``_ft_`` columns: false at the first rule that holds, else true."""
    out = None
    for r in rules:
        out = F.when(conjunction(r), F.lit(False)) if out is None else out.when(conjunction(r), F.lit(False))
    return F.lit(True) if out is None else out.otherwise(F.lit(True))


def cut_points(values: list[int], bins: int) -> list[int]:
    """Distinct quantiles of a feature, thresholds that rules may use."""
    v = sorted(values)
    return sorted({v[i * len(v) // bins] for i in range(1, bins)}) if v else []


class Table:
    """Binned features of the labelled rows: ``bins[feature][row]`` is how many cut points lie at or below the value."""

    def __init__(self, rows: list[tuple[int, int, tuple[int, ...]]], bins: int):
        self.good = [g for _, g, _ in rows]
        self.prune = [_third(i) == 2 for i, _, _ in rows]
        self.cuts = {k: cut_points([f[j] for *_, f in rows], bins) for j, k in enumerate(NAMES)}
        self.bins = {k: [bisect_right(self.cuts[k], f[j]) for *_, f in rows] for j, k in enumerate(NAMES)}

    def covered(self, rows: list[int]) -> tuple[int, int]:
        good = sum(self.good[i] for i in rows)
        return len(rows) - good, good

    def where(self, rows: list[int], rule: Rule) -> list[int]:
        for feature, op, at in rule:
            own = self.bins[feature]
            # thresholds are cut points, or one below a cut point for "<="
            k = bisect_right(self.cuts[feature], at if op == ">=" else at + 1)
            rows = [i for i in rows if own[i] >= k] if op == ">=" else [i for i in rows if own[i] < k]
        return rows

    def best_condition(self, rows: list[int], covered: tuple[int, int]) -> tuple[tuple[str, str, int] | None, tuple[int, int]]:
        """The threshold with the highest gain in information about bad rows, and what it covers (bad, good)."""
        before = log2(covered[0] / sum(covered))
        best, found, top = None, (0, 0), 1e-9
        for k in sorted(NAMES):
            cs, own = self.cuts[k], self.bins[k]
            bad, good = [0] * (len(cs) + 1), [0] * (len(cs) + 1)
            for i in rows:
                (good if self.good[i] else bad)[own[i]] += 1
            below = [0, 0]
            for i, c in enumerate(cs):
                below = [below[0] + bad[i], below[1] + good[i]]
                above = [covered[0] - below[0], covered[1] - below[1]]
                for cond, (p, n) in (((k, ">=", c), above), ((k, "<=", c - 1), below)):
                    gain = p * (log2(p / (p + n)) - before) if p else 0
                    if gain > top:
                        best, found, top = cond, (p, n), gain
        return best, found


def _third(doc_id: int) -> int:
    """A fixed mixing of the id, modulo 3: the rows that prune are the same on every cluster."""
    x = (doc_id * 0x9E3779B97F4A7C15 + 0xD1B54A32D192ED03) & (2**64 - 1)
    x = (x ^ (x >> 29)) * 0xBF58476D1CE4E5B9 & (2**64 - 1)
    return (x >> 33) % 3


def learn(rows: list[tuple[int, int, tuple[int, ...]]], bins: int = 24, max_rules: int = 10, max_conditions: int = 4, least_precision: float = 0.85, least_covered: int = 5) -> list[Rule]:
    """Decision list for the ``good = 0`` rows of (doc_id, good, features), see ``textstats.labelled_rows``."""
    table = Table(rows, bins)
    rules: list[Rule] = []
    left = list(range(len(rows)))
    while len(rules) < max_rules:
        grow, prune = [i for i in left if not table.prune[i]], [i for i in left if table.prune[i]]
        covered = table.covered(grow)
        if covered[0] < least_covered or not covered[1]:
            break
        rule: Rule = []
        while len(rule) < max_conditions and covered[1]:
            cond, found = table.best_condition(grow, covered)
            if cond is None or found == covered:
                break
            rule.append(cond)
            grow, covered = table.where(grow, [cond]), found
        if not rule:
            break
        counts = {n: table.covered(table.where(prune, rule[:n])) for n in range(1, len(rule) + 1)}
        worth = {n: (p - q) / max(1, p + q) for n, (p, q) in counts.items()}
        n = max(worth, key=lambda k: (worth[k], -k))
        p, q = counts[n]
        if p < max(1, least_covered // 3) or p < least_precision * (p + q):
            break
        rules.append(rule[:n])
        gone = set(table.where(left, rules[-1]))
        left = [i for i in left if i not in gone]
    return rules


def base_failed(min_words: int = 50, max_repeat_percent: int = 50) -> Column:
    return (F.col("_st_n_words") < min_words) | (100 * F.col("_st_n_repeat_words") > max_repeat_percent * F.col("_st_n_words"))


def apply_rules(docs: DataFrame, rules: list[Rule]) -> DataFrame:
    """(row, statistics, _base, _kept): ``row`` holds all columns of ``docs``."""
    rows = with_features(with_stats(docs)).withColumn("_base", base_failed())
    return rows.withColumn("_kept", ~F.col("_base") & verdict(rules))


def quality_rules(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000) -> tuple[DataFrame, list[Rule]]:
    """Rows of ``apply_rules`` and the rules, learned on at most ``max_labelled`` labelled documents."""
    rules = learn(labelled_rows(docs, labels, max_labelled))
    return apply_rules(docs, rules), rules


def keep_good(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000) -> DataFrame:
    """The rows of ``docs`` that the base rule and the list keep; all columns as they were."""
    return quality_rules(docs, labels, max_labelled)[0].filter("_kept").select("row.*")


def op3_quality_rules(spark, sf_dir):
    from .common import documents, table

    rows, _ = quality_rules(documents(spark, sf_dir).select("doc_id", "text"), table(spark, sf_dir, "labels"))
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return rows.select("row.doc_id", *[F.col(f"_st_{k}").alias(k) for k in names], F.col("_base").alias("base_failed"), F.col("_kept").alias("kept"))
