"""Quality classifier: a sparse rule ensemble compiled into Spark column expressions.

Boosted shallow trees on integer text statistics give candidate rules (every path from a root to a node); a lasso
logistic regression by proximal gradient keeps a few dozen of them with weights. Fitting sees at most ``max_labelled``
labelled documents on the driver (a documented bound); scoring is one built-in expression per document over its whole text,
without Python on executors. Only statistics of the text enter a score, never labels, lang, source or doc_id.

Defined cases: null and empty texts are scored by their (zero) statistics; without labels of both kinds every score is
the share of good labels, or 0.5 without any; a null doc_id counts as the empty id for the held-out split; rows of equal text get equal
scores, repeated rows included; extra columns, whatever their names, are carried in ``row``; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textstats import FEATURES, labelled_rows, with_features, with_stats

NAMES = tuple(FEATURES)


@dataclass
class RuleEnsemble:
    """weights: (rule, weight); a rule is a tuple of (feature, ">=" or "<", whole-number threshold)."""

    bias: float
    weights: list[tuple[tuple[tuple[str, str, int], ...], float]] = field(default_factory=list)

    def column(self) -> Column:
        total = F.lit(float(self.bias))
        for rule, w in self.weights:
            holds = F.lit(True)
            for f, op, at in rule:
                c = F.col(f"_ft_{f}")
                holds = holds & ((c >= at) if op == ">=" else (c < at))
            total = total + F.when(holds, F.lit(float(w))).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def predict(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.bias)
        for rule, w in self.weights:
            z += w * holds(rule, x)
        return 1 / (1 + np.exp(-z))


def holds(rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, op, at in rule:
        v = x[:, NAMES.index(f)]
        out &= (v >= at) if op == ">=" else (v < at)
    return out


def candidate_rules(x: np.ndarray, y: np.ndarray, trees: int = 30, depth: int = 3, rate: float = 0.3, bins: int = 48, least: int = 8) -> list[tuple]:
    """Paths of boosted regression trees grown on binned features."""
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1], method="higher")) for j in range(x.shape[1])]
    b = np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(cuts)], 1)
    z = np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    found: dict[tuple, None] = {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        g, h = y - p, np.maximum(p * (1 - p), 1e-6)
        open_nodes = [((), np.arange(len(y)))]
        for level in range(depth):
            grown = []
            for path, rows in open_nodes:
                best = (1e-6, None, None)
                gs, hs = g[rows].sum(), h[rows].sum()
                for j, c in enumerate(cuts):
                    if not len(c):
                        continue
                    k = b[rows, j]
                    n = len(c) + 1
                    cg, ch, cn = (np.bincount(k, v, n).cumsum()[:-1] for v in (g[rows], h[rows], None))
                    ok = (cn >= least) & (len(rows) - cn >= least)
                    gain = np.where(ok, cg**2 / (ch + 1) + (gs - cg) ** 2 / (hs - ch + 1) - gs**2 / (hs + 1), 0)
                    i = int(gain.argmax())
                    if gain[i] > best[0]:
                        best = (gain[i], j, i)
                if best[1] is None:
                    z[rows] += rate * gs / (hs + 1)
                    continue
                j, i = best[1], best[2]
                right = b[rows, j] > i
                at = int(np.ceil(cuts[j][i]))
                for op, part in ((">=", rows[right]), ("<", rows[~right])):
                    new = (*path, (NAMES[j], op, at))
                    found.setdefault(tuple(sorted(set(new))))
                    grown.append((new, part))
            open_nodes = grown
        for _path, rows in open_nodes:
            z[rows] += rate * g[rows].sum() / (h[rows].sum() + 1)
    return list(found)


def lasso_logistic(r: np.ndarray, y: np.ndarray, penalty: float = 0.002, steps: int = 400) -> tuple[float, np.ndarray]:
    """Accelerated proximal gradient; columns are scaled, the bias is free."""
    sd = np.maximum(r.std(0), 1e-3)
    a = (r / sd).astype(np.float32)
    w, v, bias, vb, t = np.zeros(a.shape[1], np.float32), np.zeros(a.shape[1], np.float32), 0.0, 0.0, 1.0
    u = np.ones(a.shape[1], np.float32)
    for _ in range(12):  # largest eigenvalue by powers
        u = a.T @ (a @ u)
        u /= np.linalg.norm(u) + 1e-9
    rate = 4.0 / (float(np.linalg.norm(a @ u) ** 2) / len(y) + 1.0)
    for _ in range(steps):
        e = (1 / (1 + np.exp(-(a @ v + vb))) - y) / len(y)
        w2 = v - rate * (a.T @ e)
        w2 = np.sign(w2) * np.maximum(np.abs(w2) - rate * penalty, 0)
        b2, t2 = vb - rate * float(e.sum()), (1 + (1 + 4 * t * t) ** 0.5) / 2
        v, vb = w2 + (t - 1) / t2 * (w2 - w), b2 + (t - 1) / t2 * (b2 - bias)
        w, bias, t = w2, b2, t2
    return bias, w / sd


def fit(x: np.ndarray, y: np.ndarray) -> RuleEnsemble:
    if not len(y):
        return RuleEnsemble(0.0)
    share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
    if y.min() == y.max():
        return RuleEnsemble(float(np.log(share / (1 - share))))
    rules = candidate_rules(x, y)
    if not rules:
        return RuleEnsemble(float(np.log(share / (1 - share))))
    bias, w = lasso_logistic(np.stack([holds(r, x) for r in rules], 1).astype(np.float32), y)
    return RuleEnsemble(float(bias), [(r, float(c)) for r, c in zip(rules, w, strict=True) if abs(c) > 1e-4])


def in_held_out(doc_id: Column, folds: int = 5) -> Column:
    return (F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % folds) == 0


def train(docs: DataFrame, labels: DataFrame, max_labelled: int = 20_000) -> RuleEnsemble:
    """Fit on at most ``max_labelled`` labelled rows outside the held-out fifth."""
    rows = labelled_rows(docs, labels, max_labelled, in_held_out(F.col("_lb_id")))
    x = np.array([f for *_, f in rows], np.float64).reshape(len(rows), len(NAMES))
    return fit(x, np.array([g for _, g, _ in rows], np.float64))


def scored(docs: DataFrame, model: RuleEnsemble) -> DataFrame:
    """(row, score): ``row`` is a struct of all columns of ``docs``, whatever their names."""
    return with_features(with_stats(docs)).select("row", model.column().alias("score"))


def keep_scored(docs: DataFrame, model: RuleEnsemble, least: float) -> DataFrame:
    """The rows of ``docs`` with a score of at least ``least``; all columns as they were."""
    return scored(docs, model).filter(F.col("score") >= least).select("row.*")


def op9_quality_classifier(spark, sf_dir):
    from .common import documents, table

    docs = documents(spark, sf_dir).select("doc_id", "text")
    rows = scored(docs, train(docs, table(spark, sf_dir, "labels")))
    return rows.select("row.doc_id", in_held_out(F.col("row.doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
