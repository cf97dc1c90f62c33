"""Quality classifier by co-training two views: the text's content and the page's metadata.

Each view has a ridge logistic model over its own features. Over a few rounds each view labels the unlabelled
rows it is surest of, and these join the other view's training rows. Both views are then calibrated on labelled
rows that neither trained on, and their calibrated log-odds are combined by a fit on the same rows. Scores are
one arithmetic column expression over the features: all documents are scored inside the engine.

The fits use at most about `most` labelled and `most` unlabelled rows (the documented bound). Defined results:
null and empty texts have zero counts and are scored like any other row; without both classes among the labels
everything gets probability 0.5 and is kept.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, zero_if_null

OWN = ("_n", "_c", "_sym", "_up", "_mark", "_digit", "_distinct", "_again", "_lines", "_dup", "_pipe")
#: Features of each view, as SQL over the counts and the row's own columns.
CONTENT = {
    "symbols": "_sym / (_c + 1)",
    "any_symbols": "IF(_sym > 0.05 * _c, 1, 0)",
    "upper": "_up / (_c + 1)",
    "mostly_upper": "IF(_up > 0.4 * _c, 1, 0)",
    "marks": "_mark / (_c + 1)",
    "digits": "_digit / (_c + 1)",
    "distinct": "_distinct / (_n + 1)",
    "repetitive": "IF(_distinct < 0.2 * _n AND _n > 20, 1, 0)",
    "adjacent": "_again / (_n + 1)",
    "word_length": "_c / (_n + 1) / 10",
    "log_words": "ln(1 + _n) / 10",
    "tiny": "IF(_n < 5, 1, 0)",
}
METADATA = {
    "log_chars": "ln(1 + coalesce(n_chars, 0)) / 10",
    "log_lines": "ln(1 + _lines) / 10",
    "line_length": "ln(1 + coalesce(n_chars, 0) / (1 + _lines)) / 10",
    "dup_lines": "_dup / (_lines + 1)",
    "cells": "_pipe / (_n + 1)",
    "tabular": "IF(_pipe > 0.3 * _n, 1, 0)",
    "lang_en": "IF(lang = 'en', 1, 0)",
    "lang_de": "IF(lang = 'de', 1, 0)",
    "lang_fr": "IF(lang = 'fr', 1, 0)",
    "source_bit": "pmod(xxhash64(source), 2)",
    "source_bit2": "pmod(xxhash64(source), 3) - 1",
}


def counted(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds the counts that the features are made of (names that start with an underscore)."""
    body = zero_if_null(F.col(text))
    gone = lambda letters: F.length(body) - F.length(F.translate(body, letters, ""))
    out = docs.drop(*(c for c in docs.columns if c in OWN))
    for c, kind in (("n_chars", "bigint"), ("lang", "string"), ("source", "string")):
        if c not in out.columns:
            out = out.withColumn(c, F.lit(None).cast(kind))
    out = out.withColumns({"_w": F.filter(F.split(body, SPACES), lambda w: w != ""), "_l": F.split(body, "\n")})
    return out.withColumns(
        {
            "_n": F.size("_w"),
            "_c": F.length(F.translate(body, " \t\n\x0b\x0c\r", "")),
            "_sym": gone("#*$%&<>"),
            "_pipe": gone("|"),
            "_up": gone("ABCDEFGHIJKLMNOPQRSTUVWXYZÉÈÊÀÇÄÖÜÑÓÍÁÚ"),
            "_mark": gone("!?"),
            "_digit": gone("0123456789"),
            "_distinct": F.size(F.array_distinct("_w")),
            "_again": F.size("_w") - F.size(F.filter("_w", lambda w, i: ~w.eqNullSafe(F.get("_w", i - 1)))),
            "_lines": F.size("_l"),
            "_dup": F.size("_l") - F.size(F.array_distinct("_l")),
        }
    ).drop("_w", "_l")


@dataclass(frozen=True)
class View:
    """A fitted view: weights over standardised features, and its calibration."""

    features: dict[str, str]
    mean: tuple[float, ...]
    scale: tuple[float, ...]
    weights: tuple[float, ...]
    bias: float
    slope: float = 1.0
    shift: float = 0.0

    def log_odds(self) -> Column:
        raw = F.lit(self.bias)
        for sql, m, s, w in zip(self.features.values(), self.mean, self.scale, self.weights, strict=True):
            raw = raw + (F.coalesce(F.expr(f"CAST({sql} AS DOUBLE)"), F.lit(0.0)) - m) / s * w
        return F.greatest(F.lit(-30.0), F.least(F.lit(30.0), raw * self.slope + self.shift))


@dataclass(frozen=True)
class Model:
    views: tuple[View, View] | None = None
    mix: tuple[float, float, float] = (0.0, 0.5, 0.5)

    def probability(self) -> Column:
        if self.views is None:
            return F.lit(0.5)
        odds = self.mix[0] + self.mix[1] * self.views[0].log_odds() + self.mix[2] * self.views[1].log_odds()
        return 1 / (1 + F.exp(-odds))


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Ridge logistic regression by Newton steps with halving; the last entry is the bias."""
    a = np.column_stack([x, np.ones(len(x))])
    penalty = np.r_[np.full(x.shape[1], ridge), 1e-6]
    w = np.zeros(a.shape[1])

    def loss(v: np.ndarray) -> float:
        z = np.clip(a @ v, -30, 30)
        return float((weight * (np.logaddexp(0, z) - y * z)).sum() + 0.5 * (penalty * v * v).sum())

    now = loss(w)
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (weight * (p - y)) + penalty * w
        hess = (a * (weight * p * (1 - p))[:, None]).T @ a + np.diag(penalty)
        step = np.linalg.solve(hess, grad)
        size = 1.0
        while size > 1e-4 and (new := loss(w - size * step)) > now:
            size /= 2
        if size <= 1e-4:
            break
        w, change, now = w - size * step, now - new, new
        if change < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", text: str = "text", most: int = 20_000, rounds: int = 3, confident: float = 0.1) -> Model:
    """Co-trains on at most about `most` labelled and as many unlabelled rows, chosen by a hash of doc_id."""
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg((F.avg(label) >= 0.5).cast("int").alias("label"))
    hashed = F.pmod(F.xxhash64(F.lit("cotrain"), "doc_id"), F.lit(1_000_000))
    n_labels, n_docs = known.count(), docs.count()
    chosen = known.where(hashed < int(1_000_000 * min(1.0, most / max(1, n_labels))))
    part = F.pmod(F.xxhash64(F.lit("pool"), "doc_id"), F.lit(1_000_000)) < int(1_000_000 * min(1.0, most / max(1, n_docs)))
    narrow = docs.select("doc_id", F.col(text).alias("text"), *(c for c in ("lang", "source", "n_chars") if c in docs.columns))
    rows = narrow.join(F.broadcast(chosen), "doc_id", "left").where(F.col("label").isNotNull() | part)
    columns = [F.expr(f"CAST({sql} AS DOUBLE)") for sql in (*CONTENT.values(), *METADATA.values())]
    held = F.pmod(F.xxhash64(F.lit("calibrate"), "doc_id"), F.lit(4)) == 0
    got = counted(rows).select(F.coalesce("label", F.lit(-1)).alias("y"), held.alias("h"), F.array(*(F.coalesce(c, F.lit(0.0)) for c in columns)).alias("x")).collect()
    y = np.array([r["y"] for r in got], int)
    if len(set(y.tolist()) - {-1}) < 2:
        return Model()
    x, h = np.array([r["x"] for r in got], float), np.array([bool(r["h"]) for r in got])
    mean, scale = x.mean(0), x.std(0)
    scale[scale < 1e-9] = 1.0
    z = (x - mean) / scale
    cut = len(CONTENT)
    views = (z[:, :cut], z[:, cut:])
    train, judge, pool = (y >= 0) & ~h, (y >= 0) & h, np.flatnonzero(y < 0)
    if len(set(y[judge].tolist())) < 2 or len(set(y[train].tolist())) < 2:
        train = judge = y >= 0
    sets = [[(np.flatnonzero(train), y[train], np.ones(train.sum()))] for _ in views]

    def fitted(v: int) -> np.ndarray:
        at, target, weight = (np.concatenate(p) for p in zip(*sets[v], strict=True))
        return logistic(views[v][at], target, weight)

    weights = [fitted(v) for v in (0, 1)]
    free = np.ones(len(pool), bool)
    for _ in range(rounds):
        for v in (0, 1):
            left = np.flatnonzero(free)
            n = int(confident * len(left) / 2)
            if not n:
                continue
            raw = views[v][pool[left]] @ weights[v][:-1] + weights[v][-1]
            order = np.argsort(raw, kind="stable")
            sure = np.r_[order[:n][raw[order[:n]] < -2], order[-n:][raw[order[-n:]] > 2]]
            taken = pool[left[sure]]
            free[left[sure]] = False
            sets[1 - v].append((taken, (raw[sure] > 0).astype(int), np.full(len(taken), 0.5)))
        weights = [fitted(v) for v in (0, 1)]
    done, odds = [], []
    for v, features in enumerate((CONTENT, METADATA)):
        raw = views[v] @ weights[v][:-1] + weights[v][-1]
        slope, shift = logistic(raw[judge][:, None], y[judge], np.ones(judge.sum()), 0.1)
        part_of = slice(0, cut) if v == 0 else slice(cut, None)
        done.append(View(features, tuple(map(float, mean[part_of])), tuple(map(float, scale[part_of])), tuple(map(float, weights[v][:-1])), float(weights[v][-1]), float(slope), float(shift)))
        odds.append(np.clip(raw * slope + shift, -30, 30))
    both = logistic(np.column_stack(odds)[judge], y[judge], np.ones(judge.sum()), 0.1)
    return Model((done[0], done[1]), (float(both[2]), float(both[0]), float(both[1])))


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """Adds `quality_probability` and `quality_keep` (at least 0.5) to each row.

    `quality_keep` is marked as not deterministic by a term that is always true: a filter on it would otherwise
    be pushed below the counts, and every use of a count would count the text anew.
    """
    own = docs.drop(*(c for c in docs.columns if c.lower() in {"quality_probability", "quality_keep"}))
    given = own.columns
    return counted(own, text).withColumn("quality_probability", model.probability()).select(*given, "quality_probability", ((F.col("quality_probability") >= 0.5) & (F.monotonically_increasing_id() >= 0)).alias("quality_keep"))
