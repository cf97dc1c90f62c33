"""Logistic fusion of cues with ridge penalty and balanced classes, cross-fitted over group-disjoint folds.

Each Newton step is one aggregation that yields every fold's gradient and Hessian; the driver solves systems of
a few unknowns. Scaling uses sums over all rows less the fold's own.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CUES = ("top32", "top64", "top128", "p95_16", "p95_32", "p95_64", "rev64", "hier_bar_top", "hier_chunk_p95")


def out_of_fold(stat: DataFrame, folds: DataFrame, cues: tuple[str, ...] = CUES, k: int = 5, ridge: float = 1.0, steps: int = 25) -> DataFrame:
    """piece_id, group_id, is_member, n_struct, density, fold, score: the decision value of the fold's held-out model."""
    from tailaudit.plans.storage import cut

    own = ["piece_id", "group_id", "is_member", "n_struct", "density"]
    rows = cut(stat.where("n_struct > 0").join(F.broadcast(folds), "group_id").select(*own, "fold", *cues))
    train, mean, std = _scaling(rows, cues, k)
    weights = np.zeros((k, len(cues) + 1))
    z = [_scaled(c, mean, std, i) for i, c in enumerate(cues)]
    for_fold = rows.withColumn("f", F.explode(F.array(*map(F.lit, range(k))))).where("f <> fold").withColumn("y", F.col("is_member").cast("double"))
    balance = F.array(*(F.array(*(F.lit(float(sum(train[f]) / (2 * max(1, train[f][y])))) for y in (0, 1))) for f in range(k)))
    scaled = cut(for_fold.select("f", "y", F.get(F.get(balance, F.col("f")), F.col("y").cast("int")).alias("b"), F.array(*z, F.lit(1.0)).alias("x")))
    d = len(cues) + 1
    active, last, size = set(range(k)), [np.inf] * k, [1.0] * k
    move = np.zeros_like(weights)
    for _ in range(steps):
        grad, hess, loss = _sums(scaled, weights, d)
        for f in sorted(active):
            penalty = np.r_[np.full(d - 1, ridge), 0.0]
            total = loss[f] + 0.5 * float((penalty * weights[f] ** 2).sum())
            if total > last[f] + 1e-9 and size[f] > 1e-3:
                weights[f] += size[f] * move[f] / 2
                size[f] /= 2
                continue
            g = grad[f] + penalty * weights[f]
            if np.linalg.norm(g) < 1e-6 * max(1.0, sum(train[f])):
                active.discard(f)
                continue
            last[f], size[f] = total, 1.0
            move[f] = np.linalg.solve(hess[f] + np.diag(penalty + 1e-9), g)
            weights[f] -= move[f]
        if not active:
            break
    table = F.array(*(F.array(*(F.lit(float(v)) for v in weights[f])) for f in range(k)))
    held = rows.withColumns({"f": F.col("fold")}).withColumns({"x": F.array(*z, F.lit(1.0)), "w": F.get(table, F.col("fold"))})
    value = F.aggregate(F.zip_with("x", "w", lambda a, b: a * b), F.lit(0.0), lambda a, v: a + v)
    return held.select(*own, "fold", F.round(value, 6).alias("score"))


def _scaling(rows: DataFrame, cues: tuple[str, ...], k: int):
    """Per fold: training class sizes, and each cue's mean and deviation over the other folds."""
    sums = [x for c in cues for x in (F.count(c), F.sum(c), F.sum(F.col(c) * F.col(c)))]
    got = {r[0]: r[1:] for r in rows.groupBy("fold").agg(F.sum((~F.col("is_member")).cast("int")), F.sum(F.col("is_member").cast("int")), *sums).collect()}
    empty = (0,) * (2 + len(sums))
    table = np.array([[v or 0 for v in got.get(f, empty)] for f in range(k)], float)
    rest = table.sum(0) - table
    n, s, q = rest[:, 2::3], rest[:, 3::3], rest[:, 4::3]
    mean = s / np.maximum(n, 1)
    std = np.sqrt(np.maximum(0, q / np.maximum(n, 1) - mean**2))
    return [tuple(r) for r in rest[:, :2]], mean, np.where(std > 1e-12, std, 0.0)


def _scaled(cue: str, mean: np.ndarray, std: np.ndarray, i: int):
    """z-score under the scaling of column f's fold; a missing or constant cue is 0."""
    m, s = (F.get(F.array(*(F.lit(float(v)) for v in table[:, i])), F.col("f")) for table in (mean, std))
    return F.coalesce(F.when(s > 0, (F.col(cue) - m) / s), F.lit(0.0))


def _sums(scaled: DataFrame, weights: np.ndarray, d: int):
    table = F.array(*(F.array(*(F.lit(float(v)) for v in w)) for w in weights))
    dot = F.aggregate(F.zip_with("x", F.get(table, F.col("f")), lambda a, b: a * b), F.lit(0.0), lambda a, v: a + v)
    rows = scaled.withColumn("t", F.greatest(F.lit(-30.0), F.least(F.lit(30.0), dot))).withColumn("p", 1 / (1 + F.exp(-F.col("t"))))
    x = [F.col("x")[i] for i in range(d)]
    r, v = F.col("b") * (F.col("p") - F.col("y")), F.col("b") * F.col("p") * (1 - F.col("p"))
    upper = [(i, j) for i in range(d) for j in range(i, d)]
    got = rows.groupBy("f").agg(F.sum(F.col("b") * (F.log1p(F.exp(F.col("t"))) - F.col("y") * F.col("t"))), *(F.sum(r * a) for a in x), *(F.sum(v * x[i] * x[j]) for i, j in upper)).collect()
    k = len(weights)
    grad, hess, loss = np.zeros((k, d)), np.zeros((k, d, d)), [0.0] * k
    for row in got:
        f = row[0]
        loss[f] = row[1]
        grad[f] = row[2 : 2 + d]
        for (i, j), value in zip(upper, row[2 + d :], strict=True):
            hess[f, i, j] = hess[f, j, i] = value
    return grad, hess, loss
