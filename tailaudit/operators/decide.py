"""Decisions: thresholds and reference percentiles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def above(scored: DataFrame, tau: DataFrame, by: list[str]) -> DataFrame:
    """Adds flagged: strictly above the threshold."""
    return scored.join(F.broadcast(tau), by).withColumn("flagged", F.col("score") > F.col("tau"))


def reference_percentile(scored: DataFrame, reference: DataFrame, q: float = 0.95, sketch: bool = False) -> DataFrame:
    """Adds tau (the reference's q-percentile per method) and flagged; with `sketch` tau comes from a bounded quantile sketch."""
    value = F.percentile_approx("score", q, 100_000) if sketch else F.expr(f"percentile(score, {q})")
    return above(scored, reference.groupBy("method").agg(value.alias("tau")), ["method"])


def empirical_p(scored: DataFrame, reference: DataFrame) -> DataFrame:
    """Adds p_value: (1 + reference scores at least as high) / (1 + reference scores), per method."""
    from .metrics import counts, running

    ranked = running(counts(scored.withColumn("is_member", F.lit(True)).select("method", "score", "is_member").unionByName(reference.withColumn("is_member", F.lit(False)).select("method", "score", "is_member")), ["method"]), ["method"])
    p = (F.col("n_neg") - F.col("q_below") + 1) / (F.col("n_neg") + 1)
    return scored.join(ranked.select("method", "score", p.alias("p_value")), ["method", "score"])
