"""Losses as column expressions, in natural units and as micro-nats (whole numbers, so that sums do not depend on order)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bound(value: Column, f) -> Column:
    """f of a value that is computed once a row, not once an element."""
    return F.element_at(F.transform(F.array(value), f), 1)


def nll_from_logits(logits: Column, target: Column) -> Column:
    """Minus log softmax of the target's logit (0-based), by a shifted log-sum-exp; null outside the vector."""
    total = bound(F.array_max(logits).cast("double"), lambda top: F.ln(F.aggregate(logits, F.lit(0.0), lambda a, x: a + F.exp(x.cast("double") - top))) + top)
    return total - F.get(logits, target.cast("int")).cast("double")


def micro(nll: Column) -> Column:
    return F.round(nll * 1_000_000).cast("bigint")


def quantised(logits: Column, bits: int) -> Column:
    """Logits on a uniform grid of 2**bits levels between their least and greatest."""
    low, high = F.array_min(logits).cast("double"), F.array_max(logits).cast("double")
    grid = F.struct(low.alias("low"), ((high - low) / float(2**bits - 1)).alias("step"))
    return bound(grid, lambda g: F.transform(logits, lambda x: F.when(g["step"] == 0, x.cast("double")).otherwise(g["low"] + F.round((x.cast("double") - g["low"]) / g["step"]) * g["step"])))


def log1p_safe(n: Column) -> Column:
    """Natural log of a count; null where the count is not positive."""
    return F.when(n > 0, F.ln(n.cast("double")))
