"""A generalised Pareto tail on non-members' exceedances, as an alternative score."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def fit(scored: DataFrame, tail_q: float = 0.90) -> DataFrame:
    """u, xi, sigma, n_exc and whether the fit is unstable (fewer than 10 exceedances), per method; moments in closed form."""
    non = scored.where("NOT is_member")
    u = non.groupBy("method").agg(F.expr(f"percentile(score, {tail_q})").alias("u"), F.count(F.lit(1)).alias("n_non"))
    y = non.join(F.broadcast(u), "method").where("score > u").withColumn("y", F.col("score") - F.col("u"))
    m = y.groupBy("method", "u", "n_non").agg(F.count(F.lit(1)).alias("n_exc"), F.avg("y").alias("mean"), F.var_samp("y").alias("var"))
    ratio = F.try_divide(F.col("mean") * F.col("mean"), F.col("var"))
    return m.select("method", "u", "n_non", "n_exc", (0.5 * (1 - ratio)).alias("xi"), (0.5 * F.col("mean") * (1 + ratio)).alias("sigma"), (F.col("n_exc") < 10).alias("unstable"))


def fit_pwm(scored: DataFrame, tail_q: float = 0.90) -> DataFrame:
    """As fit, by probability-weighted moments: the mean excess and the mean of excess times the share above it."""
    non = scored.where("NOT is_member")
    u = non.groupBy("method").agg(F.expr(f"percentile(score, {tail_q})").alias("u"), F.count(F.lit(1)).alias("n_non"))
    y = non.join(F.broadcast(u), "method").where("score > u").withColumn("y", F.col("score") - F.col("u"))
    order = Window.partitionBy("method").orderBy("y", "piece_id")
    y = y.withColumns({"r": F.row_number().over(order), "n": F.count(F.lit(1)).over(Window.partitionBy("method"))})
    m = y.groupBy("method", "u", "n_non").agg(F.count(F.lit(1)).alias("n_exc"), F.avg("y").alias("a0"), F.avg(F.col("y") * (F.col("n") - F.col("r")) / F.greatest(F.col("n") - 1, F.lit(1))).alias("a1"))
    gap = F.col("a0") - 2 * F.col("a1")
    return m.select("method", "u", "n_non", "n_exc", (2 - F.try_divide(F.col("a0"), gap)).alias("xi"), F.try_divide(2 * F.col("a0") * F.col("a1"), gap).alias("sigma"), (F.col("n_exc") < 10).alias("unstable"))


def score(scored: DataFrame, tail_q: float = 0.90) -> DataFrame:
    """score = -ln p of each piece: the fitted tail above u, the empirical rank below it."""
    from .metrics import counts, running

    ranked = running(counts(scored, ["method"]), ["method"])
    above = (F.col("n_neg") - F.col("q_below") + 1) / (F.col("n_neg") + 1)
    below = ranked.select("method", "score", above.alias("p_rank"))
    rows = scored.join(F.broadcast(fit(scored, tail_q)), "method", "left").join(below, ["method", "score"])
    t = 1 + F.col("xi") * (F.col("score") - F.col("u")) / F.col("sigma")
    tail = F.when(F.abs("xi") < 1e-6, F.exp(-(F.col("score") - F.col("u")) / F.col("sigma"))).when(t > 0, F.pow(t, -1 / F.col("xi"))).otherwise(0.0)
    p = F.when((F.col("score") > F.col("u")) & F.col("sigma").isNotNull() & F.col("xi").isNotNull(), (1 - tail_q) * tail).otherwise(F.col("p_rank"))
    return rows.select(*[c for c in scored.columns if c not in ("score", "method")], F.concat("method", F.lit("_evt")).alias("method"), F.round(-F.ln(F.greatest(F.lit(1e-12), p)), 6).alias("score"))


def invert(scored: DataFrame) -> DataFrame:
    """1 - score, named as the inverse of its method."""
    return scored.withColumns({"score": F.round(1 - F.col("score"), 6), "method": F.concat("method", F.lit("_inverted"))})
