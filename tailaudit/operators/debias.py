"""Debiasing: nearest-length matching, calibration on non-members, and the four views they make."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

def nearest_members(pieces: DataFrame, within: str | None = None, caliper: int | None = None) -> DataFrame:
    """non_id, mem_id, gap: each non-member with the member of nearest n_struct (ties: the smaller length, then id).

    Members shrink to one id per length, so both sides meet in an as-of search over distinct lengths: a running
    last and first per length bucket, with the neighbouring buckets' edges carried over.
    """
    own = [within] if within else []
    base = pieces.where("n_struct > 0")
    members = base.where("is_member").groupBy(*own, "n_struct").agg(F.min("piece_id").alias("mem_id"))
    wanted = base.where("NOT is_member").select(*own, "n_struct").distinct()
    marked = members.select(*own, "n_struct", F.struct("n_struct", "mem_id").alias("m")).unionByName(wanted.select(*own, "n_struct", F.lit(None).cast("struct<n_struct:bigint,mem_id:bigint>").alias("m")))
    marked = marked.withColumn("b", F.floor(F.log2(F.col("n_struct").cast("double")) * 4).cast("int"))
    edges = members.withColumn("b", F.floor(F.log2(F.col("n_struct").cast("double")) * 4).cast("int")).groupBy(*own, "b").agg(F.max(F.struct("n_struct", "mem_id")).alias("top"), F.min(F.struct("n_struct", "mem_id")).alias("low"))
    frame = edges.select(*own, "b", "top", "low").unionByName(marked.select(*own, "b").distinct().join(edges.select(*own, "b"), [*own, "b"], "left_anti").withColumns({"top": F.lit(None).cast("struct<n_struct:bigint,mem_id:bigint>"), "low": F.lit(None).cast("struct<n_struct:bigint,mem_id:bigint>")}))
    over = Window.partitionBy(*own).orderBy("b")
    frame = frame.select(*own, "b", F.last("top", True).over(over.rowsBetween(Window.unboundedPreceding, -1)).alias("before"), F.first("low", True).over(over.rowsBetween(1, Window.unboundedFollowing)).alias("after"))
    inside = Window.partitionBy(*own, "b").orderBy("n_struct")
    near = marked.withColumns({"down": F.last("m", True).over(inside.rangeBetween(Window.unboundedPreceding, 0)), "up": F.first("m", True).over(inside.rangeBetween(0, Window.unboundedFollowing))}).where("m IS NULL")
    near = near.join(F.broadcast(frame), [*own, "b"]).withColumns({"down": F.coalesce("down", "before"), "up": F.coalesce("up", "after")})
    gap = lambda c: F.abs(F.col("n_struct") - F.col(c)["n_struct"])
    best = F.when(F.col("up").isNull() | (gap("down") <= gap("up")), F.col("down")).otherwise(F.col("up"))
    chosen = near.select(*own, "n_struct", best.alias("x")).where("x IS NOT NULL")
    out = base.where("NOT is_member").join(chosen, [*own, "n_struct"]).select(F.col("piece_id").alias("non_id"), F.col("x.mem_id").alias("mem_id"), F.abs(F.col("n_struct") - F.col("x.n_struct")).alias("gap"))
    return out if caliper is None else out.where(F.col("gap") <= caliper)


def greedy_pairs(pieces: DataFrame) -> DataFrame:
    """Matching without replacement, in rounds until no pair is left.

    A round finds each free non-member's nearest free length; the n-th non-member of a length (by gap, then id) gets its
    n-th member, so that a round fills every length and their number bounds the rounds.
    """
    from tailaudit.plans.storage import cut

    left, done = cut(pieces.where("n_struct > 0").select("piece_id", "is_member", "n_struct")), None
    while True:
        found = nearest_members(left).join(left.select(F.col("piece_id").alias("mem_id"), "n_struct"), "mem_id")
        asked = found.withColumn("r", F.row_number().over(Window.partitionBy("n_struct").orderBy("gap", "non_id")))
        free = left.where("is_member").select("n_struct", F.col("piece_id").alias("mem_id"), F.row_number().over(Window.partitionBy("n_struct").orderBy("piece_id")).alias("r"))
        kept = cut(asked.drop("mem_id").join(free, ["n_struct", "r"]).select("non_id", "mem_id", "gap"))
        if kept.isEmpty():
            return kept if done is None else done
        done = kept if done is None else done.unionByName(kept)
        left = cut(left.join(kept.select(F.explode(F.array("non_id", "mem_id")).alias("piece_id")), "piece_id", "left_anti"))


def density_pairs(pieces: DataFrame, bins: int = 4) -> DataFrame:
    """Nearest-length matching among pieces of the same quartile of density."""
    cuts = pieces.where("n_struct > 0").agg(F.expr(f"percentile(density, array({', '.join(str(i / bins) for i in range(1, bins))}))").alias("c")).scalar()
    binned = pieces.withColumn("_cuts", cuts).withColumn("bin", F.size(F.filter("_cuts", lambda c: F.col("density") > c))).drop("_cuts")
    return nearest_members(binned, "bin")


def match_quality(pieces: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs, dropped non-members, distinct members used, the most often used one, and gaps; one row."""
    use = pairs.groupBy("mem_id").agg(F.count(F.lit(1)).alias("c")).agg(F.count(F.lit(1)).alias("members_used"), F.max("c").alias("max_reuse"))
    gaps = pairs.agg(F.count(F.lit(1)).alias("n_pairs"), F.avg("gap").alias("gap_mean"), F.expr("percentile(gap, 0.95)").alias("gap_p95"), F.max("gap").alias("gap_max"))
    total = pieces.agg(F.sum((~F.col("is_member")).cast("int")).alias("n_non"))
    return gaps.crossJoin(use).crossJoin(total).withColumn("dropped", F.col("n_non") - F.col("n_pairs")).drop("n_non")


def fit(scores: DataFrame, pool: str = "NOT is_member", by: tuple[str, ...] = ("method",)) -> DataFrame:
    """Intercept b0 and slope b1 of score on log n_struct over the pool, per method (and fold)."""
    x = F.ln(F.col("n_struct").cast("double"))
    return scores.where(pool).groupBy(*by).agg(F.regr_intercept("score", x).alias("b0"), F.regr_slope("score", x).alias("b1"))


def fit_two(scores: DataFrame, pool: str = "NOT is_member") -> DataFrame:
    """b0, b1 (log n_struct), b2 (density) per method, from moment sums by a closed 2x2 solution."""
    m = scores.where(pool).withColumns({"x": F.ln(F.col("n_struct").cast("double")), "z": F.col("density"), "y": F.col("score")})
    s = m.groupBy("method").agg(*(F.avg(c).alias(f"m{c}") for c in "xyz"), *(F.covar_pop(a, b).alias(f"v{a}{b}") for a, b in (("x", "x"), ("z", "z"), ("x", "z"), ("x", "y"), ("z", "y"))))
    det = F.col("vxx") * F.col("vzz") - F.col("vxz") * F.col("vxz")
    b1 = F.try_divide(F.col("vxy") * F.col("vzz") - F.col("vzy") * F.col("vxz"), det)
    b2 = F.try_divide(F.col("vzy") * F.col("vxx") - F.col("vxy") * F.col("vxz"), det)
    return s.select("method", (F.col("my") - b1 * F.col("mx") - b2 * F.col("mz")).alias("b0"), b1.alias("b1"), b2.alias("b2"))


def apply(scores: DataFrame, beta: DataFrame, by: tuple[str, ...] = ("method",)) -> DataFrame:
    """Residual scores."""
    two = F.col("b2") * F.col("density") if "b2" in beta.columns else F.lit(0.0)
    res = F.col("score") - (F.col("b0") + F.col("b1") * F.ln(F.col("n_struct").cast("double")) + two)
    return scores.join(F.broadcast(beta), list(by)).withColumn("score", F.round(res, 6)).drop("b0", "b1", "b2")


def crossfit(scores: DataFrame, folds: DataFrame) -> DataFrame:
    """Residuals by a fit on the other folds' non-members: sums over all, less the fold's own."""
    x = F.ln(F.col("n_struct").cast("double"))
    rows = scores.join(F.broadcast(folds), "group_id").withColumn("x", x)
    sums = rows.where("NOT is_member").groupBy("method", "fold").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("sx"), F.sum("score").alias("sy"), F.sum(F.col("x") * F.col("x")).alias("sxx"), F.sum(F.col("x") * F.col("score")).alias("sxy"))
    all_of = Window.partitionBy("method")
    rest = sums.select("method", "fold", *((F.sum(c).over(all_of) - F.col(c)).alias(c) for c in ("n", "sx", "sy", "sxx", "sxy")))
    b1 = F.try_divide(F.col("n") * F.col("sxy") - F.col("sx") * F.col("sy"), F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx"))
    beta = rest.withColumn("b1", b1).withColumn("b0", (F.col("sy") - F.col("b1") * F.col("sx")) / F.col("n")).select("method", "fold", "b0", "b1")
    return rows.join(F.broadcast(beta), ["method", "fold"]).withColumn("score", F.round(F.col("score") - (F.col("b0") + F.col("b1") * F.col("x")), 6)).drop("b0", "b1", "x")


def views(scores: DataFrame, pairs: DataFrame, calibrated: DataFrame | None = None) -> DataFrame:
    """The raw, matched, calibrated and matched_calibrated views in one long frame; a pair gives one row per side."""
    calibrated = apply(scores, fit(scores)) if calibrated is None else calibrated
    both = scores.withColumn("view", F.lit("raw")).unionByName(calibrated.select(*scores.columns).withColumn("view", F.lit("calibrated")))
    sides = pairs.select(F.explode(F.array("non_id", "mem_id")).alias("piece_id"))
    paired = both.join(sides, "piece_id").withColumn("view", F.when(F.col("view") == "raw", "matched").otherwise("matched_calibrated"))
    return both.unionByName(paired.select(*both.columns))


def confounding(scored: DataFrame) -> DataFrame:
    """Correlation of score and log n_struct among non-members, per method and view."""
    return scored.where("NOT is_member").groupBy("method", "view").agg(F.corr("score", F.ln(F.col("n_struct").cast("double"))).alias("corr"))
