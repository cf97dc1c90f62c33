"""Ranking quality, its uncertainty and thresholds, all from counts by distinct score.

Pieces are first summed to (group, score) counts; running sums over the ordered scores are exact and have no
single-task sort: scores fall into bins at quantiles of a hash sample, bins' totals (a few per group) are summed up,
and each bin is ordered by itself.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tailaudit.functions.normal import two_sided_p
from tailaudit.functions.split import PRIME

from . import resamples

Z95 = 1.959964
ALPHAS = (0.01, 0.05, 0.10)
BINS = 64
#: Distinct scores of a group that place its bins; they steer the work alone, every score is counted.
SAMPLE = 1024


def counts(scored: DataFrame, by: list[str]) -> DataFrame:
    """m members and q non-members at each distinct score."""
    return scored.groupBy(*by, "score").agg(F.sum(F.col("is_member").cast("int")).alias("m"), F.sum((~F.col("is_member")).cast("int")).alias("q"))


def bounds(table: DataFrame, by: list[str]) -> DataFrame:
    """Where each group's bins end. It depends on the scores alone, so a plan may work it out more than once.

    An approximate quantile changes with the order in which tasks are merged; rows then miss the bins that were summed.
    """
    draw = F.row_number().over(Window.partitionBy(*by).orderBy(F.xxhash64("score"), "score"))
    few = table.select(*by, "score").withColumn("_r", draw).where(F.col("_r") <= SAMPLE).groupBy(*by).agg(F.sort_array(F.collect_list("score")).alias("_s"))
    return few.select(*by, F.transform(F.sequence(F.lit(1), F.lit(BINS - 1)), lambda i: F.get("_s", F.floor(i * F.size("_s") / BINS).cast("int"))).alias("bounds"))


def running(table: DataFrame, by: list[str]) -> DataFrame:
    """Adds m_below, q_below (at smaller scores of the group) and the group's totals n_pos, n_neg."""
    totals = table.groupBy(*by).agg(F.sum("m").alias("n_pos"), F.sum("q").alias("n_neg"))
    rows = table.join(F.broadcast(totals), by).join(F.broadcast(bounds(table, by)), by).withColumn("bin", F.size(F.filter("bounds", lambda b: b < F.col("score")))).drop("bounds")
    over = Window.partitionBy(*by).orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    start = rows.groupBy(*by, "bin").agg(F.sum("m").alias("bm"), F.sum("q").alias("bq")).select(*by, "bin", F.coalesce(F.sum("bm").over(over), F.lit(0)).alias("m0"), F.coalesce(F.sum("bq").over(over), F.lit(0)).alias("q0"))
    inside = Window.partitionBy(*by, "bin").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    out = rows.join(F.broadcast(start), [*by, "bin"])
    return out.withColumns({"m_below": F.col("m0") + F.coalesce(F.sum("m").over(inside), F.lit(0)), "q_below": F.col("q0") + F.coalesce(F.sum("q").over(inside), F.lit(0))}).drop("m0", "q0", "bin")


def placements(ranked: DataFrame) -> DataFrame:
    """v10: share of non-members below a member at this score; v01: share of members above a non-member (ties: half)."""
    v10 = F.try_divide(F.col("q_below") + F.col("q") / 2, F.col("n_neg"))
    v01 = F.try_divide(F.col("n_pos") - F.col("m_below") - F.col("m") / 2, F.col("n_pos"))
    return ranked.withColumns({"v10": v10, "v01": v01})


def auc(scored: DataFrame, by: list[str]) -> DataFrame:
    """n_pos, n_neg, auc, se, lo, hi (placement-value variance) and p_half, the test of auc against one half."""
    p = placements(running(counts(scored, by), by))
    out = p.groupBy(*by).agg(F.max("n_pos").alias("n_pos"), F.max("n_neg").alias("n_neg"), (F.sum(F.col("m") * F.col("v10")) / F.max("n_pos")).alias("a"), F.sum(F.col("m") * F.col("v10") * F.col("v10")).alias("s10"), F.sum(F.col("q") * F.col("v01") * F.col("v01")).alias("s01"))
    var = lambda s, n: F.greatest(F.lit(0.0), F.try_divide(F.col(s) - F.col(n) * F.col("a") * F.col("a"), (F.col(n) - 1).cast("double"))) / F.col(n)
    out = out.where("n_pos > 0 AND n_neg > 0").withColumn("s", F.sqrt(var("s10", "n_pos") + var("s01", "n_neg")))
    out = out.withColumn("z", F.when(F.col("s") > 1e-9, (F.col("a") - 0.5) / F.col("s")))
    r = lambda c: F.round(c, 6)
    return out.select(*by, "n_pos", "n_neg", r(F.col("a")).alias("auc"), r(F.col("s")).alias("se"), r(F.greatest(F.lit(0.0), F.col("a") - Z95 * F.col("s"))).alias("lo"), r(F.least(F.lit(1.0), F.col("a") + Z95 * F.col("s"))).alias("hi"), r(F.expr(two_sided_p("z"))).alias("p_half"))


def compare(scored: DataFrame, first: str, second: str, by: list[str]) -> DataFrame:
    """Paired test of two methods' AUCs on the pieces that both score: difference, z and two-sided p."""
    return compare_all(scored.where(F.col("method").isin(first, second)), by, [(first, second)])


def compare_all(scored: DataFrame, by: list[str], pairs: list[tuple[str, str]]) -> DataFrame:
    keys = [*by, "method"]
    values = placements(running(counts(scored, keys), keys)).select(*keys, "score", "v10", "v01", "n_pos", "n_neg")
    rows = scored.select(*keys, "piece_id", "is_member", "score").join(values, [*keys, "score"]).withColumn("v", F.when(F.col("is_member"), F.col("v10")).otherwise(F.col("v01")))
    a, b = (rows.select(*by, "piece_id", "is_member", F.col("method").alias(f"method_{x}"), F.col("v").alias(f"v_{x}")) for x in "ab")
    wanted = F.broadcast(scored.sparkSession.createDataFrame(pairs, "method_a string, method_b string"))
    both = a.join(wanted, "method_a").join(b, [*by, "piece_id", "is_member", "method_b"])
    each = both.groupBy(*by, "method_a", "method_b", "is_member").agg(F.count(F.lit(1)).alias("n"), F.avg("v_a").alias("ma"), F.avg("v_b").alias("mb"), F.var_samp(F.col("v_a") - F.col("v_b")).alias("var"))
    out = each.groupBy(*by, "method_a", "method_b").agg(F.max(F.when(F.col("is_member"), F.col("ma") - F.col("mb"))).alias("d"), F.sum(F.col("var") / F.col("n")).alias("v"))
    out = out.withColumn("z", F.when(F.col("v") > 1e-18, F.col("d") / F.sqrt("v")))
    return out.select(*by, "method_a", "method_b", F.round("d", 6).alias("auc_diff"), F.round("z", 6).alias("z"), F.round(F.coalesce(F.expr(two_sided_p("z")), F.lit(1.0)), 6).alias("p"))


def holm(tests: DataFrame, by: list[str], p: str = "p") -> DataFrame:
    """Step-down adjusted p-values within `by` (a few comparisons each)."""
    order = Window.partitionBy(*by).orderBy(p, "method_a", "method_b")
    k = F.row_number().over(order)
    n = F.count(F.lit(1)).over(Window.partitionBy(*by))
    return tests.withColumn("_s", F.col(p) * (n - k + 1)).withColumn("p_holm", F.round(F.least(F.lit(1.0), F.max("_s").over(order.rowsBetween(Window.unboundedPreceding, 0))), 6)).drop("_s")


def roc(scored: DataFrame, by: list[str]) -> DataFrame:
    """fpr, tpr and threshold at each distinct score (decision: at least the threshold), and the point (0, 0)."""
    r = running(counts(scored, by), by).where("n_pos > 0 AND n_neg > 0")
    points = r.select(*by, F.col("score").alias("threshold"), ((F.col("n_neg") - F.col("q_below")) / F.col("n_neg")).alias("fpr"), ((F.col("n_pos") - F.col("m_below")) / F.col("n_pos")).alias("tpr"))
    zero = points.select(*by).distinct().select(*by, F.lit(None).cast("double").alias("threshold"), F.lit(0.0).alias("fpr"), F.lit(0.0).alias("tpr"))
    return points.unionByName(zero)


def tpr_at(points: DataFrame, by: list[str], alphas: tuple[float, ...] = ALPHAS) -> DataFrame:
    return points.groupBy(*by).agg(*(F.round(F.max(F.when(F.col("fpr") <= a, F.col("tpr"))), 6).alias(f"tpr_{round(a * 100)}") for a in alphas))


def pauc(points: DataFrame, by: list[str], alpha: float = 0.01) -> DataFrame:
    """Area for fpr up to alpha: raw, over alpha, and standardised to one half for chance and one for perfection."""
    order = Window.partitionBy(*by).orderBy("fpr", "tpr")
    seg = points.withColumns({"x0": F.lag("fpr").over(order), "y0": F.lag("tpr").over(order)}).where(F.col("x0").isNotNull() & (F.col("x0") < alpha))
    x1 = F.least(F.col("fpr"), F.lit(alpha))
    y1 = F.when(F.col("fpr") <= alpha, F.col("tpr")).otherwise(F.col("y0") + (F.col("tpr") - F.col("y0")) * (alpha - F.col("x0")) / (F.col("fpr") - F.col("x0")))
    area = seg.groupBy(*by).agg(F.sum((x1 - F.col("x0")) * (F.col("y0") + y1) / 2).alias("a"))
    low = alpha * alpha / 2
    return area.select(*by, F.round("a", 8).alias("pauc"), F.round(F.col("a") / alpha, 6).alias("pauc_share"), F.round(0.5 * (1 + (F.col("a") - low) / (alpha - low)), 6).alias("pauc_std"))


def folds(pieces: DataFrame, k: int = 5) -> DataFrame:
    """group_id, fold: whole groups, largest first, dealt to and fro over k folds. One row per group."""
    sizes = pieces.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"))
    r = F.row_number().over(Window.orderBy(F.desc("n"), "group_id")) - 1
    return sizes.withColumn("r", r).select("group_id", F.when(F.floor(F.col("r") / k) % 2 == 0, F.col("r") % k).otherwise(k - 1 - F.col("r") % k).cast("int").alias("fold"))


def np_thresholds(dev: DataFrame, by: list[str], alphas: tuple[float, ...] = ALPHAS) -> DataFrame:
    """tau per alpha: the (floor(alpha q) + 1)-th largest score of the development non-members, so at most alpha exceed it."""
    r = running(counts(dev.where("NOT is_member"), by), by).where("q > 0")
    above = F.col("n_neg") - F.col("q_below") - F.col("q")
    pick = r.withColumn("alpha", F.explode(F.array(*map(F.lit, alphas)))).withColumn("k", F.floor(F.round(F.col("alpha") * F.col("n_neg"), 9)) + 1)
    pick = pick.where((above < F.col("k")) & (F.col("k") <= above + F.col("q")))
    return pick.select(*by, "alpha", F.col("score").alias("tau"), F.col("n_neg").alias("n_dev"), (F.col("k") == 1).alias("coarse"))


def np_report(scored: DataFrame, folds_of: DataFrame, by: list[str], dev_folds: tuple[int, ...] = (0, 1), alphas: tuple[float, ...] = ALPHAS) -> DataFrame:
    """Thresholds from the development groups; detection and realised false-alarm rates on the others (strictly above)."""
    rows = scored.join(F.broadcast(folds_of), "group_id").withColumn("dev", F.col("fold").isin(*dev_folds))
    tau = np_thresholds(rows.where("dev"), by, alphas)
    hit = rows.where("NOT dev").join(F.broadcast(tau), by).withColumn("hit", (F.col("score") > F.col("tau")).cast("int"))
    share = lambda cond: F.round(F.avg(F.when(cond, F.col("hit"))), 6)
    return hit.groupBy(*by, "alpha", "tau", "n_dev", "coarse").agg(share(F.col("is_member")).alias("tpr"), share(~F.col("is_member")).alias("realised_fpr"))


def histogram(scored: DataFrame, by: list[str], width: float = 0.5) -> DataFrame:
    return scored.groupBy(*by, "is_member", F.floor(F.col("score") / width).cast("bigint").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def draw_sql(b: str = "b", stratum: str = "stratum", slot: str = "slot", size: str = "g", seed: int = 11) -> str:
    """SQL: which of `size` members a resample's slot takes, by two congruential steps in whole numbers; both engines read it."""
    x = f"(({b} * 1000003 + {stratum} * 7919 + {slot} * 104729 + {seed}) % {PRIME})"
    u = f"((({x} * 48271) % {PRIME} + 12345) * 69621 % {PRIME})"
    return f"({u} % {size})"


def bootstrap(scored: DataFrame, by: list[str], n_boot: int = 1000, seed: int = 11) -> DataFrame:
    """Percentile intervals of auc, tpr at 1 and 10 % and partial area by resampling inside group and class strata."""
    member = F.col("is_member").cast("bigint")
    groups = scored.select("group_id").where("group_id IS NOT NULL").distinct().withColumn("gno", F.row_number().over(Window.orderBy("group_id")))
    rows = scored.where("is_member IS NOT NULL").join(F.broadcast(groups), "group_id").withColumn("stratum", F.col("gno").cast("bigint") * 2 + member)
    stat = resamples.resampled(rows, by, n_boot, seed)
    ends = [(c, q, n) for c in resamples.FIGURES for q, n in ((0.025, "lo"), (0.975, "hi"))]
    return stat.groupBy(*by).agg(*(F.round(F.expr(f"percentile({c}, {q})"), 6).alias(f"{c}_{n}") for c, q, n in ends))


def partial_area(alpha: float = 0.01) -> str:
    """SQL: the area under one segment from (x0, y0) to (fpr, tpr) for fpr up to alpha."""
    return f"CASE WHEN x0 < {alpha} THEN (least(fpr, {alpha}) - x0) * (y0 + CASE WHEN fpr <= {alpha} THEN tpr ELSE y0 + (tpr - y0) * ({alpha} - x0) / (fpr - x0) END) / 2 ELSE 0e0 END"


def running_grouped(table: DataFrame, by: list[str]) -> DataFrame:
    """As running, where each group is one resample: its ordered scores fit one task."""
    over = Window.partitionBy(*by)
    below = over.orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    return table.withColumns({"n_pos": F.sum("m").over(over), "n_neg": F.sum("q").over(over), "m_below": F.coalesce(F.sum("m").over(below), F.lit(0)), "q_below": F.coalesce(F.sum("q").over(below), F.lit(0))}).where("n_pos > 0 AND n_neg > 0")


def poisson_bootstrap(scored: DataFrame, by: list[str], n_boot: int = 200, seed: int = 11, width: float = 1e-3) -> DataFrame:
    """Approximate intervals of auc at any size: Poisson weights on binned scores; rows times resamples are never built."""
    binned = scored.groupBy(*by, F.round(F.col("score") / width).alias("score")).agg(F.sum(F.col("is_member").cast("int")).alias("m"), F.sum((~F.col("is_member")).cast("int")).alias("q"))
    u = lambda tag, i: (F.pmod(F.xxhash64("score", i, F.lit(tag), F.lit(seed), *by), F.lit(1 << 40)) + 1) / float((1 << 40) + 2)
    normal = lambda tag, i: F.sqrt(-2 * F.ln(u(tag, i))) * F.cos(2 * 3.141592653589793 * u(tag + 1, i))
    spread = binned.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(n_boot - 1))))
    drawn = spread.withColumns({c: F.greatest(F.lit(0.0), F.round(F.col(c) + F.sqrt(F.col(c).cast("double")) * normal(t, F.col("b")))) for c, t in (("m", 1), ("q", 3))})
    keys = [*by, "b"]
    t = running_grouped(drawn, keys).withColumns({"fpr": (F.col("n_neg") - F.col("q_below")) / F.col("n_neg"), "tpr": (F.col("n_pos") - F.col("m_below")) / F.col("n_pos")})
    order = Window.partitionBy(*keys).orderBy("fpr", "tpr")
    t = t.withColumns({"x0": F.coalesce(F.lag("fpr").over(order), F.lit(0.0)), "y0": F.coalesce(F.lag("tpr").over(order), F.lit(0.0))})
    stat = t.groupBy(*keys).agg((F.sum(F.col("m") * (F.col("q_below") + F.col("q") / 2)) / F.max("n_pos") / F.max("n_neg")).alias("auc"), *(F.coalesce(F.max(F.when(F.col("fpr") <= a, F.col("tpr"))), F.lit(0.0)).alias(f"tpr_{round(a * 100)}") for a in ALPHAS), F.sum(F.expr(partial_area())).alias("pauc"))
    ends = [(c, q, n) for c in ("auc", "tpr_1", "tpr_5", "tpr_10", "pauc") for q, n in ((0.025, "lo"), (0.975, "hi"))]
    return stat.groupBy(*by).agg(*(F.round(F.expr(f"percentile({c}, {q})"), 6).alias(f"{c}_{n}") for c, q, n in ends))


def within_pairs(scored: DataFrame, pairs: DataFrame) -> DataFrame:
    """Share of pairs whose member outranks its non-member (ties: half), per method."""
    a = scored.select("method", F.col("piece_id").alias("mem_id"), F.col("score").alias("s_mem"))
    b = scored.select("method", F.col("piece_id").alias("non_id"), F.col("score").alias("s_non"))
    j = pairs.join(a, "mem_id").join(b, ["method", "non_id"])
    return j.groupBy("method").agg(F.count(F.lit(1)).alias("n_pairs"), F.round(F.avg(F.when(F.col("s_mem") > F.col("s_non"), 1.0).when(F.col("s_mem") == F.col("s_non"), 0.5).otherwise(0.0)), 6).alias("within_pair"))



def tpr_differences(report: DataFrame, by: list[str], pairs: list[tuple[str, str]]) -> DataFrame:
    """Absolute differences of two methods' detection rates at the same target rate of false alarms; `report` is np_report's."""
    wanted = F.broadcast(report.sparkSession.createDataFrame(pairs, "method_a string, method_b string"))
    a, b = (report.select(*by, "alpha", F.col("method").alias(f"method_{x}"), F.col("tpr").alias(f"tpr_{x}")) for x in "ab")
    return a.join(wanted, "method_a").join(b, [*by, "alpha", "method_b"]).select(*by, "alpha", "method_a", "method_b", F.round(F.abs(F.col("tpr_a") - F.col("tpr_b")), 6).alias("tpr_difference"), (F.col("tpr_a") > F.col("tpr_b")).alias("a_ahead"))
