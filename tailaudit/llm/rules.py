"""Quality rules: text statistics, fixed base rules and a learned ordered decision list, in DataFrame functions only.

`learn` covers the rejected class sequentially: each rule is grown condition by condition on two thirds of the
labelled rows (information gain over quantile cut points), pruned on the other third, kept if it is precise
there, and its rows are set aside before the next. All counts are Spark aggregates of a handful of rows each.
`Rules.verdict` is an ordered conditional expression.

Defined results: null or blank text has no words and so fails the base rules; unlabelled tables give an empty
list, which keeps everything; several labels of one document count by their mean (ties: keep).
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, cut, drop_cut, zero_if_null

# Fixed values of the base rules.
SYMBOLS = "#*$%&|<>"
WINDOW, LEAST_WORDS, MOST_REPEATED_PERCENT = 8, 20, 30
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
#: Features that rules may test, as SQL over the statistics.
FEATURES = {
    "symbol_share": "n_symbols / greatest(word_chars, 1)",
    "repeat_share": "n_repeat_words / greatest(n_words, 1)",
    "dup_line_share": "n_dup_lines / greatest(n_lines, 1)",
    "word_length": "word_chars / greatest(n_words, 1)",
    "upper_share": "n_upper / greatest(word_chars, 1)",
    "mark_share": "n_marks / greatest(word_chars, 1)",
    "distinct_share": "n_distinct / greatest(n_words, 1)",
    "log_words": "ln(1 + n_words)",
}


def _removed(text: Column, letters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, letters, ""))


def _repeated_words(hashes: Column, window: int) -> Column:
    """Words covered by windows whose hash occurs twice or more, from the windows' hashes in order."""
    pairs = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    bind = lambda value, f: F.element_at(F.transform(F.array(value), f), 1)
    places = F.array_sort(F.transform(bind(pairs, lambda s: F.filter(s, lambda x, j: F.coalesce(F.get(s, j - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, j + 1)["h"] == x["h"], F.lit(False)))), lambda x: x["i"]))
    steps = bind(places, lambda p: F.transform(p, lambda v, j: F.least(F.lit(window), F.coalesce(F.get(p, j + 1) - v, F.lit(window)))))
    return F.aggregate(steps, F.lit(0).cast("bigint"), lambda a, x: a + x)


def statistics(docs: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """Adds the statistics of the whole text to each row; the row's other columns stay, but for clashing names."""
    body = zero_if_null(F.col(text))
    own = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_marks", "n_distinct")
    out = docs.drop(*(c for c in docs.columns if c.lower() in own and c != text))
    out = out.withColumns({"_words": F.filter(F.split(body, SPACES), lambda w: w != ""), "_lines": F.filter(F.split(body, "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))})
    out = out.withColumns({"n_words": F.size("_words").cast("bigint"), "_hashes": F.transform("_words", lambda w: F.xxhash64(w))})
    starts = F.when(F.col("n_words") >= window, F.sequence(F.lit(1), F.col("n_words").cast("int") - (window - 1))).otherwise(F.array().cast("array<int>"))
    out = out.withColumn("_windows", F.transform(starts, lambda i: F.xxhash64(F.slice("_hashes", i, F.lit(window)))))
    out = out.withColumn("_distinct", F.size(F.array_distinct("_windows")))
    return out.withColumns(
        {
            "word_chars": F.length(F.translate(body, " \t\n\x0b\x0c\r", "")).cast("bigint"),
            "n_symbols": _removed(body, SYMBOLS).cast("bigint"),
            "n_lines": F.size("_lines").cast("bigint"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("bigint"),
            "n_repeat_words": F.when(F.col("_distinct") < F.size("_windows"), _repeated_words(F.col("_windows"), window)).otherwise(F.lit(0).cast("bigint")),
            "n_upper": _removed(body, "ABCDEFGHIJKLMNOPQRSTUVWXYZ").cast("bigint"),
            "n_marks": _removed(body, "!?").cast("bigint"),
            "n_distinct": F.size(F.array_distinct("_hashes")).cast("bigint"),
        }
    ).drop("_words", "_lines", "_hashes", "_windows", "_distinct")


def base_failed() -> Column:
    return (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED_PERCENT * F.col("n_words"))


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    cut: float

    def column(self) -> Column:
        value = F.expr(FEATURES[self.feature])
        return value > self.cut if self.above else value <= self.cut

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.cut:.6g}"


def _all(conditions: list[Condition]) -> Column:
    return reduce(lambda a, b: a & b, (c.column() for c in conditions), F.lit(True))


@dataclass(frozen=True)
class Rules:
    """An ordered list of conjunctions; a row that one of them covers is rejected, any other kept."""

    rules: tuple[tuple[Condition, ...], ...] = ()

    def verdict(self) -> Column:
        out = None
        for r in self.rules:
            out = (F if out is None else out).when(_all(list(r)), F.lit(False))
        return F.lit(True) if out is None else out.otherwise(F.lit(True))

    def __str__(self) -> str:
        return "\n".join(["reject if " + " and ".join(map(str, r)) for r in self.rules] + ["keep"])


def labelled(docs: DataFrame, labels: DataFrame, label: str, most: int) -> DataFrame:
    """At most about `most` labelled documents (doc_id, text, label), chosen by a hash of doc_id; the bound makes the broadcast safe."""
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg((F.avg(F.col(label)) >= 0.5).cast("int").alias("label"))
    total = max(1, labels.count())
    share = min(1.0, most / total)
    chosen = known.where(F.pmod(F.xxhash64(F.lit("fit"), "doc_id"), F.lit(1_000_000)) < int(share * 1_000_000))
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")


def learn(docs: DataFrame, labels: DataFrame, label: str = "quality", most: int = 20_000, most_rules: int = 8, most_conditions: int = 3, cuts: int = 64, precision: float = 0.95) -> Rules:
    """Fits the list on at most about `most` labelled rows (the documented bound of the fit)."""
    table = cut(statistics(labelled(docs, labels, label, most)).select("label", *STATS, "n_lines", "n_upper", "n_marks", "n_distinct", (F.pmod(F.xxhash64("doc_id", F.lit("prune")), F.lit(3)) == 0).alias("prune")))
    try:
        return _cover(table.where(~base_failed()), most_rules, most_conditions, cuts, precision)
    finally:
        drop_cut(table)


def _cover(rows: DataFrame, most_rules: int, most_conditions: int, cuts: int, precision: float) -> Rules:
    share = [i / cuts for i in range(1, cuts)]
    grid = rows.agg(*(F.percentile_approx(F.expr(sql), share, 2000).alias(name) for name, sql in FEATURES.items())).first()
    grid = {name: sorted(set(grid[name] or [])) for name in FEATURES}
    if not any(grid.values()):
        return Rules()
    rules: list[tuple[Condition, ...]] = []
    left = rows
    for _ in range(most_rules):
        rule: list[Condition] = []
        while len(rule) < most_conditions:
            found = _best(left.where(~F.col("prune") & _all(rule)), grid)
            if found is None:
                break
            rule.append(found[0])
            if found[1] == 0:
                break
        rule = _pruned(left.where("prune"), rule, precision)
        if not rule:
            break
        rules.append(tuple(rule))
        left = left.where(~_all(rule))
    return Rules(tuple(rules))


def _best(rows: DataFrame, grid: dict[str, list[float]]) -> tuple[Condition, int] | None:
    """The condition of most information gain for the rejected class, and how many kept rows it covers."""
    def bin_of(name: str) -> Column:
        value = F.expr(FEATURES[name])
        return F.struct(F.lit(name).alias("f"), F.size(F.filter(F.array(*map(F.lit, grid[name])), lambda c: value > c)).alias("b"))

    bins = [bin_of(n) for n in grid if grid[n]]
    counts = rows.select("label", F.explode(F.array(*bins)).alias("x")).groupBy("x.f", "x.b").agg(F.sum(1 - F.col("label")).alias("bad"), F.sum("label").alias("good")).collect()
    best, most = None, 0.0
    for name, points in grid.items():
        own = {r["b"]: (r["bad"], r["good"]) for r in counts if r["f"] == name}
        bad, good = (sum(v[i] for v in own.values()) for i in (0, 1))
        if not bad or not good:
            continue
        before, low = math.log2(bad / (bad + good)), [0, 0]
        for b, point in enumerate(points):
            low = [low[i] + own.get(b, (0, 0))[i] for i in (0, 1)]
            for above, (p, n) in ((False, low), (True, (bad - low[0], good - low[1]))):
                if p and (gain := p * (math.log2(p / (p + n)) - before)) > most + 1e-9:
                    best, most = (Condition(name, above, float(point)), n), gain
    return best


def _pruned(rows: DataFrame, rule: list[Condition], precision: float) -> list[Condition]:
    """The prefix of the rule that does best on the pruning rows; empty if none is precise enough."""
    if not rule:
        return []
    sums = [F.sum(F.when(_all(rule[: k + 1]), value).otherwise(0)) for k in range(len(rule)) for value in (1 - F.col("label"), F.col("label"))]
    got = rows.agg(*(s.alias(f"s{i}") for i, s in enumerate(sums))).first()
    scored = [((p - n) / (p + n), -k, k) for k in range(len(rule)) if (p := got[2 * k] or 0) + (n := got[2 * k + 1] or 0) and p / (p + n) >= precision]
    return rule[: max(scored)[2] + 1] if scored else []


def judge(docs: DataFrame, rules: Rules) -> DataFrame:
    """Adds statistics, base_failed and kept."""
    return statistics(docs).withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & rules.verdict())
