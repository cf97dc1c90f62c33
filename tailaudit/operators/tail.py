"""Aggregates of losses per piece: tail means, windowed percentiles, segments, hierarchical cues, baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tailaudit.functions import split

from . import blocks
from .tokens import PIECES

KS = (32, 64, 96, 128)
WINDOWS = ((16, 8), (32, 16), (64, 32))
STRUCT = "tclass <> 'content'"


def top_k(losses: DataFrame, ks: tuple[int, ...] = KS, by: tuple[str, ...] = ("piece_id",), prefix: str = "top") -> DataFrame:
    """Mean of the k largest losses per piece, in whole micro-nats, for every k in one pass. Only max(ks) rows a piece and task are shuffled."""
    order = Window.partitionBy(*by).orderBy(F.desc("nll_u"), "pos")
    ranked = losses.select(*by, "nll_u", "pos").withColumn("r", F.row_number().over(order)).where(F.col("r") <= max(ks))
    return ranked.groupBy(*by).agg(*((F.floor(F.sum(F.when(F.col("r") <= k, F.col("nll_u"))) / F.sum(F.when(F.col("r") <= k, 1))) / 1e6).alias(f"{prefix}{k}") for k in ks))


def class_tails(losses: DataFrame, ks: tuple[int, ...] = KS, content_k: int = 64) -> DataFrame:
    """top_k of the structural losses for every k, and of the others for content_k, from one pass over the losses.

    Which of equal losses is taken does not change a mean. Positions are not read, so that this and `baselines` need the
    same columns of the token rows, which are then dealt to the model once for both.
    """
    order = Window.partitionBy("piece_id", "_s").orderBy(F.desc("nll_u"))
    ranked = losses.select("piece_id", F.expr(STRUCT).alias("_s"), "nll_u").withColumn("r", F.row_number().over(order)).where(F.col("r") <= max(*ks, content_k))
    mean = lambda cond: F.floor(F.sum(F.when(cond, F.col("nll_u"))) / F.sum(F.when(cond, 1))) / 1e6
    return ranked.groupBy("piece_id").agg(*(mean(F.col("_s") & (F.col("r") <= k)).alias(f"top{k}") for k in ks), mean(~F.col("_s") & (F.col("r") <= content_k)).alias(f"content{content_k}"))


def windowed(losses: DataFrame, windows: tuple[tuple[int, int], ...] = WINDOWS, q: float = 0.95) -> DataFrame:
    """The largest q-percentile over sliding windows (width, hop) of a piece's losses in order; one column each.

    Each loss goes to the windows that cover it; a piece shorter than a window is one window.
    """
    by = Window.partitionBy("piece_id")
    rows = losses.select("piece_id", "pos", "nll_u").withColumns({"j": F.row_number().over(by.orderBy("pos")) - 1, "n": F.count(F.lit(1)).over(by)})
    parts = []
    for i, (w, hop) in enumerate(windows):
        last = F.greatest(F.lit(0), F.floor((F.col("n") - w) / hop))
        low = F.greatest(F.lit(0), F.ceil((F.col("j") - w + 1) / hop))
        high = F.least(F.floor(F.col("j") / hop), last)
        covers = F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<bigint>"))
        parts.append(F.transform(covers, _window_of(i)))
    spread = rows.select("piece_id", "nll_u", F.explode(F.concat(*parts)).alias("x")).select("piece_id", "nll_u", "x.which", "x.s")
    each = spread.groupBy("piece_id", "which", "s").agg(F.expr(f"percentile(nll_u, {q})").alias("p"))
    return each.groupBy("piece_id").agg(*(F.max(F.when(F.col("which") == i, F.col("p") / 1e6)).alias(f"p95_{w}") for i, (w, _) in enumerate(windows)))


def _window_of(which: int):
    return lambda s: F.struct(F.lit(which).alias("which"), s.alias("s"))


def chunk_p95(losses: DataFrame) -> DataFrame:
    each = losses.groupBy("piece_id", "chunk").agg(F.expr("percentile(nll_u, 0.95)").alias("p"))
    return each.groupBy("piece_id").agg(F.max(F.col("p") / 1e6).alias("hier_chunk_p95"))


def bar_top(losses: DataFrame, tokens: DataFrame, k: int = 8) -> DataFrame:
    """Mean of the k bars with the largest mean loss; a bar runs from one bar token to the next."""
    order = Window.partitionBy("piece_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    bars = tokens.select("piece_id", "pos", F.sum(F.when(F.col("tclass") == "bar", 1).otherwise(0)).over(order).alias("bar"))
    mean = losses.select("piece_id", "pos", "nll_u").join(bars, ["piece_id", "pos"]).groupBy("piece_id", "bar").agg(F.sum("nll_u").alias("s"), F.count(F.lit(1)).alias("c"))
    ranked = mean.withColumn("m", F.col("s") / F.col("c")).withColumn("r", F.row_number().over(Window.partitionBy("piece_id").orderBy(F.desc("m"), "bar"))).where(F.col("r") <= k)
    return ranked.groupBy("piece_id").agg((F.avg("m") / 1e6).alias("hier_bar_top"))


def equal_n(losses: DataFrame, segments: int = 8, k: int = 64) -> DataFrame:
    """Tail mean over the same number of losses from each of `segments` equal spans of a piece."""
    by = Window.partitionBy("piece_id").orderBy("pos")
    cut = losses.select("piece_id", "pos", "nll_u").withColumn("seg", F.ntile(segments).over(by))
    few = cut.withColumn("i", F.row_number().over(Window.partitionBy("piece_id", "seg").orderBy("pos"))).where(F.col("i") <= k // segments)
    return top_k(few, (k,), prefix="equal")


def lengths(tokens: DataFrame) -> DataFrame:
    s = F.expr(STRUCT)
    return tokens.groupBy(*PIECES).agg(F.count(F.lit(1)).alias("n_tok"), F.sum(s.cast("int")).alias("n_struct"), F.sum((F.col("tclass") == "bar").cast("int")).alias("n_bar")).withColumn("density", density())


def density():
    return (F.col("n_tok") - F.col("n_struct")) / F.greatest(F.col("n_bar"), F.lit(1))


def baselines(losses: DataFrame) -> DataFrame:
    """Mean over all tokens, over structural ones, perplexity and the number of scored structural tokens."""
    s = F.expr(STRUCT)
    mean = lambda cond: F.floor(F.sum(F.when(cond, F.col("nll_u"))) / F.sum(F.when(cond, 1))) / 1e6
    out = losses.groupBy("piece_id").agg(mean(F.lit(True)).alias("global_mean"), mean(s).alias("struct_mean"), F.sum(s.cast("int")).alias("n_scored"))
    return out.withColumn("perplexity", F.exp("global_mean"))


def piece_stat(tokens: DataFrame | blocks.Lattice, losses: DataFrame | blocks.Losses, cues: bool = False, backward: DataFrame | None = None) -> DataFrame:
    """One row per piece: lengths, baselines and tails; with cues also windowed and hierarchical features (of token rows)."""
    if isinstance(losses, blocks.Losses):
        if cues or losses.model.lattice is not tokens:
            raise ValueError("cues need token rows; losses are of the same lattice")
        return _block_stat(losses, KS, 64)
    parts = [baselines(losses), class_tails(losses)]
    if cues:
        structural = losses.where(STRUCT)
        parts += [windowed(structural), chunk_p95(structural), bar_top(structural, tokens)]
        if backward is not None:
            parts.append(top_k(backward.where(STRUCT), (64,), prefix="rev"))
    out = lengths(tokens)
    for p in parts:
        out = out.join(p, "piece_id", "left")
    return out.withColumn("noise", F.expr(split.noise()))


def text_stat(texts: DataFrame, ks: tuple[int, ...] = KS, content_k: int = 64) -> DataFrame:
    """As piece_stat without cues, of pieces with a text, by blocks."""
    return _block_stat(blocks.Losses(blocks.fit(blocks.Lattice(texts))), ks, content_k)


def _block_stat(losses: blocks.Losses, ks: tuple[int, ...], content_k: int) -> DataFrame:
    rows = losses.statistics(ks, content_k)
    own = rows.select(*PIECES, "n_tok", "n_struct", "n_bar", density().alias("density"), blocks.mean("all").alias("global_mean"), blocks.mean("struct_scored").alias("struct_mean"), F.when(F.col("n_all") > 0, F.col("n_struct_scored")).alias("n_scored"), *(blocks.mean(f"top{k}").alias(f"top{k}") for k in ks), blocks.mean(f"content{content_k}").alias(f"content{content_k}"))
    return own.withColumn("perplexity", F.exp("global_mean")).withColumn("noise", F.expr(split.noise()))


def scores(stat: DataFrame, methods: dict[str, str]) -> DataFrame:
    """Long form: piece_id, group_id, is_member, n_struct, density, method, score; rows without a score are left out."""
    pairs = F.array(*(F.struct(F.lit(m).alias("method"), F.expr(sql).cast("double").alias("score")) for m, sql in methods.items()))
    return stat.select("piece_id", "group_id", "is_member", "n_struct", "density", F.explode(pairs).alias("x")).select("piece_id", "group_id", "is_member", "n_struct", "density", "x.method", F.round("x.score", 6).alias("score")).where("score IS NOT NULL AND n_struct > 0")
