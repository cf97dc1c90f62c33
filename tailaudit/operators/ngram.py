"""The in-engine target model: a back-off trigram with interpolated smoothing, fitted on members' tokens.

A loss depends on (h2, h1, tok) alone, so tokens are first reduced to distinct trigrams with their member
counts; lower orders are sums of that table. Token rows meet the model in one join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import blocks
from .tokens import START

GRAM = ["h2", "h1", "tok"]


def loss_sql(w: str = "1e0") -> str:
    """SQL of the loss in micro-nats; both engines read it. w is the checkpoint's weight: passes over the members."""
    p1 = "((c1 + 1e-1) / (total + 1e-1 * (vocab + 1)))"
    p2 = f"(({w} * c2 + 2e0 * {p1}) / ({w} * d1 + 2e0))"
    p3 = f"(({w} * c3 + 2e0 * {p2}) / ({w} * d2 + 2e0))"
    return f"CAST(round(-ln({p3}) * 1000000) AS BIGINT)"


#: A token is frequent if it is at least one in so many of all; so there are at most as many frequent ones.
HEAD = 65_536


def _counted(rows: DataFrame, counts: DataFrame, key: str, total: Column) -> DataFrame:
    """rows joined with `counts` (one row per key) where a frequent key's rows stay where they are.

    The frequent keys, at most HEAD by their definition, are broadcast; any other row is dealt by its key. Rows of
    frequent keys take part in that exchange under keys of their own, spread and without a partner.
    """
    value = counts.columns[-1]
    often = F.col(value) * HEAD >= total
    head = F.broadcast(counts.where(often).withColumnRenamed(value, "_head"))
    spread = F.concat(F.lit("\0"), F.pmod(F.xxhash64(*GRAM), F.lit(4096)).cast("string"))
    out = rows.join(head, key, "left").withColumn("_key", F.when(F.col("_head").isNull(), F.col(key)).otherwise(spread))
    rest = counts.where(~often).select(F.col(key).alias("_key"), value)
    return out.join(rest, "_key", "left").withColumn(value, F.coalesce("_head", value)).drop("_key", "_head")


def fit(tokens: DataFrame | blocks.Lattice, train: str = "is_member") -> DataFrame | blocks.Model:
    """Every trigram of `tokens` with its counts among the rows where `train` holds: h2, h1, tok, c3, c2, c1, d2, d1, total, vocab.

    Rows with a null token or context are not counted. Said here rather than left to each join's inference, it also
    keeps the plans below the joins equal, so the trigrams are shuffled once. Of a lattice of texts, blocks get the same
    counts for the trigrams they have, and no table is made.
    """
    if isinstance(tokens, blocks.Lattice):
        if train != "is_member":
            raise ValueError("blocks count members")
        return blocks.fit(tokens)
    known = " AND ".join(f"{c} IS NOT NULL" for c in GRAM)
    grams = tokens.where(known).groupBy(*GRAM).agg(F.sum(F.when(F.expr(train), 1).otherwise(0)).alias("c3"))
    two = grams.groupBy("h1", "tok").agg(F.sum("c3").alias("c2"))
    one = two.groupBy("tok").agg(F.sum("c2").alias("c1"))
    after2 = grams.groupBy("h2", "h1").agg(F.sum("c3").alias("d2"))
    after1 = two.groupBy("h1").agg(F.sum("c2").alias("d1"))
    whole = one.agg(F.struct(F.sum("c1").alias("total"), F.sum(F.when(F.col("c1") > 0, 1).otherwise(0)).alias("vocab")).alias("w"))
    joined = grams.join(two, ["h1", "tok"]).join(after2, ["h2", "h1"])
    joined = _counted(_counted(joined, one, "tok", whole.scalar()["total"]), after1, "h1", whole.scalar()["total"])
    return joined.withColumn("w", whole.scalar()).withColumns({"total": F.col("w.total"), "vocab": F.col("w.vocab")}).drop("w")


def score(tokens: DataFrame | blocks.Lattice, model: DataFrame | blocks.Model, keep: str = "off > 0") -> DataFrame | blocks.Losses:
    """Token rows that are scored (chunk-initial ones are not), with nll_u. Rows that `keep` drops never reach the join.

    A lattice of texts is scored by its own model, block by block.
    """
    if isinstance(tokens, blocks.Lattice):
        if keep != "off > 0" or not isinstance(model, blocks.Model) or model.lattice is not tokens:
            raise ValueError("a lattice is scored whole, by the model fitted on it")
        return blocks.Losses(model)
    table = model.select(*GRAM, F.expr(loss_sql()).alias("nll_u"))
    return tokens.where(keep).join(table, GRAM)


def score_checkpoints(tokens: DataFrame, model: DataFrame, weights: list[float], keep: str = "off > 0") -> DataFrame:
    """As score, for several checkpoints at once: one join, one row per token and ckpt."""
    table = model.select(*GRAM, F.array(*(F.struct(F.lit(float(w)).alias("ckpt"), F.expr(loss_sql(f"{w:e}")).alias("nll_u")) for w in weights)).alias("l"))
    rows = tokens.where(keep).join(table, GRAM)
    return rows.withColumn("x", F.explode("l")).select(*[c for c in rows.columns if c != "l"], "x.ckpt", "x.nll_u")


def reversed_contexts(tokens: DataFrame) -> DataFrame:
    """The same tokens read from right to left inside each chunk; off counts from the chunk's end."""
    by = Window.partitionBy("piece_id", "chunk").orderBy("pos")
    back = Window.partitionBy("piece_id", "chunk").orderBy(F.desc("pos"))
    return tokens.withColumns({"h1": F.coalesce(F.lead("tok", 1).over(by), F.lit(START)), "h2": F.coalesce(F.lead("tok", 2).over(by), F.lit(START)), "off": F.row_number().over(back) - 1})


def sampled(losses: DataFrame, draws: int, seed: int) -> DataFrame:
    """nll_u as generation-only access would estimate it: hits among `draws` hash-seeded draws, smoothed."""
    p = F.exp(-F.col("nll_u") / 1e6)
    one = lambda i: (F.pmod(F.xxhash64("piece_id", "pos", i, F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)) < p
    hits = F.size(F.filter(F.sequence(F.lit(1), F.lit(draws)), one))
    return losses.withColumn("nll_u", F.round(-F.ln((hits + 0.5) / (draws + 1)) * 1_000_000).cast("bigint"))
