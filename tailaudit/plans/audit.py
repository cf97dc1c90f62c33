"""An audit from tables to scores: tokens, target model, losses, per-piece statistics, scores and views."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailaudit.operators import blocks, debias, ngram, tail, tokens
from tailaudit.sources.tables import load, spread

METHODS = {"global_mean": "global_mean", "struct_mean": "struct_mean", "struct_tail_64": "top64", "content_only_64": "content64", "random": "noise"}


def texts_of(spark: SparkSession, sf_dir: str, seed: int = 104729) -> DataFrame:
    """The documents as pieces with their text."""
    return tokens.pieces(spread(load(spark, sf_dir, "documents").select("doc_id", "text", "source")), "doc_id", "source", seed)


def lattice_of(spark: SparkSession, sf_dir: str, length: int = 1024, seed: int = 104729) -> blocks.Lattice:
    """The documents' tokens as tokens_of has them, for operators that read them by blocks; no token rows are made."""
    return blocks.Lattice(texts_of(spark, sf_dir, seed), "text", length)


def tokens_of(spark: SparkSession, sf_dir: str, rep: str, length: int | None = None, seed: int = 104729) -> DataFrame:
    """Token rows of one representation: documents, chars, events, orders or conversations."""
    if rep == "documents":
        return tokens.text_lattice(texts_of(spark, sf_dir, seed), length=length or 1024)
    if rep == "chars":
        return tokens.characters(tokens.pieces(spread(load(spark, sf_dir, "documents").select("doc_id", "text", "source")), "doc_id", "source", seed), length=length or 2048)
    if rep == "events":
        return tokens.event_lattice(load(spark, sf_dir, "events"), length or 1024, seed)
    if rep == "orders":
        return tokens.order_lattice(load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem"), length or 1024, seed)
    if rep == "conversations":
        return tokens.conversation_lattice(load(spark, sf_dir, "conversations"), length or 1024, seed)
    raise ValueError(f"no representation {rep}")


@dataclass
class Audit:
    """The frames of one audit; each is a plan, computed when used. Documents without cues are a lattice with its own model and losses."""

    tokens: DataFrame | blocks.Lattice
    model: DataFrame | blocks.Model
    losses: DataFrame | blocks.Losses
    stat: DataFrame

    def scores(self, methods: dict[str, str] | None = None) -> DataFrame:
        return tail.scores(self.stat, methods or METHODS)

    def pairs(self) -> DataFrame:
        return debias.nearest_members(self.stat)

    def views(self, methods: dict[str, str] | None = None) -> DataFrame:
        """The slopes are stored: their sums may end in other digits when worked out again, and a rounded residual with them."""
        from .storage import cut

        scores = self.scores(methods)
        return debias.views(scores, self.pairs(), debias.apply(scores, cut(debias.fit(scores))))


def audit(spark: SparkSession, sf_dir: str, rep: str = "documents", cues: bool = False, seed: int = 104729, stored: bool = True) -> Audit:
    """`stored` writes the per-piece statistics (never the losses) once, since most reports read them several times."""
    from .storage import cut

    # Only the cues read the token rows of documents; without them their blocks score themselves.
    toks = lattice_of(spark, sf_dir, seed=seed) if rep == "documents" and not cues else tokens_of(spark, sf_dir, rep, seed=seed)
    model = ngram.fit(toks)
    losses = ngram.score(toks, model)
    backward = None
    if cues:
        turned = ngram.reversed_contexts(toks)
        backward = ngram.score(turned, ngram.fit(turned))
    stat = tail.piece_stat(toks, losses, cues, backward)
    return Audit(toks, model, losses, cut(stat) if stored else stat)


def rounded(df: DataFrame, *columns: str, places: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(F.col(c).cast("double"), places) for c in columns})
