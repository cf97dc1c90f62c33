"""Deterministic splits and noise by whole-number arithmetic, as SQL that both engines read."""

from __future__ import annotations

# The corpus has 1,276 pieces, of which 962 train, 137 validate and 177 test.
PIECES, TRAIN, VALIDATE = 1276, 962, 137
PRIME = 2147483647


def bucket(piece: str = "piece_id", seed: int = 104729) -> str:
    return f"(({piece} * 7919 + {seed}) % {PIECES})"


def is_member(piece: str = "piece_id", seed: int = 104729) -> str:
    return f"({bucket(piece, seed)} < {TRAIN})"


def split(piece: str = "piece_id", seed: int = 104729) -> str:
    b = bucket(piece, seed)
    return f"(CASE WHEN {b} < {TRAIN} THEN 'train' WHEN {b} < {TRAIN + VALIDATE} THEN 'val' ELSE 'test' END)"


def noise(piece: str = "piece_id", seed: int = 7) -> str:
    """Uniform noise in [0, 1) from a multiplicative-congruential step."""
    return f"(((({piece} % {PRIME}) * 48271 + {seed} * 69621) % {PRIME}) / {PRIME}e0)"
