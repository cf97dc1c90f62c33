"""The normal distribution's tail, which the engine lacks, as an expression of built-in functions."""

from __future__ import annotations

# Chebyshev coefficients of a published fit of the complementary error function (relative error about 1.2e-7).
ERFC = (-1.26551223, 1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277)


def two_sided_p(z: str) -> str:
    """SQL: the probability that a standard normal lies further from 0 than `z` (an SQL double); both engines read it."""
    x = f"(abs({z}) / 1.4142135623730951)"
    t = f"(1.0 / (1.0 + 0.5 * {x}))"
    poly = repr(ERFC[-1])
    for c in reversed(ERFC[:-1]):
        poly = f"({c!r} + {t} * {poly})"
    return f"({t} * exp(-{x} * {x} + {poly}))"
