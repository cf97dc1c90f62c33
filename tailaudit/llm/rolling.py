"""Vectorised rolling hashes and content-chosen anchors.

Range hashes are polynomials modulo 2**64 taken from one running sum, so the hash of any range costs two look-ups;
every value passes a finaliser. They choose anchors and make shingles of a few words; contents are never called equal
by them alone. Words and blocks are hashed by 128-bit hashes of their bytes.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
# Fixed odd multipliers (and so invertible modulo 2**64) of the two polynomial hashes.
BASES = (0x9E3779B97F4A7C15 | 1, 0xD1B54A32D192ED03 | 1)
BYTE_VALUES = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.int64).view(U)


_KEPT: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """At least n + 1 powers of the base and of its inverse; kept by the process, doubled when too short."""
    kept = _KEPT.get(base)
    if kept is None or len(kept[0]) <= n:
        size = 1 << max(16, n.bit_length())
        with np.errstate(over="ignore"):
            kept = tuple(np.concatenate([[U(1)], np.cumprod(np.full(size, U(b)))]) for b in (base, pow(base, -1, 2**64)))
        _KEPT[base] = kept
    return kept


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> U(32))
        x = x * U(0xD6E8FEB86659FD93)
        x = x ^ (x >> U(32))
        x = x * U(0xD6E8FEB86659FD93)
        return x ^ (x >> U(32))


class Ranges:
    """Hashes of ranges [start, end) of a sequence of 64-bit values."""

    def __init__(self, values: np.ndarray, which: int = 0):
        power, self.inverse = _powers(BASES[which], len(values))
        with np.errstate(over="ignore"):
            self.sums = np.concatenate([[U(0)], np.cumsum(values * power[: len(values)])])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return mix((self.sums[end] - self.sums[start]) * self.inverse[start] + (end - start).astype(U))


def word_values(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit values of each word, the halves of a 128-bit hash of its bytes."""
    from xxhash import xxh3_128_digest

    both = np.frombuffer(b"".join(map(xxh3_128_digest, text.split())), U).reshape(-1, 2)
    return both[:, 0].copy(), both[:, 1].copy()


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each window of `width` neighbours."""
    out, size = x, 1
    while size * 2 <= width:
        out = np.minimum(out[: len(out) - size], out[size:])
        size *= 2
    return np.minimum(out[: len(x) - width + 1], out[width - size : width - size + len(x) - width + 1])


def anchors(values: np.ndarray, window: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None:
    """The anchors of one sequence: each window of `window` values picks the least-hashed of its k-grams, ties the first.

    Neighbouring windows that pick the same place form a block. Returns, per block, the k-gram's hash, the first and
    last window and the k-gram's place; None for a sequence shorter than a window. Half of a hash decides, whatever
    the sequence's length, so equal windows always pick alike.
    """
    n = len(values)
    if n < window:
        return None
    power, inverse = _powers(BASES[0], n)
    with np.errstate(over="ignore"):
        sums = np.concatenate([[U(0)], np.cumsum(values * power[:n])])
        gram = mix((sums[k:] - sums[:-k]) * inverse[: n - k + 1])
    low = U(0xFFFFFFFF)
    chosen = (sliding_min((gram & ~low) | np.arange(n - k + 1, dtype=U), window - k + 1) & low).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], chosen[1:] != chosen[:-1]]))
    last = np.concatenate([first[1:], [len(chosen)]]) - 1
    place = chosen[first]
    return gram[place], first, last, place
