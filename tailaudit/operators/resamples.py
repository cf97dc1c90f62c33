"""Resamples inside strata by numbers: a task draws some resamples of the packed scores, so rows times resamples are never built."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tailaudit.functions.split import PRIME

from .blocks import _pack, _unpack, trim

#: Draws that are made at once, and shares that the resamples are dealt in: each reads all scores, as a resample does.
SLICE, SHARES = 1 << 18, 64
RATES, AREA = (0.01, 0.10), 0.01
FIGURES = ("auc", "tpr_1", "tpr_10", "pauc")


def _mod(x: np.ndarray, n: int) -> np.ndarray:
    return x - x // np.uint64(n) * np.uint64(n)


def draws(b: int, stratum: int, first: int, last: int, size: int, seed: int) -> np.ndarray:
    """`metrics.draw_sql` of the slots from first to last, in arrays of whole numbers that hold every product."""
    x = _mod(np.arange(first, last, dtype=np.uint64) * np.uint64(104729) + np.uint64(b * 1000003 + stratum * 7919 + seed), PRIME)
    return _mod(_mod((_mod(x * np.uint64(48271), PRIME) + np.uint64(12345)) * np.uint64(69621), PRIME), size).astype(np.int64)


def figures(m: np.ndarray, q: np.ndarray) -> tuple[float, ...]:
    """auc, tpr at the rates and partial area of m members and q non-members at scores in descending order."""
    above_m, above_q = np.cumsum(m), np.cumsum(q)
    n_pos, n_neg = int(above_m[-1]), int(above_q[-1])
    twice = int(np.dot(m, 2 * (n_neg - above_q) + q))
    fpr = above_q[: int(np.searchsorted(above_q, max(*RATES, AREA) * n_neg + 1, "right")) + 1] / n_neg
    tpr = above_m[: len(fpr)] / n_pos
    at = [int(np.count_nonzero(fpr <= a)) for a in RATES]
    x0, y0 = np.append(0.0, fpr[:-1]), np.append(0.0, tpr[:-1])
    seg = x0 < AREA
    x0, y0, x, y = x0[seg], y0[seg], fpr[seg], tpr[seg]
    end = np.where(x <= AREA, y, y0 + (y - y0) * (AREA - x0) / np.where(x <= AREA, 1.0, x - x0))
    return twice / 2 / n_pos / n_neg, *(float(tpr[k - 1]) if k else 0.0 for k in at), float(((np.minimum(x, AREA) - x0) * (y0 + end) / 2).sum())


def _packed(keys: list[str], schema: pa.Schema):
    def run(rows: pa.Table) -> pa.Table:
        scores = rows.sort_by([("piece_id", "ascending"), ("score", "ascending")])["score"].to_numpy()
        out = [rows[k][:1].combine_chunks() for k in keys] + [pa.array([len(scores)], pa.int64()), pa.array([_pack(scores)], pa.binary())]
        return pa.table(out, schema=schema)

    return run


def _drawn(by: list[str], n_boot: int, seed: int, shares: int, schema: pa.Schema):
    def run(packed: pa.Table) -> pa.Table:
        packed = packed.sort_by("stratum")
        strata, sizes = packed["stratum"].to_pylist(), packed["g"].to_pylist()
        scores = np.concatenate([_unpack(d.as_py(), n, np.float64) for d, n in zip(packed["data"], sizes, strict=True)])
        distinct, code = np.unique(scores, return_inverse=True)
        del scores
        code, top = (len(distinct) - 1 - code).astype(np.int32), len(distinct)
        starts = np.cumsum([0, *sizes]).tolist()
        found: list[tuple] = []
        members = sum(n for s, n in zip(strata, sizes, strict=True) if s % 2)
        for b in range(packed["share"][0].as_py(), n_boot if 0 < members < starts[-1] else 0, shares):
            taken = []
            for member in (1, 0):
                own = np.empty(members if member else starts[-1] - members, np.int32)
                done = 0
                for stratum, size, start in zip(strata, sizes, starts, strict=False):
                    for first in range(0, size if stratum % 2 == member else 0, SLICE):
                        part = code[start + draws(b, stratum, first, min(size, first + SLICE), size, seed)]
                        own[done : done + len(part)] = part
                        done += len(part)
                taken.append(np.bincount(own, minlength=top))
            found.append((b, *figures(*taken)))
        columns = [pa.array(packed[k].to_pylist()[:1] * len(found), schema.field(k).type) for k in by]
        columns += [pa.array([f[i] for f in found], schema.field(len(by) + i).type) for i in range(1 + len(FIGURES))]
        del code, distinct
        trim()
        return pa.table(columns, schema=schema)

    return run


def resampled(rows: DataFrame, by: list[str], n_boot: int, seed: int) -> DataFrame:
    """by, b and the figures of each resample; rows have by, stratum (odd: members), piece_id and score."""
    from pyspark.sql.pandas.types import to_arrow_schema

    kinds = to_arrow_schema(rows.select(*by, "stratum").schema)
    packed = pa.schema([*kinds, ("g", pa.int64()), ("data", pa.binary())])
    drawn = pa.schema([*list(kinds)[:-1], ("b", pa.int64()), *((c, pa.float64()) for c in FIGURES)])
    names = dict(rows.dtypes)
    keys = [*by, "stratum"]
    told = ", ".join(f"{k} {names[k]}" for k in keys)
    strata = rows.select(*keys, "piece_id", "score").groupBy(*keys).applyInArrow(_packed(keys, packed), f"{told}, g bigint, data binary")
    shares = min(n_boot, SHARES)
    dealt = strata.withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))))
    figures_of = ", ".join([*(f"{k} {names[k]}" for k in by), "b bigint", *(f"{c} double" for c in FIGURES)])
    return dealt.groupBy(*by, "share").applyInArrow(_drawn(by, n_boot, seed, shares, drawn), figures_of)
