"""Substring dedup by a distributed merge sort of suffixes that never compares a known prefix again.

Suffixes start at the anchors that windows of 200 bytes choose by content (a sparse suffix array); blocks around
unique anchors cannot repeat and are left out, equal blocks are sorted twice at most. Each task sorts its suffixes
into a run; runs are exchanged front-coded (shared prefix length and remainder) by ranges of the suffixes' first bytes
and merged by a loser tree that carries the lengths of common prefixes, so that bytes known to be equal are never
compared again.

The merged order's common prefixes decide: a window that starts e bytes before its anchor repeats if and only if
another suffix shares at least 200 - e bytes with its own and the e bytes before both anchors agree. Suffixes fall
into classes where a common prefix is shorter than 200 - e, the bytes before them, sorted from the anchor backwards,
into classes where theirs is shorter than e; windows of one class in both are equal. The verdict on a block goes to
all its copies.

An anchor with over MOST distinct blocks is narrowed first (`repeats.narrowed`), so no task holds an unbounded group.

Defined results: null and empty texts have no bytes; matches never cross documents; texts shorter than a window lose
nothing; texts of any length are taken whole, in the memory of one task each; repeated rows repeat each other; an
empty table gives an empty table; further columns, whatever their names, are ignored.
"""

from __future__ import annotations

import hashlib
import struct
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import repeats
from .common import cut, drop_cut, release

WINDOW, K, MOST = 200, 60, 20_000
RUN_BYTES, RANGE_BYTES, SAMPLE_ROWS, EVERY = 24 << 20, 4 << 20, 20_000, 16
HEAD = struct.Struct("<IIHHB16s")  # shared prefix, remainder, bytes before the anchor, offsets of a core, copy, block
OVERHEAD = HEAD.size
Entry = tuple[bytes, bytes, int, int, bytes]  # suffix, bytes before the anchor, offsets of a core, copy, block


def shared(a: bytes, b: bytes, known: int = 0) -> int:
    """Length of the common prefix of a and b, of which `known` bytes need no look."""
    end = min(len(a), len(b))
    step = 16
    while known + step <= end and a[known : known + step] == b[known : known + step]:
        known += step
        step *= 2
    low, high = known, min(end, known + step)
    while low < high:
        middle = (low + high + 1) // 2
        if a[low:middle] == b[low:middle]:
            low = middle
        else:
            high = middle - 1
    return low


def front_code(rows: list[Entry]) -> bytes:
    """A sorted run: each suffix as its shared prefix with the last one and the rest."""
    out, last = [], b""
    for suffix, before, wide, copy, block in rows:
        n = shared(last, suffix)
        out += (HEAD.pack(n, len(suffix) - n, len(before), wide, copy, block), suffix[n:], before)
        last = suffix
    return b"".join(out)


def decode_run(blob: bytes) -> Iterator[tuple]:
    """Common prefix with the one before, and the entry; of each entry of a run."""
    at, last = 0, b""
    while at < len(blob):
        n, rest, before, wide, copy, block = HEAD.unpack_from(blob, at)
        at += HEAD.size
        last = last[:n] + blob[at : at + rest]
        at += rest
        yield n, last, blob[at : at + before], wide, copy, block
        at += before


class LoserTree:
    """Merges sorted runs. Each run's head carries its common prefix with the last winner; of two heads the one
    that shares more with it is the smaller, and only where both share equally much are bytes compared, from there on."""

    def __init__(self, runs: list[Iterator[tuple]]):
        self.runs = runs
        self.size = 1
        while self.size < max(1, len(runs)):
            self.size *= 2
        self.heads: list[tuple | None] = [None] * self.size
        self.lcp = [0] * self.size
        self.losers = [0] * self.size
        for i, run in enumerate(runs):
            self.heads[i] = next(run, None)
        self.winner = self._build(1)

    def _build(self, node: int) -> int:
        if node >= self.size:
            return node - self.size
        return self._play(node, self._build(2 * node), self._build(2 * node + 1))

    def _play(self, node: int, a: int, b: int) -> int:
        """Leaves the loser at the node, with its common prefix with the winner; returns the winner."""
        x, y = self.heads[a], self.heads[b]
        if y is None or x is None:
            win, lose = (a, b) if y is None else (b, a)
        elif self.lcp[a] != self.lcp[b]:
            win, lose = (a, b) if self.lcp[a] > self.lcp[b] else (b, a)
        else:
            n = shared(x[1], y[1], self.lcp[a])
            win, lose = (a, b) if x[1][n:] <= y[1][n:] else (b, a)
            self.lcp[lose] = n
        self.losers[node] = lose
        return win

    def __iter__(self) -> Iterator[tuple]:
        """Common prefix with the entry before, and the entry; in order."""
        while (head := self.heads[self.winner]) is not None:
            won = self.winner
            yield self.lcp[won], *head[1:]
            self.heads[won] = new = next(self.runs[won], None)
            self.lcp[won] = new[0] if new is not None else 0
            at, node = won, (won + self.size) // 2
            while node:
                at = self._play(node, self.losers[node], at)
                node //= 2
            self.winner = at


def core(suffix: bytes, wide: int, window: int) -> bytes:
    """What all windows of the block share from the anchor on; suffixes of equal windows have equal cores."""
    return suffix[: window - wide + 1]


def _runs(texts: DataFrame, window: int) -> DataFrame:
    """Sorted front-coded runs, one row each: run, n, size, sample; texts has packed and blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[Entry] = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal rows, held
            rows.sort()
            heads = [core(r[0], r[2], window) for r in rows[::EVERY]]
            out = pa.RecordBatch.from_arrays([pa.array([front_code(rows)], pa.binary()), pa.array([len(rows)], pa.int64()), pa.array([held], pa.int64()), pa.array([heads], pa.list_(pa.binary()))], names=["run", "n", "size", "sample"])
            rows, held = [], 0
            return out

        for batch in batches:
            for packed, blocks in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                body = repeats.unpacked(packed)
                for b in blocks:
                    suffix, before = body[b["pivot"] : b["last"] + window], body[b["first"] : b["pivot"]]
                    rows.append((suffix, before, b["wide"], b["copy"], b["block"]))
                    held += len(suffix) + len(before) + OVERHEAD
                if held >= RUN_BYTES:
                    yield flush()
        if rows:
            yield flush()

    return texts.mapInArrow(run, "run binary, n bigint, size bigint, sample array<binary>")


def decided(rows: list[Entry], common: list[int], window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entry, start and end (both included, from the block's first window) of each run of repeated windows.

    `common` has each entry's common prefix with the entry before in the merged order.
    """
    n = len(rows)
    right = np.array([*common, 0])
    right[0] = 0
    back = [r[1][::-1] for r in rows]
    order = sorted(range(n), key=back.__getitem__)
    left = np.array([0, *(shared(back[a], back[b]) for a, b in zip(order, order[1:], strict=False)), 0])
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    low, high = window - np.array([len(r[0]) for r in rows]), np.array([len(r[1]) for r in rows])
    low = np.maximum(low, window - np.maximum(right[:-1], right[1:]))
    high_enough = np.minimum(high, np.maximum(left[:-1], left[1:])[rank])
    hit = np.zeros((n, int(high.max(initial=0)) + 3), np.int8)
    for e in range(int(low.min(initial=0)), int(high_enough.max(initial=-1)) + 1):
        able = np.flatnonzero((low <= e) & (high_enough >= e))
        if len(able) > 1:
            code = np.cumsum(right[:-1] < window - e)[able] * (n + 1) + np.cumsum(left[:-1] < e)[rank[able]]
            by = np.argsort(code, kind="stable")
            same = code[by][1:] == code[by][:-1]
            hit[able[by][1:][same], e + 1] = hit[able[by][:-1][same], e + 1] = 1
    edge = np.diff(hit, axis=1)
    entry, start = np.nonzero(edge > 0)
    end = np.nonzero(edge < 0)[1] - 1
    return entry, high[entry] - end, high[entry] - start


def merged(runs: DataFrame, window: int) -> DataFrame:
    """b1, b2 and spans (windows from the block's first one) of the blocks with repeated windows."""
    n, size = runs.agg(F.sum("n"), F.sum("size")).first()
    ranges = max(1, -(-(size or 0) // RANGE_BYTES))
    share = int(1_000_000 * min(1.0, SAMPLE_ROWS / max(1, (n or 0) / EVERY)))
    taken = runs.select(F.posexplode("sample").alias("at", "head")).where(F.pmod(F.xxhash64("head", "at"), F.lit(1_000_000)) <= share).select("head")
    heads = sorted(bytes(r["head"]) for r in taken.toLocalIterator())
    splitters = sorted({heads[len(heads) * i // ranges] for i in range(1, ranges)}) if heads else []
    held = runs.sparkSession.sparkContext.broadcast(splitters)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0).to_pylist():
                parts: dict[int, list[Entry]] = {}
                for _, *entry in decode_run(blob):
                    parts.setdefault(bisect_right(held.value, core(entry[0], entry[2], window)), []).append(tuple(entry))
                yield pa.RecordBatch.from_arrays([pa.array(list(parts), pa.int32()), pa.array([front_code(p) for p in parts.values()], pa.binary())], names=["part", "run"])

    def merge(table: pa.Table) -> pa.Table:
        rows, common = [], []
        for n, *entry in LoserTree([decode_run(b) for b in table.column("run").to_pylist()]):
            common.append(n)
            rows.append(entry)
        found: dict[bytes, list[dict]] = {}
        for i, start, end in zip(*(x.tolist() for x in decided(rows, common, window)), strict=True):
            if not rows[i][3]:
                found.setdefault(rows[i][4], []).append({"start": start, "end": end})
        blocks = np.frombuffer(b"".join(found), np.int64).reshape(-1, 2)
        spans = pa.array(list(found.values()), pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))
        return pa.table({"b1": pa.array(blocks[:, 0].copy()), "b2": pa.array(blocks[:, 1].copy()), "spans": spans})

    return runs.select("run").mapInArrow(deal, "part int, run binary").groupBy("part").applyInArrow(merge, f"b1 bigint, b2 bigint, spans {repeats.SPANS}")


def repeated_windows(docs: DataFrame, text: str, window: int) -> DataFrame:
    """key and spans (windows, both ends included) of the texts with repeated windows, cut to the shared folder."""
    spark = docs.sparkSession
    found = repeats.repeated(docs, text, "byte", window, K)
    again = repeats.narrowed(found, docs, text, "byte", window, MOST)
    at = F.struct("key", "first", "last", "pivot", "wide")
    pairs = again.groupBy("b1", "b2").agg(F.count(F.lit(1)).alias("n"), F.min(at).alias("a"), F.max(at).alias("z"))
    # 128-bit hashes of the blocks, written as they stand in memory, name them in the runs.
    name = F.concat(_little("b1"), _little("b2"))
    copies = pairs.select(name.alias("block"), F.posexplode(F.when(F.col("n") > 1, F.array("a", "z")).otherwise(F.array("a"))).alias("copy", "x"))
    wanted = copies.groupBy("x.key").agg(F.collect_list(F.struct("x.first", "x.last", "x.pivot", "x.wide", "copy", "block")).alias("blocks"))
    runs = cut(_runs(repeats.compressed(docs, text).join(wanted, "key").select("packed", "blocks"), window))
    release(spark)
    verdicts = cut(merged(runs, window))
    drop_cut(runs)
    own = F.transform("spans", lambda s: F.struct((F.col("first") + s["start"]).alias("start"), (F.col("first") + s["end"]).alias("end")))
    out = cut(again.join(verdicts, ["b1", "b2"]).select("key", own.alias("spans")).groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans")))
    drop_cut(found)
    drop_cut(verdicts)
    release(spark)
    return out


def _little(c: str):
    """The eight bytes of a long, the lowest first."""
    return F.unhex(F.array_join(F.reverse(F.regexp_extract_all(F.lpad(F.hex(c), 16, "0"), F.lit("(..)"), F.lit(1))), ""))


def remove_repeats(docs: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and spans (byte ranges removed)."""
    places = repeated_windows(docs, text, window)

    def finish(doc_id: int, body: bytes, own: list | None) -> tuple:
        gone = repeats.covered(len(body), window, own)
        spans = repeats.runs(gone)
        kept = np.frombuffer(body, np.uint8)[~gone].tobytes() if spans else body
        return doc_id, len(body), int(gone.sum()), len(spans), hashlib.sha256(kept).hexdigest(), spans

    return repeats.removed(docs, text, places, f"doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, spans {repeats.SPANS}", finish)
