"""What the two substring operators share: blocks of windows around content-chosen anchors, and removal.

Every window of a text picks one k-gram (its anchor) by content alone; neighbouring windows that pick the same place
form a block. Equal windows pick the same k-gram at the same offset, so a window can only repeat where its anchor
repeats: blocks around unique anchors are left out without loss. Everything else is decided by the operators.

A block has first and last (its windows' places), pivot (the anchor's place) and wide: its windows start at most
wide - 1 units before the pivot, so that all of them hold the core [pivot, pivot - wide + 1 + window).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import rolling
from .common import cut, drop_cut, in_arrow, release, row_key

BLOCK = "gram bigint, b1 bigint, b2 bigint, key bigint, first int, last int, pivot int, wide int"
NAMES = [x.split()[0] for x in BLOCK.split(", ")]
SPANS = "array<struct<start:int,end:int>>"


def units(unit: str, text: bytes) -> tuple[np.ndarray, bytes, int]:
    """The 64-bit values of a text's words or bytes, the string that blocks are hashed from, and its bytes per unit."""
    if unit == "word":
        both = np.stack(rolling.word_values(text), axis=1)
        return both[:, 0].copy(), both.tobytes(), 16
    return rolling.BYTE_VALUES[np.frombuffer(text, np.uint8)], text, 1


def keyed(docs: DataFrame, text: str) -> DataFrame:
    return docs.select(row_key("doc_id", text).alias("key"), F.col("doc_id").cast("bigint").alias("doc_id"), F.col(text).alias("text"))


def compressed(docs: DataFrame, text: str) -> DataFrame:
    """key, doc_id, packed: each text's bytes compressed, for the exchanges that carry texts."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        small = zstandard.ZstdCompressor(level=3)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([small.compress((t or "").encode()) for t in batch.column(2).to_pylist()], pa.binary())], names=["key", "doc_id", "packed"])

    return in_arrow(keyed(docs, text), "key bigint, doc_id bigint, packed binary", run)


def unpacked(packed: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(packed)


def _hashed(data: bytes, size: int, rows: list[tuple[int, int, int, int]], window: int) -> np.ndarray:
    """The 128-bit hash of each block's content and layout, as two columns."""
    from xxhash import xxh3_128_digest

    made = (xxh3_128_digest(data[size * first : size * (last + window)], seed=(pivot - first) << 32 | last - first << 16 | wide) for first, last, pivot, wide in rows)
    return np.frombuffer(b"".join(made), np.int64).reshape(-1, 2)


def _table(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """A batch from (gram, hashes, key, places) parts."""
    if parts:
        gram, hashes, key, at = (np.concatenate(c) for c in zip(*parts, strict=True))
        columns = [gram, hashes[:, 0], hashes[:, 1], key, *(at[:, i].astype(np.int32) for i in range(4))]
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in columns], names=NAMES)


def _anchored(docs: DataFrame, text: str, unit: str, window: int, k: int) -> DataFrame:
    wide = window - k + 1

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        parts = []
        for key, t in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
            values, data, size = units(unit, (t or "").encode())
            found = rolling.anchors(values, window, k)
            if found is not None:
                gram, first, last, at = found
                places = np.stack([first, last, at, np.full(len(at), wide)], axis=1)
                parts.append((gram.view(np.int64), _hashed(data, size, places.tolist(), window), np.full(len(at), key, np.int64), places))
        yield from _table(parts)

    return in_arrow(keyed(docs, text), BLOCK, run)


def _again(blocks: DataFrame) -> DataFrame:
    """The blocks whose anchor stands more than once, cut to the shared folder; `blocks` (a cut frame) is dropped.

    The frequent anchors are written first, so that both sides of the join are dealt anew and a hot anchor is split.
    """
    often = cut(blocks.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("gram"))
    out = cut(blocks.join(often, "gram", "left_semi"))
    drop_cut(often)
    drop_cut(blocks)
    release(blocks.sparkSession)
    return out


def repeated(docs: DataFrame, text: str, unit: str, window: int, k: int) -> DataFrame:
    """The blocks around repeated anchors, cut to the shared folder."""
    return _again(cut(_anchored(docs, text, unit, window, k)))


def narrowed(again: DataFrame, docs: DataFrame, text: str, unit: str, window: int, most: int) -> DataFrame:
    """The same windows in blocks of which at most `most` distinct ones share a core.

    Blocks around an anchor with more distinct contents are halved by offset and meet again under the longer cores of
    the halves, of which most are unique and so drop out; a block of one window is its own core.
    """
    done, left = None, again
    while True:
        hot = left.select("gram", "b1", "b2").distinct().groupBy("gram").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most).select("gram")
        hot = cut(hot)
        if hot.isEmpty():
            drop_cut(hot)
            return left if done is None else done.unionByName(left)
        cold = left.join(hot, "gram", "left_anti")
        done = cold if done is None else done.unionByName(cold)
        wanted = left.join(hot, "gram", "left_semi").groupBy("key").agg(F.collect_list(F.struct("first", "last", "pivot", "wide")).alias("blocks"))
        texts = compressed(docs, text).join(wanted, "key").select("key", "packed", "blocks")
        left = _again(cut(in_arrow(texts, BLOCK, lambda batch: _halved(batch, unit, window))))


def _halved(batch: pa.RecordBatch, unit: str, window: int) -> Iterator[pa.RecordBatch]:
    from xxhash import xxh3_64_digest

    parts = []
    for key, packed, blocks in zip(*(c.to_pylist() for c in batch.columns), strict=True):
        _, data, size = units(unit, unpacked(packed))
        rows, cores = [], []
        for b in blocks:
            half = b["wide"] // 2
            for pivot, wide in ((b["pivot"], half), (b["pivot"] - half, b["wide"] - half)):
                first, last = max(b["first"], pivot - wide + 1), min(b["last"], pivot)
                if wide and first <= last:
                    rows.append((first, last, pivot, wide))
                    cores.append(xxh3_64_digest(data[size * pivot : size * (pivot - wide + 1 + window)], seed=wide))
        if rows:
            parts.append((np.frombuffer(b"".join(cores), np.int64), _hashed(data, size, rows, window), np.full(len(rows), key, np.int64), np.array(rows)))
    yield from _table(parts)


def covered(n: int, window: int, spans: list[dict] | None) -> np.ndarray:
    """Which of n units lie in a window that starts in one of the spans (start to end, both included)."""
    edge = np.zeros(n + 1, np.int32)
    if spans:
        start, end = (np.array([s[c] for s in spans]) for c in ("start", "end"))
        np.add.at(edge, start, 1)
        np.add.at(edge, end + window, -1)
    return np.cumsum(edge[:-1]) > 0


def runs(gone: np.ndarray) -> list[dict]:
    """The maximal runs of True, as start and end."""
    edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.astype(np.int8), [0]])))
    return [{"start": int(a), "end": int(b)} for a, b in zip(edge[0::2], edge[1::2], strict=True)]


def removed(docs: DataFrame, text: str, places: DataFrame, schema: str, finish: Callable[[int, bytes, list | None], tuple]) -> DataFrame:
    """`finish` applied to each row's id, bytes and spans; `places` has key and spans."""
    fields = T._parse_datatype_string(schema).fields
    kinds = {"bigint": pa.int64(), "string": pa.string(), SPANS: pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))}

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        rows = [finish(i, unpacked(p), s) for i, p, s in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kinds[f.dataType.simpleString()]) for k, f in enumerate(fields)], names=[f.name for f in fields])

    return in_arrow(compressed(docs, text).join(places, "key", "left").select("doc_id", "packed", "spans"), schema, run)
