"""Substring dedup over the de Bruijn graph of token k-mers.

An edge is a k-mer of 35 words; it leads from the node of its first 34 words to that of its last 34. Neighbouring
edges that choose the same 8-word anchor travel together as one block, so that the exchange carries a chain of edges
instead of each (a repeated edge always meets its equals under their common anchor, whatever text surrounds them).
Blocks that stand twice or more are repeated chains. Where an anchor has several blocks the graph branches: there the
blocks that stand once are taken apart into single edges, and edges are counted one by one.

Every repeated edge has two source coordinates, its least and greatest place (or its own and another one). Chains that
follow each other at both of their sources make a nonbranching path: they are compacted through Spark joins to one
path with two sources, and the path's words are read there and compared word for word. Only verified paths count, and
their verdict goes back to all copies of their blocks. Windows are judged on the input, and every word of a repeated
window goes.

Defined results: null and blank texts have no words; texts shorter than a window lose nothing; texts of any length are
taken whole, in the memory of one task each; repeated rows repeat each other's windows and so lose them; an empty
table gives an empty table; further columns, whatever their names, are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import repeats
from .common import cut, drop_cut, in_arrow, release

WINDOW, K = 35, 8
BLOCK = ["b1", "b2"]


def _edges(blocks: DataFrame, docs: DataFrame, text: str, window: int) -> DataFrame:
    """The single edges of one source of each block: e1, e2, the block, the edge's offset in it, its key and place."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest

        names, parts, hashes = ["e1", "e2", "b1", "b2", "offset", "key", "place", "weight"], [], []
        for key, packed, own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            _, data, size = repeats.units("word", repeats.unpacked(packed))
            for b in own:
                n = b["last"] - b["first"] + 1
                hashes += [xxh3_128_digest(data[size * p : size * (p + window)]) for p in range(b["first"], b["last"] + 1)]
                at = np.arange(n)
                parts.append([np.full(n, b["b1"]), np.full(n, b["b2"]), at, np.full(n, key), at + b["first"], np.full(n, b["weight"])])
        if parts:
            e = np.frombuffer(b"".join(hashes), np.int64).reshape(-1, 2)
            columns = [e[:, 0].copy(), e[:, 1].copy(), *(np.concatenate(c).astype(np.int64) for c in zip(*parts, strict=True))]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=names)

    wanted = blocks.groupBy("a.key").agg(F.collect_list(F.struct("b1", "b2", "a.first", "a.last", "weight")).alias("own"))
    texts = repeats.compressed(docs, text).join(wanted, "key").select("key", "packed", "own")
    return in_arrow(texts, "e1 bigint, e2 bigint, b1 bigint, b2 bigint, offset bigint, key bigint, place bigint, weight bigint", run, 1 << 20)


def _islands(rows: DataFrame, by: list[str], place: str) -> DataFrame:
    """Adds `island`, equal for rows of a group whose places follow each other without a gap."""
    return rows.withColumn("island", F.col(place) - F.row_number().over(Window.partitionBy(*by).orderBy(place)))


def chains(again: DataFrame, docs: DataFrame, text: str, window: int) -> DataFrame:
    """The repeated chains of distinct blocks: block, first and last offset, and two sources (key, place), (other, there)."""
    at = F.struct("key", F.col("first").cast("bigint").alias("first"), F.col("last").cast("bigint").alias("last"))
    blocks = cut(again.groupBy("gram", *BLOCK).agg(F.count(F.lit(1)).alias("n"), F.min(at).alias("a"), F.max(at).alias("z")))
    whole = blocks.where("n > 1").select(*BLOCK, F.lit(0).cast("bigint").alias("start"), (F.col("a.last") - F.col("a.first")).alias("end"), F.col("a.key").alias("key"), F.col("a.first").alias("place"), F.col("z.key").alias("other"), F.col("z.first").alias("there"))
    branching = blocks.groupBy("gram").agg(F.count(F.lit(1)).alias("m"), F.min("n").alias("least")).where("m > 1 AND least = 1").select("gram")
    apart = blocks.join(branching, "gram").withColumn("weight", F.least("n", F.lit(2)))
    edges = cut(_edges(apart, docs, text, window))
    release(docs.sparkSession)
    spot = F.struct("key", "place")
    often = edges.groupBy("e1", "e2").agg(F.sum("weight").alias("n"), F.min(spot).alias("lo"), F.max(spot).alias("hi")).where("n > 1")
    hits = edges.where("weight = 1").join(often, ["e1", "e2"]).withColumn("o", F.when(F.col("lo") == spot, F.col("hi")).otherwise(F.col("lo")))
    hits = _islands(hits.select(*BLOCK, "offset", "key", "place", F.col("o.key").alias("other"), F.col("o.place").alias("there")).withColumn("shift", F.col("place") - F.col("there")), [*BLOCK, "other", "shift"], "offset")
    single = hits.groupBy(*BLOCK, "key", "other", "shift", "island").agg(F.min("offset").alias("start"), F.max("offset").alias("end"), F.min("place").alias("place"), F.min("there").alias("there"))
    return whole.unionByName(single.select(*whole.columns))


def compacted(pieces: DataFrame) -> DataFrame:
    """Adds `path`: chains that follow each other (or overlap) at both of their sources share it."""
    by = Window.partitionBy("key", "other", "shift").orderBy("place", "length")
    rows = pieces.withColumns({"shift": F.col("place") - F.col("there"), "length": F.col("end") - F.col("start")})
    reach = F.max(F.col("place") + F.col("length")).over(by.rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("opens", F.when(F.col("place") > F.coalesce(reach + 1, F.lit(-1)), 1).otherwise(0))
    number = F.sum("opens").over(by.rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("path", F.struct("key", "other", "shift", number.alias("number"))).drop("shift", "opens")


def verified(paths: DataFrame, docs: DataFrame, text: str, window: int) -> DataFrame:
    """The paths (path, key, place, other, there, length) whose words are the same at both sources."""

    def read(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        names, read = [], []
        for packed, wanted in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            words = repeats.unpacked(packed).split()
            for w in wanted:
                names.append(w["name"])
                read.append(b" ".join(words[w["place"] : w["place"] + w["length"] + window]))
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(read, pa.binary())], names=["name", "words"])

    sides = F.array(F.struct(F.col("key").alias("at"), "place"), F.struct(F.col("other").alias("at"), F.col("there").alias("place")))
    sources = paths.select("name", "length", F.explode(sides).alias("s")).groupBy(F.col("s.at").alias("key")).agg(F.collect_list(F.struct("name", "s.place", "length")).alias("wanted"))
    texts = repeats.compressed(docs, text).join(sources, "key").select("packed", "wanted")
    same = in_arrow(texts, "name bigint, words binary", read, 1 << 20).groupBy("name").agg((F.min("words") == F.max("words")).alias("same")).where("same")
    return paths.join(same.select("name"), "name")


def repeated_paths(docs: DataFrame, text: str = "text", window: int = WINDOW, k: int = K) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The verified paths, the chains (with their path) and the blocks around repeated anchors; cut to the shared folder."""
    again = repeats.repeated(docs, text, "word", window, k)
    pieces = cut(compacted(chains(again, docs, text, window)).withColumn("name", F.xxhash64("path")))
    release(docs.sparkSession)
    ends = pieces.groupBy("name").agg(F.min(F.struct("place", "key", "other", "there")).alias("s"), F.max(F.col("place") + F.col("length")).alias("end"))
    paths = ends.select("name", "s.key", "s.place", "s.other", "s.there", (F.col("end") - F.col("s.place")).alias("length"))
    return cut(verified(paths, docs, text, window)), pieces, again


def remove_repeats(docs: DataFrame, text: str = "text", window: int = WINDOW, k: int = K) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, kept (the words left, joined by a space) and spans (word ranges removed)."""
    paths, pieces, again = repeated_paths(docs, text, window, k)
    verdicts = pieces.join(paths.select("name"), "name").groupBy(*BLOCK).agg(F.collect_list(F.struct("start", "end")).alias("own"))
    spans = F.transform("own", lambda s: F.struct((F.col("first") + s["start"]).cast("int").alias("start"), (F.col("first") + s["end"]).cast("int").alias("end")))
    places = cut(again.join(verdicts, BLOCK).select("key", spans.alias("spans")).groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans")))
    for done in (paths, pieces, again):
        drop_cut(done)
    release(docs.sparkSession)

    def finish(doc_id: int, body: bytes, own: list | None) -> tuple:
        words = body.split()
        gone = repeats.covered(len(words), window, own)
        found = repeats.runs(gone)
        kept = b" ".join(w for w, g in zip(words, gone.tolist(), strict=True) if not g) if found else b" ".join(words)
        return doc_id, len(words), int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode(), found

    return repeats.removed(docs, text, places, f"doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string, kept string, spans {repeats.SPANS}", finish)
