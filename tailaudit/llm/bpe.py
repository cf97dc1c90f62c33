"""Byte-pair encoding and decoding over a table of distinct words.

Texts are split into words, and a block of texts (BLOCK_BYTES, or one longer text) names each of its distinct words
once; a text becomes the positions of its words in the block's list. The lists are exchanged by the words' hashes, so
that every distinct word of the corpus belongs to one task, which encodes it once; ids go back to the block and are
joined to the texts by position. Lists and positions cross the exchange compressed, which keeps the word table's two
exchanges below the size of the texts. Decoding joins ids with the vocabulary's table of pieces.

White space separates tokens in this vocabulary, so a text's ids are its words' ids in order. Defined results: null or
blank text has no ids and decodes to the empty string; special tokens' strings in a text become the special ids, as in
the library; a text of any length is one row, in the memory of one task; repeated rows each keep theirs; an empty table
gives an empty table; an input column named `ids` (or `decoded`) gives way to the result's.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import in_arrow, trim

BLOCK_BYTES, SLICE = 16 << 20, 1 << 18
VOCABULARY = "word_bpe_49k.json"


def vocabulary_text(name: str = VOCABULARY) -> str:
    """The vocabulary file's content (a few MB, of fixed size); its package is a parameter of the environment."""
    from tailaudit import _tokenizer_assets

    with open(_tokenizer_assets.path(name), encoding="utf-8") as f:
        return f.read()


class Encoder:
    """Encodes single words exactly as the library does, piece by piece."""

    def __init__(self, vocabulary: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_str(vocabulary)
        self.normal, self.split, self.model = self.whole.normalizer, self.whole.pre_tokenizer, self.whole.model

    def word(self, word: str) -> list[int]:
        if "<|" in word:
            return self.whole.encode(word, add_special_tokens=False).ids
        return [t.id for piece, _ in self.split.pre_tokenize_str(self.normal.normalize_str(word)) for t in self.model.tokenize(piece)]

    def names(self) -> list[str]:
        return [self.whole.id_to_token(i) or "" for i in range(self.whole.get_vocab_size())]


_ENCODERS: dict[str, Encoder] = {}


def _encoder(vocabulary: str) -> Encoder:
    key = hashlib.md5(vocabulary.encode(), usedforsecurity=False).hexdigest()
    if key not in _ENCODERS:
        _ENCODERS[key] = Encoder(vocabulary)
    return _ENCODERS[key]


def _packed(arrays: list[np.ndarray]) -> bytes:
    """Arrays of whole numbers, each compressed byte by byte of its numbers; small numbers cost little."""
    small, out = zstandard.ZstdCompressor(level=3), []
    for a in arrays:
        for plane in np.ascontiguousarray(a, "<u4").view(np.uint8).reshape(-1, 4).T:
            data = small.compress(np.ascontiguousarray(plane).tobytes())
            out += (len(data).to_bytes(4, "little"), data)
    return b"".join(out)


def _unpacked(data: bytes) -> list[np.ndarray]:
    large, planes, at = zstandard.ZstdDecompressor(), [], 0
    while at < len(data):
        n = int.from_bytes(data[at : at + 4], "little")
        planes.append(np.frombuffer(large.decompress(data[at + 4 : at + 4 + n]), np.uint8))
        at += 4 + n
    return [np.ascontiguousarray(np.stack(planes[i : i + 4], axis=1)).view("<i4").ravel() for i in range(0, len(planes), 4)]


def _checksum(data: bytes) -> int:
    from xxhash import xxh3_64_intdigest

    return xxh3_64_intdigest(data) & 0x7FFFFFFF


def word_lists(docs: DataFrame, text: str, keep: list[str], parts: int) -> DataFrame:
    """block, part, data, rows: a block's distinct words by owner (part from 0, a list of words), and its texts (part -1, positions).

    Within a block words are numbered by how often they stand there, so that positions are small numbers.
    """
    row = F.struct(*(F.col(c) for c in keep))
    given = docs.select(row.alias("row"), F.col(text).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext
        from xxhash import xxh3_64_intdigest

        block = TaskContext.get().partitionId() << 32
        small = zstandard.ZstdCompressor(level=3)
        index: dict[bytes, int] = {}
        texts: list[np.ndarray] = []
        rows: list[pa.Array] = []
        held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            places = np.concatenate([np.zeros(0, np.int32), *texts])
            often = np.argsort(-np.bincount(places, minlength=len(index)), kind="stable")
            rank = np.empty(len(index), np.int32)
            rank[often] = np.arange(len(index))
            words = list(index)
            words = [words[i] for i in often.tolist()]
            owner = np.fromiter((xxh3_64_intdigest(w) % parts for w in words), np.int64, len(words))
            found, start = np.unique(np.sort(owner), return_index=True)
            lists = [small.compress(b" ".join(words[i] for i in part.tolist())) for part in np.split(np.argsort(owner, kind="stable"), start[1:])] if words else []
            told = np.array([_checksum(x) for x in lists])
            data = [_packed([owner, np.array([len(t) for t in texts]), rank[places], told]), *lists]
            rows_of = pa.ListArray.from_arrays(pa.array([0, len(texts)], pa.int32()), pa.concat_arrays(rows))
            own = pa.concat_arrays([rows_of, pa.nulls(len(lists), rows_of.type)])
            part = pa.array(np.concatenate([[-1], found]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([pa.array([block] * len(data), pa.int64()), part, pa.array(data, pa.binary()), own], names=["block", "part", "data", "rows"])

        for batch in batches:
            start = 0
            for at, t in enumerate(x.as_py() for x in batch.column(1)):
                words = (t or "").encode().split()
                texts.append(np.fromiter((index.setdefault(w, len(index)) for w in words), np.int32, len(words)))
                held += len(t or "")
                if held >= BLOCK_BYTES:
                    rows.append(batch.column(0).slice(start, at + 1 - start))
                    yield from flush()
                    index, texts, rows, held, start, block = {}, [], [], 0, at + 1, block + 1
            if start < batch.num_rows:
                rows.append(batch.column(0).slice(start))
        if texts:
            yield from flush()
        del index, texts, rows
        trim()

    kind = T.StructType([T.StructField(f.name, f.dataType) for f in given.schema["row"].dataType.fields])
    schema = T.StructType([T.StructField("block", T.LongType()), T.StructField("part", T.IntegerType()), T.StructField("data", T.BinaryType()), T.StructField("rows", T.ArrayType(kind))])
    return given.mapInArrow(run, schema)


def word_ids(lists: DataFrame, vocabulary: str) -> DataFrame:
    """The same lists with, in `data`, the number of ids of each word and the ids; a word meets all its copies in one task."""
    held = lists.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, known, large = _encoder(held.value), {}, zstandard.ZstdDecompressor()
        for batch in batches:
            out = []
            for data in batch.column(2).to_pylist():
                ids = []
                for w in large.decompress(data).split(b" "):
                    found = known.get(w)
                    if found is None:
                        found = known[w] = np.array(own.word(w.decode()), np.int32)
                    ids.append(found)
                out.append(_packed([np.array([len(i) for i in ids]), np.concatenate(ids), np.array([_checksum(data)])]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.binary())], names=["block", "part", "data"])
        known.clear()
        trim()

    return lists.select("block", "part", "data").repartition("part").mapInArrow(run, "block bigint, part int, data binary")


def encode(docs: DataFrame, text: str = "text", vocabulary: str | None = None, keep: list[str] | None = None) -> DataFrame:
    """The columns `keep` of each row (all, unless stated) and `ids`.

    Blocks are made twice, for their lists and for their texts, rather than written; `docs` must read alike both times
    (a written table does). Checksums of the lists travel with the texts, and a difference stops the job.
    """
    spark = docs.sparkSession
    keep = [c for c in (docs.columns if keep is None else keep) if c.lower() != "ids"]
    made = word_lists(docs, text, keep, max(8, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    ids = word_ids(made.where("part >= 0"), vocabulary or vocabulary_text()).withColumn("rows", F.lit(None).cast(made.schema["rows"].dataType))

    def join(table: pa.Table) -> pa.Table:
        part, data = table.column("part").to_numpy(), table.column("data").to_pylist()
        order = np.argsort(part, kind="stable").tolist()
        owner, sizes, places, told = _unpacked(data[order[0]])
        lists = [_unpacked(data[i]) for i in order[1:]]
        if [x[2][0] for x in lists] != told.tolist():
            raise ValueError("the table of texts was not the same when it was read again; write it first")
        n_ids, first = np.zeros(len(owner), np.int32), np.empty(len(owner), np.int32)
        dealt = np.argsort(owner, kind="stable")
        n_ids[dealt] = np.concatenate([np.zeros(0, np.int32), *(x[0] for x in lists)])
        flat = np.concatenate([np.zeros(0, np.int32), *(x[1] for x in lists)])
        first[dealt] = np.cumsum(n_ids[dealt]) - n_ids[dealt]
        got, last = [np.zeros(0, np.int32)], np.zeros(len(places) + 1, np.int32)
        np.cumsum(n_ids[places], out=last[1:])
        for at in range(0, len(places), SLICE):
            n = n_ids[places[at : at + SLICE]]
            start = first[places[at : at + SLICE]] - (np.cumsum(n) - n)
            got.append(flat[np.repeat(start, n) + np.arange(n.sum())])
        bounds = last[np.concatenate([[0], np.cumsum(sizes)])]
        rows = table.column("rows").combine_chunks().take(pa.array(order[:1])).flatten()
        del lists, flat, places, data
        trim()
        return pa.table({"row": rows, "ids": pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate(got)))})

    both = made.where("part < 0").unionByName(ids)
    row = made.schema["rows"].dataType.elementType
    out = both.groupBy("block").applyInArrow(join, T.StructType([T.StructField("row", row), T.StructField("ids", T.ArrayType(T.IntegerType()))]))
    return out.select("row.*", "ids")


def pieces(spark, vocabulary: str | None = None) -> DataFrame:
    """The vocabulary as a table of fixed size: id, piece."""
    return spark.createDataFrame(list(enumerate(_encoder(vocabulary or vocabulary_text()).names())), "id int, piece string")


def decode(encoded: DataFrame, ids: str = "ids", vocabulary: str | None = None) -> DataFrame:
    """Adds `decoded`: each id joined with its piece, pieces in order with one space between, as the library decodes.

    The table of pieces has one row per id from 0 on, so the join takes the row of that number. Null ids give "".
    """
    spark = encoded.sparkSession
    table = spark.sparkContext.broadcast([r["piece"] for r in pieces(spark, vocabulary).orderBy("id").collect()])
    own = encoded.select(*(c for c in encoded.columns if c.lower() != "decoded"))
    at = own.columns.index(ids)

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        lists = batch.column(at)
        size = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
        named = pa.array(table.value, pa.string()).take(lists.flatten())
        joined = pc.binary_join(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]).astype(np.int32)), named), " ")
        yield pa.RecordBatch.from_arrays([*batch.columns, joined], names=[*batch.schema.names, "decoded"])

    return in_arrow(own, T.StructType([*own.schema.fields, T.StructField("decoded", T.StringType())]), run)


def digests(decoded: DataFrame) -> DataFrame:
    """doc_id, n_tokens and the digests of the ids and of the decoded text."""
    told = F.array_join(F.col("ids").cast("array<string>"), " ")
    return decoded.select("doc_id", F.size("ids").cast("bigint").alias("n_tokens"), F.sha2(told.cast("binary"), 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))
