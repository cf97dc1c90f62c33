"""Losses of texts by blocks: a block of whole pieces asks for the counts of its distinct n-grams and scores itself.

Token rows are never dealt to the model. A block sends each of its distinct trigrams, pairs and tokens once, with its own
member counts, to the bucket that owns the key; the bucket adds up and answers in the same order. The block then has
every count that `ngram.loss_sql` reads, and as its pieces are whole, their statistics too. A pair has one key for both
of its counts (as context and token, and as a context of two). Keys are sent sorted, as differences: the exact numbers of
frequent tokens side by side where an n-gram has no other tokens, which makes short and skewed differences, and 63-bit
hashes under a bit of their own elsewhere. A bucket owns a range of the numbers and one of the hashes, so that differences
stay small. Which tokens are frequent and where the ranges end is learned from some texts; it steers the size of the
messages alone, every token of every text is counted.

Texts are tokenized once, by the expression of `tokens.text_lattice`, and travel as their tokens joined by blanks, which
no token holds; a tab, which no token holds either, goes before words.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .tokens import PIECES, TEXT_TOKEN

U = np.uint64
#: Bytes of text a block and a bucket are made for; they steer memory and the number of messages alone.
BLOCK, LEAST = 10 << 20, 1 << 20
#: Bytes of text that show which tokens are frequent, and the most of these: with a start's and a rare one's, 16 bits.
SHOWN, FREQUENT, LONGEST = 4 << 20, (1 << 16) - 2, 64
#: Numbers of a start and of a rare token, and the bit that marks a hash.
FIRST, RARE, HASHED = 0, 1, U(1 << 63)
#: Rows of a message batch, bytes of text that are sorted into messages at once, and keys that are hashed at once.
BATCH, PACK, SLICE = 8, 16 << 20, 1 << 18
_CODEC, _TEXT = pa.Codec("zstd", compression_level=1), pa.Codec("zstd", compression_level=5)
WORD = r"^[\p{L}\p{N}]"


def _joined(text: str) -> Column:
    toks = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(f"({TEXT_TOKEN})"), F.lit(1))
    marked = F.transform(toks, lambda t: F.when((F.length(t) > 1) | F.regexp_like(t, F.lit(WORD)), F.concat(F.lit("\t"), t)).otherwise(t))
    return F.when(F.size(toks) > 0, F.array_join(marked, " "))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _chained(values: np.ndarray, *places: np.ndarray) -> np.ndarray:
    """Keys of runs of at most three tokens, by the places of the tokens' keys."""
    out = np.empty(len(places[0]), U)
    with np.errstate(over="ignore"):
        for at in range(0, len(out), SLICE):
            part = slice(at, at + SLICE)
            key = short = values[places[0][part]]
            known = key < HASHED
            for more in (values[p[part]] for p in places[1:]):
                key, short = _mix(_mix(key) + more), short << U(16) | more
                known &= more < HASHED
            out[part] = np.where(known, short, key | HASHED)
    return out


def _pack(values: np.ndarray) -> bytes:
    """Whole numbers by bytes of equal weight, compressed."""
    width = values.dtype.itemsize
    return _CODEC.compress(np.ascontiguousarray(values.view(np.uint8).reshape(-1, width).T).tobytes(), asbytes=True) if len(values) else b""


def _unpack(data: bytes, n: int, kind: type) -> np.ndarray:
    width = np.dtype(kind).itemsize
    if not n:
        return np.zeros(0, kind)
    planes = np.frombuffer(_CODEC.decompress(data, n * width, asbytes=True), np.uint8).reshape(width, n)
    return np.ascontiguousarray(planes.T).view(kind).reshape(-1)


def _pack_keys(keys: np.ndarray) -> bytes:
    """Sorted keys, short ones and hashes each by their differences."""
    cut = int(np.searchsorted(keys, HASHED))
    short, rest = (_pack(np.diff(k, prepend=U(0))) for k in (keys[:cut], keys[cut:]))
    return np.array([cut, len(short)], np.int64).tobytes() + short + rest


def _unpack_keys(data: bytes, n: int) -> np.ndarray:
    cut, size = np.frombuffer(data, np.int64, 2).tolist()
    parts = _unpack(data[16 : 16 + size], cut, U), _unpack(data[16 + size :], n - cut, U)
    return np.concatenate([np.cumsum(p, dtype=U) for p in parts])


TEXTS = pa.schema([("piece_id", pa.int64()), ("group_id", pa.string()), ("is_member", pa.bool_()), ("split", pa.string()), ("t", pa.string())])
PACKED = pa.schema([("block", pa.int32()), ("n", pa.int64()), ("data", pa.binary())])


def _pack_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows with a block as compressed messages, one for each block and PACK bytes."""
    held: list[pa.RecordBatch] = []

    def messages() -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(held).combine_chunks()
        held.clear()
        block = rows["block"].to_numpy()
        order = np.argsort(block, kind="stable")
        ends = np.flatnonzero(np.diff(block[order], append=-1)) + 1
        for first, last in zip([0, *ends[:-1]], ends, strict=True):
            part = rows.take(pa.array(order[first:last])).select(TEXTS.names).cast(TEXTS).combine_chunks().to_batches()[0]
            data = part.serialize()
            yield pa.RecordBatch.from_arrays([pa.array([block[order[first]]], pa.int32()), pa.array([data.size], pa.int64()), pa.array([_TEXT.compress(data, asbytes=True)], pa.binary())], schema=PACKED)

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(b.nbytes for b in held) >= PACK:
            yield from messages()
    if held:
        yield from messages()
    trim()


def _opened(packed: pa.Table) -> pa.Table:
    parts = zip(packed["data"], packed["n"].to_pylist(), strict=True)
    return pa.Table.from_batches([pa.ipc.read_record_batch(_TEXT.decompress(x.as_buffer(), n), TEXTS) for x, n in parts], schema=TEXTS)


class Block:
    """The tokens of a block's rows, and the distinct keys of each order with the block's own member counts.

    gram is each token's trigram, by the windows of each stride; pair, context, token and before are where each trigram's
    lower orders are. Counts stand one stride after the other, those beyond the first as differences from the first.
    """

    def __init__(self, texts: pa.Table, length: int, frequent: list[str], strides: tuple[int, ...] = ()):
        from xxhash import xxh64_intdigest

        lists = pc.split_pattern(texts["t"].combine_chunks(), " ")
        self.sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = pc.list_flatten(lists).dictionary_encode()
        del lists
        ids, words = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary
        number = pc.fill_null(pc.index_in(words, value_set=pa.array(frequent, words.type)), RARE - 2).to_numpy(zero_copy_only=False).astype(np.int64) + 2
        hashes = np.where(number == RARE, np.fromiter((xxh64_intdigest(w.as_buffer()) for w in words), U, len(words)) | HASHED, number.astype(U))
        kinds = np.fromiter((0 if w[:1] == "\t" else 1 if w == "\n" else 2 for w in pc.utf8_slice_codeunits(words, 0, 1).to_pylist()), np.int8, len(words))
        del coded, words
        n = int(self.sizes.sum())
        self.row = np.repeat(np.arange(len(self.sizes), dtype=np.int32), self.sizes)
        pos = np.arange(n, dtype=np.int32)
        pos -= np.repeat((np.cumsum(self.sizes) - self.sizes).astype(np.int32), self.sizes)
        kind = kinds[ids]
        self.struct, self.bar = kind > 0, kind == 1
        # Tokens and the mark of a start have their places in the sorted keys, so that their counts need no sort.
        hashes = np.append(hashes, U(FIRST))
        singles, place = _distinct(hashes)
        tok = place[ids]
        ones, twos, toks, other, self.scored = [], [], [], [], []
        for stride in strides or (length,):
            off = _offsets(pos, length, stride)
            one, two = np.full(n, place[-1]), np.full(n, place[-1])
            one[1:] = np.where(off[1:] >= 1, tok[:-1], place[-1])
            two[2:] = np.where(off[2:] >= 2, tok[:-2], place[-1])
            # Windows of another stride change the contexts at their starts alone.
            at = np.flatnonzero((one != ones[0]) | (two != twos[0])) if ones else slice(None)
            for list_of, values in ((ones, one), (twos, two), (toks, tok)):
                list_of.append(values[at])
            other.append(at)
            self.scored.append(off > 0)
        del off, one, two, pos
        ones, twos, toks = (x[0] if len(x) == 1 else np.concatenate(x) for x in (ones, twos, toks))
        member = pc.fill_null(texts["is_member"], False).combine_chunks().to_numpy(zero_copy_only=False)[self.row]
        grams, gram = _distinct(_chained(singles, twos, ones, toks))
        self.gram, done = [gram[:n]], n
        for at in other[1:]:
            self.gram.append(gram[:n].copy())
            self.gram[-1][at] = gram[done : done + len(at)]
            done += len(at)
        c3 = [np.bincount(g[member], minlength=len(grams)) for g in self.gram]
        first = np.empty(len(grams), np.int32)
        first[gram] = np.arange(len(gram), dtype=np.int32)
        one, two, tok = ones[first], twos[first], toks[first]
        pairs, at = _distinct(np.concatenate([_chained(singles, one, tok), _chained(singles, two, one)]))
        self.pair, self.context, self.token, self.before = at[: len(first)], at[len(first) :], tok, one
        apart = lambda counts: np.concatenate([c - counts[0] if i else c for i, c in enumerate(counts)]).astype(np.int32)
        sums = lambda where, among: apart([np.bincount(where, c, len(among)).astype(np.int64) for c in c3])
        self.keys = [grams, pairs, singles]
        self.counts = [[apart(c3)], [sums(self.pair, pairs), sums(self.context, pairs)], [sums(self.token, singles), sums(self.before, singles)]]


    def forget(self) -> None:
        """Gives the keys and their places back, once the counts are there."""
        del self.keys, self.counts, self.pair, self.context, self.token, self.before
        trim()


def _offsets(pos: np.ndarray, length: int, stride: int) -> np.ndarray:
    """Places in windows of `length` tokens that start every `stride`: of those over a token, the one with the longest context."""
    return pos - np.maximum(0, (pos - length) // stride + 1) * stride


def _distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The sorted distinct keys, and the place of every key among them."""
    order = np.argsort(keys)
    ranked = keys[order]
    new = np.empty(len(keys), bool)
    new[:1] = True
    np.not_equal(ranked[1:], ranked[:-1], out=new[1:])
    place = np.empty(len(keys), np.int32)
    place[order] = np.cumsum(new, dtype=np.int32) - 1
    return ranked[new], place


def _dealt(keys: np.ndarray, buckets: int, bounds: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The places of sorted keys bucket by bucket, in order within each, and where the buckets begin and end.

    Short keys go by the first keys of the buckets but one (by a hash without these), hashes by their size.
    """
    cut = int(np.searchsorted(keys, HASHED))
    short = (_mix(keys[:cut]) >> U(32)) * U(buckets) >> U(32) if bounds is None else np.searchsorted(bounds, keys[:cut], "right").astype(U)
    rest = ((keys[cut:] ^ HASHED) >> U(31)) * U(buckets) >> U(32)
    owner = np.concatenate([short, rest]).astype(np.uint16 if buckets <= 1 << 16 else np.int64)
    order = np.argsort(owner, kind="stable").astype(np.int32)
    return order, np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=buckets))])


def _batches(columns: list[list], schema: pa.Schema) -> pa.Table:
    table = pa.table([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)
    columns.clear()
    trim()
    return pa.Table.from_batches(table.to_batches(BATCH), schema=schema)


def trim() -> None:
    """Gives memory that a Python worker has freed back to the system, as workers live on between tasks."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library; nothing to give back


ASK = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), *((f"n{i}", pa.int64()) for i in (3, 2, 1)), *((c, pa.binary()) for c in ("k3", "a3", "k2", "a2", "b2", "k1", "a1", "b1"))])
ANSWER = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), *((f"n{i}", pa.int64()) for i in (3, 2, 1)), *((c, pa.binary()) for c in ("a3", "a2", "b2", "a1", "b1")), ("total", pa.int64()), ("vocab", pa.int64())])
ORDERS = ((3, "a"), (2, "ab"), (1, "ab"))


def _sql(schema: pa.Schema) -> str:
    names = {pa.int32(): "int", pa.int64(): "bigint", pa.binary(): "binary", pa.float64(): "double", pa.bool_(): "boolean", pa.string(): "string"}
    return ", ".join(f"{f.name} {names[f.type]}" for f in schema)


def _ask(buckets: int, length: int, frequent: list[str], bounds: list[np.ndarray | None], strides: tuple[int, ...]):
    def run(packed: pa.Table) -> pa.Table:
        block, made = packed["block"][0].as_py(), Block(_opened(packed), length, frequent, strides)
        dealt = [_dealt(k, buckets, b) for k, b in zip(made.keys, bounds, strict=True)]
        out: dict[str, list] = {f.name: [] for f in ASK}
        for b in range(buckets):
            out["bucket"].append(b)
            out["block"].append(block)
            for (order, names), keys, counts, (places, ends) in zip(ORDERS, made.keys, made.counts, dealt, strict=True):
                part = places[ends[b] : ends[b + 1]]
                out[f"n{order}"].append(len(part))
                out[f"k{order}"].append(_pack_keys(keys[part]))
                for name, values in zip(names, counts, strict=True):
                    out[f"{name}{order}"].append(_pack(values.reshape(len(strides), -1)[:, part].reshape(-1)))
        del made, dealt, keys, counts, values, places
        return _batches(list(out.values()), ASK)

    return run


def _answer(strides: int):
    def run(asked: pa.Table) -> pa.Table:
        rows = asked.num_rows
        out: dict[str, list] = {f.name: [] for f in ANSWER}
        out["bucket"], out["block"] = asked["bucket"].to_pylist(), asked["block"].to_pylist()
        total = vocab = 0
        for order, names in ORDERS:
            sizes = asked[f"n{order}"].to_pylist()
            out[f"n{order}"] = sizes
            ends = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
            keys = np.zeros(int(ends[-1]), U)
            for r in range(rows):
                keys[ends[r] : ends[r + 1]] = _unpack_keys(asked[f"k{order}"][r].as_py(), sizes[r])
            found, inverse = _distinct(keys)
            del keys
            for name in names:
                sums = np.zeros((strides, len(found)), np.int64)
                for r in range(rows):  # a block's keys are distinct
                    counts = _unpack(asked[f"{name}{order}"][r].as_py(), sizes[r] * strides, np.int32).reshape(strides, -1)
                    for own, more in zip(sums, counts, strict=True):
                        own[inverse[ends[r] : ends[r + 1]]] += more
                out[f"{name}{order}"] = [_pack(sums[:, inverse[ends[r] : ends[r + 1]]].reshape(-1)) for r in range(rows)]
                if (order, name) == (1, "a"):  # a token counts as often whatever the windows
                    total, vocab = int(sums[0].sum()), int((sums[0] > 0).sum())
        out["total"], out["vocab"] = [total] * rows, [vocab] * rows
        return _batches(list(out.values()), ANSWER)

    return run


def loss(c3, c2, c1, d2, d1, total, vocab, w: float) -> np.ndarray:
    """`ngram.loss_sql` in arrays."""
    p1 = (c1 + 1e-1) / (total + 1e-1 * (vocab + 1))
    p2 = (w * c2 + 2e0 * p1) / (w * d1 + 2e0)
    p3 = (w * c3 + 2e0 * p2) / (w * d2 + 2e0)
    return np.floor(-np.log(p3) * 1000000 + 0.5).astype(np.int64)


def _counts(made: Block, told: pa.Table, bounds: list[np.ndarray | None], which: int) -> tuple:
    """The arguments of `loss` for each trigram of a block, from the answers of all buckets, for one of the strides."""
    strides = len(made.gram)

    def whole(order: int, names: str) -> list[np.ndarray]:
        places, sizes = _dealt(made.keys[3 - order], told.num_rows, bounds[3 - order])[0], told[f"n{order}"].to_pylist()
        out = []
        for name in names:
            counts = np.empty(len(places), np.int64)
            parts = (_unpack(told[f"{name}{order}"][r].as_py(), n * strides, np.int64).reshape(strides, -1) for r, n in enumerate(sizes))
            counts[places] = np.concatenate([np.zeros(0, np.int64), *(p[0] + p[which] if which else p[0] for p in parts)])
            out.append(counts)
        return out

    (c3,), (c2, d2), (c1, d1) = (whole(order, names) for order, names in ORDERS)
    return c3, c2[made.pair], c1[made.token], d2[made.context], d1[made.before], pc.sum(told["total"]).as_py(), pc.sum(told["vocab"]).as_py()


def _sums(length: int, frequent: list[str], bounds: list[np.ndarray | None], strides: tuple[int, ...], schema: pa.Schema):
    """A row per piece: the number, sum and largest of its losses, for each stride."""

    def run(packed: pa.Table, told: pa.Table) -> pa.Table:
        texts = _opened(packed)
        made = Block(texts, length, frequent, strides)
        told = told.sort_by("bucket")
        ids = texts["piece_id"].combine_chunks().dictionary_encode(null_encoding="encode")
        piece_of, pieces = ids.indices.to_numpy(zero_copy_only=False), len(ids.dictionary)
        texts_with = np.flatnonzero(made.sizes)
        starts, piece = (np.cumsum(made.sizes) - made.sizes)[texts_with], piece_of[made.row]
        columns = [ids.dictionary]
        for i in range(len(strides)):
            losses = np.where(made.scored[i], loss(*_counts(made, told, bounds, i), 1.0)[made.gram[i]], -1)
            most = np.full(pieces, -1)
            np.maximum.at(most, piece_of[texts_with], np.maximum.reduceat(losses, starts))
            own = piece[made.scored[i]]
            columns += [pa.array(np.bincount(own, minlength=pieces)), pa.array(np.bincount(own, losses[made.scored[i]].astype(float), pieces).astype(np.int64)), pa.array(most)]
            del losses, own
        del made, piece
        trim()
        return pa.table(columns, schema=schema)

    return run


def _score(length: int, frequent: list[str], bounds: list[np.ndarray | None], strides: tuple[int, ...], weights: tuple[float, ...], ks: tuple[int, ...], content_k: int, schema: pa.Schema):
    def run(packed: pa.Table, told: pa.Table) -> pa.Table:
        texts = _opened(packed)
        made = Block(texts, length, frequent, strides)
        counts = _counts(made, told.sort_by("bucket"), bounds, 0)
        made.forget()
        del told
        ids = texts["piece_id"].combine_chunks()
        known = pc.is_valid(ids).to_numpy(zero_copy_only=False)
        piece_of = np.unique(pc.fill_null(ids, -1).to_numpy(zero_copy_only=False), return_inverse=True)[1]
        rows, pieces = texts.num_rows, int(piece_of.max()) + 1
        per_row = lambda mask: np.bincount(made.row[mask], minlength=rows).astype(np.int64)
        lengths = [made.sizes, per_row(made.struct), per_row(made.bar)]
        keep = made.scored[0] & known[made.row]
        group, gram = 2 * piece_of[made.row[keep]].astype(np.int64) + made.struct[keep], made.gram[0][keep]
        out = []
        for w in weights:
            losses = loss(*counts, w)[gram]
            # Group and loss side by side in one number: values alone are sorted, the largest loss of a group first.
            bits = int(losses.max(initial=0)).bit_length()
            ranked = group << bits
            ranked |= (1 << bits) - 1 - losses
            del losses
            ranked.sort()
            owner, x = ranked >> bits, (1 << bits) - 1 - (ranked & ((1 << bits) - 1))
            del ranked
            p, s = owner >> 1, (owner & 1).astype(bool)
            sizes = np.bincount(owner, minlength=2 * pieces)
            rank = np.arange(len(owner))
            rank -= np.repeat(np.cumsum(sizes) - sizes, sizes)
            del owner
            add = lambda mask, p=p, x=x: np.bincount(p[mask], x[mask].astype(float), pieces).astype(np.int64)
            count = lambda mask, p=p: np.bincount(p[mask], minlength=pieces).astype(np.int64)
            masks = [np.ones(len(p), bool), s, *(s & (rank < k) for k in ks), ~s & (rank < content_k)]
            values = [v[piece_of] for m in masks for v in (add(m), count(m))]
            columns = [texts[c].combine_chunks() for c in PIECES] + [pa.array(np.full(rows, w))] + [pa.array(v) for v in (*lengths, *values)]
            out.append(pa.table(columns, schema=schema))
        del made, counts, keep, group, gram, x, p, s, rank
        trim()
        return pa.concat_tables(out)

    return run


def shown(rows: DataFrame, size: int) -> DataFrame:
    return rows.sample(min(1.0, SHOWN / size), 7)


def frequent_tokens(rows: DataFrame, text: str, size: int) -> list[str]:
    """The most frequent tokens of some of the texts, as `_joined` marks them."""
    toks = shown(rows, size).select(F.explode(F.split(_joined(text), " ")).alias("t")).where(F.length("t") <= LONGEST)
    found = toks.groupBy("t").agg(F.count(F.lit(1)).alias("n")).where("n > 1").orderBy(F.desc("n"), "t").limit(FREQUENT)
    return found.toArrow()["t"].to_pylist()


def range_bounds(rows: DataFrame, text: str, size: int, buckets: int, length: int, frequent: list[str]) -> list[np.ndarray]:
    """The first short key of each bucket but one, for each order: equal shares of the keys of some of the texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [b for b in batches if b.num_rows]
        for order, keys in enumerate(Block(pa.Table.from_batches(found).cast(TEXTS), length, frequent).keys if found else []):
            short = keys[: int(np.searchsorted(keys, HASHED))]
            if len(short):
                ends = short[np.arange(1, buckets) * len(short) // buckets].view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ends), order, np.int32)), pa.array(ends)], names=["o", "k"])
        trim()

    few = shown(rows, size).select(*PIECES, _joined(text).alias("t")).where("t IS NOT NULL")
    found = few.repartition(1).mapInArrow(run, "o int, k bigint").toArrow()
    order, keys = (found[c].to_numpy() for c in ("o", "k"))
    return [np.sort(keys[order == o]).view(U) for o in range(len(ORDERS))]


@dataclass(frozen=True)
class Lattice:
    """The tokens of texts whose token rows are never made: windows of `length` tokens, one after the other.

    With strides, windows start every strides[0] tokens; losses are then known for the windows of each stride, every one
    by a model of its own. `rows` has the pieces' columns and a text.
    """

    rows: DataFrame
    text: str = "text"
    length: int = 1024
    strides: tuple[int, ...] = ()


@dataclass(frozen=True)
class Model:
    """The counts that each block of a lattice asked for (`told`), beside the blocks' texts."""

    lattice: Lattice
    texts: DataFrame
    told: DataFrame
    frequent: list[str]
    bounds: list[np.ndarray | None]

    @property
    def strides(self) -> tuple[int, ...]:
        return self.lattice.strides or (self.lattice.length,)


def fit(tokens: Lattice) -> Model:
    """The target model of `ngram.fit`: the counts of members' trigrams, pairs and tokens for every block that has them."""
    rows, text, length = tokens.rows, tokens.text, tokens.length
    size = rows.agg(F.sum(F.octet_length(text))).first()[0] or 0
    cores = rows.sparkSession.sparkContext.defaultParallelism
    blocks = max(1, -(-size // BLOCK), min(cores, -(-size // LEAST)))
    frequent = frequent_tokens(rows, text, size) if blocks > 1 else []
    bounds = range_bounds(rows, text, size, blocks, length, frequent) if frequent else [None] * len(ORDERS)
    texts = rows.select(*PIECES, _joined(text).alias("t"), F.pmod(F.xxhash64("piece_id"), F.lit(blocks)).cast("int").alias("block")).where("t IS NOT NULL").mapInArrow(_pack_texts, _sql(PACKED))
    strides = tokens.strides or (length,)
    asked = texts.groupBy("block").applyInArrow(_ask(blocks, length, frequent, bounds, strides), _sql(ASK))
    told = asked.groupBy("bucket").applyInArrow(_answer(len(strides)), _sql(ANSWER))
    return Model(tokens, texts, told, frequent, bounds)


@dataclass(frozen=True)
class Losses:
    """The losses of every scored token of a lattice under its model. Blocks have whole pieces, so they sum up themselves."""

    model: Model

    def _each(self, run, schema: pa.Schema) -> DataFrame:
        return self.model.texts.groupBy("block").cogroup(self.model.told.groupBy("block")).applyInArrow(run, _sql(schema))

    def totals(self) -> DataFrame:
        """piece_id, and for the i-th stride n_i, sum_i and max_i of a piece's losses (-1 where it has none)."""
        m = self.model
        schema = pa.schema([("piece_id", pa.int64()), *((f"{c}_{i}", pa.int64()) for i in range(len(m.strides)) for c in ("n", "sum", "max"))])
        return self._each(_sums(m.lattice.length, m.frequent, m.bounds, m.strides, schema), schema)

    def statistics(self, ks: tuple[int, ...], content_k: int, weights: tuple[float, ...] = (1.0,)) -> DataFrame:
        """A row per piece's columns and checkpoint (ckpt): n_tok, n_struct, n_bar, and sums (s_) and numbers (n_) of its losses.

        They are taken over all, over the structural ones (struct_scored), over the k largest of these (top{k}) and over the
        content_k largest of the others (content{content_k}), by the windows of the first stride. Texts of one piece are
        taken together, texts without tokens give no row, and a null piece has lengths alone.
        """
        m = self.model
        names = ["all", "struct_scored", *(f"top{k}" for k in ks), f"content{content_k}"]
        schema = pa.schema([("piece_id", pa.int64()), ("group_id", pa.string()), ("is_member", pa.bool_()), ("split", pa.string()), ("ckpt", pa.float64()), *((c, pa.int64()) for c in ("n_tok", "n_struct", "n_bar")), *((x + n, pa.int64()) for n in names for x in ("s_", "n_"))])
        each = self._each(_score(m.lattice.length, m.frequent, m.bounds, m.strides, weights, ks, content_k, schema), schema)
        sums = [f"{x}{n}" for n in names for x in ("s_", "n_")]
        return each.groupBy("ckpt", *PIECES).agg(*(F.sum(c).alias(c) for c in ("n_tok", "n_struct", "n_bar")), *(F.first(c).alias(c) for c in sums))


def statistics(rows: DataFrame, text: str, ks: tuple[int, ...], content_k: int, weights: tuple[float, ...] = (1.0,), length: int = 1024) -> DataFrame:
    """`Losses.statistics` of texts, from fit to scores."""
    return Losses(fit(Lattice(rows, text, length))).statistics(ks, content_k, weights)


def mean(name: str) -> Column:
    """The mean of losses in natural units, cut to whole micro-nats; null of none."""
    return F.floor(F.try_divide(F.col(f"s_{name}"), F.col(f"n_{name}"))) / 1e6
