"""Pairs of texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more, up to connectivity.

Candidates come from two indexes over the same shingle hashes: the planned SimHash partitions (fingerprints within
`simhash.DISTANCE` bits), and min-hash bands for the pairs that a 64-bit fingerprint cannot bring together: at a
similarity of 0.8 about ten bits differ. A pair at 0.8 shares one of BANDS bands of ROWS min-hashes with a
probability of 0.99997. Four bits of each min-hash go with a row, and a candidate with over MOST_APART of them apart
is left out (at 0.8 fifteen are expected, s.d. 3.5: two pairs in a thousand at exactly 0.8 go, fewer above it). The
intersection of the whole sets decides every other candidate.

A bucket never compares all its pairs: its rows meet a hub, the row with the most company in all its buckets, and once
more the next such row. What is left apart in shared buckets meets through its rarest shingles: sets at 0.8 share one so
early in an order from rare to frequent that the rest of either can still make up the overlap, so rows whose own rare
shingles use up what may differ are never brought together by the frequent ones. This step is exact. Shingles are
compared by 64-bit hashes.

Defined results: a text without words has the empty set, which equals any other empty set; a text of fewer than five
words has its whole sequence as its one shingle; very long texts are hashed in slices; an empty table gives no links.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import rolling, simhash
from .common import cut, drop_cut, in_arrow, row_key
from .components import components

WIDTH = 5
#: The least similarity, in tenths, so that the verdict is one of whole numbers.
TENTHS = 8
BANDS, ROWS, SLICE = 20, 4, 8192
HUB_ROUNDS = 2
#: The ratio of sizes that one class of sizes spans; it steers the work alone.
CLASS = 1.03
MOST_APART, SKETCH = 25, [f"s{i}" for i in range(BANDS * ROWS // 16)]
U = np.uint64
MULTIPLIERS = np.random.default_rng(20240301).integers(1, 2**63, BANDS * ROWS, dtype=np.int64).view(U) | U(1)


def shingles(text: str | None) -> np.ndarray:
    """The sorted distinct hashes of each run of five words, A-Z lower-cased; of all words if there are fewer."""
    values = rolling.word_values((text or "").encode().lower())[0]
    if not len(values):
        return np.zeros(0, np.int64)
    at = np.arange(max(1, len(values) - WIDTH + 1))
    return np.unique(rolling.Ranges(values)(at, np.minimum(at + WIDTH, len(values))).view(np.int64))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One key for each band of min-hashes, then four bits of every min-hash, packed; none for an empty set."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    least = np.full(BANDS * ROWS, U(2**64 - 1))
    with np.errstate(over="ignore"):
        for at in range(0, len(hashes), SLICE):
            x = hashes[at : at + SLICE].view(U)[None, :] * MULTIPLIERS[:, None]
            x ^= x >> U(31)
            np.minimum(least, x.min(axis=1), out=least)
        keys = rolling.mix(np.arange(BANDS, dtype=U))
        for r in range(ROWS):
            keys = rolling.mix(keys ^ least[r::ROWS])
        packed = ((least & U(15)).reshape(-1, 16) << (U(4) * np.arange(16, dtype=U))).sum(axis=1, dtype=U)
    return np.concatenate([keys, packed]).view(np.int64)


def _keyed(docs: DataFrame, text: str) -> DataFrame:
    return docs.select(row_key("doc_id", text).alias("_key"), F.col("doc_id").cast("bigint").alias("doc_id"), F.col(text).alias("text"))


def _lists(sets: list[np.ndarray]) -> pa.Array:
    ends = np.concatenate([[0], np.cumsum([len(x) for x in sets])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*sets, np.zeros(0, np.int64)])))


def whole(rows: DataFrame) -> DataFrame:
    """_key and s, the shingle set, of rows with _key and text."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([batch.column(0), _lists([shingles(t) for t in batch.column(1).to_pylist()])], names=["_key", "s"])

    return in_arrow(rows.select("_key", "text"), "_key bigint, s array<bigint>", run, 1 << 20)


def sketched(docs: DataFrame, text: str = "text") -> DataFrame:
    """_key (of doc_id and text), doc_id, node (a hash of the shingle set), n (its size), fp (its SimHash) and bands."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        nodes, sizes, fps, bands = [], [], [], []
        for x in (shingles(t) for t in batch.column(2).to_pylist()):
            nodes.append(xxh64_intdigest(x.tobytes()))
            sizes.append(len(x))
            fps.append(simhash.majority(x.view(U)))
            bands.append(band_keys(x))
        columns = [pa.array(np.array(nodes, U).view(np.int64)), pa.array(sizes, pa.int64()), pa.array(fps, pa.int64()), _lists(bands)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns], names=["_key", "doc_id", "node", "n", "fp", "bands"])

    return in_arrow(_keyed(docs, text), "_key bigint, doc_id bigint, node bigint, n bigint, fp bigint, bands array<bigint>", run)


def _fit(a: str, b: str) -> Column:
    """Whether sets of these sizes can be similar enough."""
    return F.least(a, b) * 10 >= F.greatest(a, b) * TENTHS


def _near(a: str, b: str) -> Column:
    """Whether the sketches of two rows differ in few enough min-hashes."""
    apart = F.lit(0)
    for s in SKETCH:
        x = F.col(a + s).bitwiseXOR(F.col(b + s))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        apart = apart + F.bit_count(x.bitwiseAND(F.lit(0x1111111111111111)))
    return apart <= MOST_APART


def similar(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar enough."""
    side = lambda c: sets.select(F.col("node").alias(c), F.col("s").alias(f"s_{c}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", F.size("s_a").alias("na"), F.size("s_b").alias("nb"), F.size(F.array_intersect("s_a", "s_b")).alias("c"))
    return both.where(F.col("c") * 10 >= (F.col("na") + F.col("nb") - F.col("c")) * TENTHS).select("a", "b")


def _pair(x: str, y: str) -> tuple[Column, Column]:
    return F.greatest(x, y).alias("a"), F.least(x, y).alias("b")


def close_fingerprints(nodes: DataFrame) -> DataFrame:
    """Candidates (a, b) whose fingerprints are equal or within simhash.DISTANCE bits, linked through the SimHash partitions."""
    first = nodes.groupBy("fp").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("weight"))
    links = simhash.link(first.select(F.col("fp").alias("node"), "fp", "weight"), simhash.DISTANCE)
    of = lambda c: first.select(F.col("fp").alias(c), F.col("least").alias(f"_{c}"))
    apart = links.join(of("a"), "a").join(of("b"), "b").select(*_pair("_a", "_b"))
    same = nodes.join(first.where("weight > 1"), "fp").where("node <> least").select(*_pair("node", "least"))
    return apart.unionByName(same)


def _size_class(n: Column) -> Column:
    return F.floor(F.ln(n.cast("double")) / F.ln(F.lit(CLASS)))


def early(rows: DataFrame, roots: DataFrame, sets: DataFrame) -> DataFrame:
    """Candidates (a, b) of different roots among the rows of buckets with several roots; none at 0.8 is missing.

    In an order from rare to frequent, with `at` shingles before the first common one, a set of n shares at most n - at,
    and must share 4/9 of both sizes; so the other one's size has an upper end. Each shingle's rows of its main root meet
    the others alone, and these only within the classes of sizes that they can be similar to.
    """
    several = rows.join(roots, "node").groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
    nodes = rows.join(several, "key", "left_semi").select("node").distinct()
    each = sets.join(nodes, "node", "left_semi").select("node", F.size("s").alias("n"), F.explode("s").alias("t"))
    often = each.groupBy("t").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    order = each.join(often, "t").groupBy("node", "n").agg(F.sort_array(F.collect_list(F.struct("df", "t"))).alias("o"))
    # Shingles of one set alone come before these; they meet none.
    at = F.col("n") - F.col("k") + F.col("i")
    front = order.select("node", "n", F.size("o").alias("k"), F.posexplode("o").alias("i", "x")).select("node", "n", at.alias("at"), F.col("x.t").alias("t")).where(F.col("at") * 10 <= F.col("n") * (10 - TENTHS))
    front = cut(front.join(roots, "node"))
    most = front.groupBy("t", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("t").agg(F.max(F.struct("c", "root")).alias("most"), F.count(F.lit(1)).alias("roots")).where("roots > 1")
    spread = front.join(most.select("t", F.col("most.root").alias("main")), "t").withColumn("class", _size_class(F.col("n")))
    low, high = F.ceil(F.col("n") * TENTHS / 10), F.floor((F.col("n") * 10 - F.col("at") * (10 + TENTHS)) / TENTHS)
    other = spread.where("root <> main").select("t", *(F.col(c).alias(f"x_{c}") for c in ("node", "n", "at", "root")), low.alias("low"), high.alias("high")).where("low <= high")
    other = other.select("t", *(f"x_{c}" for c in ("node", "n", "at", "root")), F.explode(F.sequence(_size_class(F.col("low")), _size_class(F.col("high")))).alias("class"))
    enough = F.least(F.col("n") - F.col("at"), F.col("x_n") - F.col("x_at")) * (10 + TENTHS) >= (F.col("n") + F.col("x_n")) * TENTHS
    apart = (F.col("x_root") != F.col("root")) & ((F.col("root") == F.col("main")) | (F.col("x_node") < F.col("node"))) & _fit("x_n", "n") & enough
    return other.join(spread, ["t", "class"]).where(apart).select(*_pair("x_node", "node"))


def link(docs: DataFrame, marked: DataFrame, text: str = "text") -> DataFrame:
    """node, root of every set that shares a key with another one; `marked` is what `sketched` returns for docs, read back."""
    nodes = marked.where("n > 0").groupBy("node").agg(F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("bands").alias("bands"), F.count(F.lit(1)).alias("weight"), F.min("_key").alias("_key"))
    keyed = nodes.select("node", F.explode(F.slice("bands", 1, BANDS)).alias("key"))
    often = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("c"), F.bit_xor(F.xxhash64("node")).alias("m")).where("c > 1")
    # Keys with the same members would compare the same rows, so a key gives way to a hash of its members.
    shared = keyed.join(often, "key").select("node", F.xxhash64("c", "m").alias("key")).distinct()
    sketch = [F.element_at("bands", BANDS + 1 + i).alias(c) for i, c in enumerate(SKETCH)]
    rows = cut(shared.join(nodes.select("node", "n", "fp", "weight", "_key", *sketch), "node"))
    facts = cut(rows.groupBy("node").agg(F.first("fp").alias("fp"), F.first("_key").alias("_key")))
    rows = rows.drop("fp", "_key")
    # Only sets with a shared key are made again in full, from one row each.
    texts = _keyed(docs, text).join(facts.select("_key"), "_key", "left_semi").dropDuplicates(["_key"])
    sets = cut(whole(texts).join(facts.select("_key", "node"), "_key").select("node", "s"))
    links, roots = None, facts.select("node", F.col("node").alias("root"))

    def joined(found: DataFrame) -> bool:
        """Adds the similar pairs among those found; components are merged by the links between their roots alone."""
        nonlocal links, roots
        new = cut(similar(found.distinct(), sets))
        if new.isEmpty():
            drop_cut(new)
            return False
        links = new if links is None else links.unionByName(new)
        of = lambda c: roots.select(F.col("node").alias(c), F.col("root").alias(f"_{c}"))
        merged = components(new.join(of("a"), "a").join(of("b"), "b").select(*_pair("_a", "_b")))
        roots = cut(roots.join(merged.select(F.col("node").alias("root"), F.col("root").alias("top")), "root", "left").select("node", F.coalesce("top", "root").alias("root")))
        return True

    company = rows.join(rows.groupBy("key").agg(F.count(F.lit(1)).alias("c")), "key").groupBy("node").agg(F.sum("c").alias("rank"))
    company = cut(company)
    joined(close_fingerprints(facts))
    for _ in range(HUB_ROUNDS):
        state = cut(rows.join(roots, "node").join(company, "node"))
        hubs = cut(state.groupBy("key").agg(F.max(F.struct("rank", "weight", "node", "n", "root", *SKETCH)).alias("h"), F.min("root").alias("low"), F.max("root").alias("high")).where("low < high").select("key", "h"))
        near = state.join(hubs, "key").where((F.col("root") != F.col("h.root")) & _fit("n", "h.n") & _near("", "h."))
        found = joined(near.select(*_pair("node", "h.node")))
        met = company.join(hubs.select("h.node").distinct(), "node", "left_semi").select("node", F.lit(0).cast("bigint").alias("rank"))
        rest = cut(company.join(met, "node", "left_anti").unionByName(met))
        for frame in (state, hubs, company):
            drop_cut(frame)
        company = rest
        if not found:
            break
    joined(early(rows, roots, sets))
    roots = cut(roots)
    for frame in (company, rows, facts, sets, links):
        if frame is not None:
            drop_cut(frame)
    return roots
