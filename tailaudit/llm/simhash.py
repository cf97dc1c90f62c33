"""SimHash near-duplicates, linked through a generalised pigeonhole index.

`plan` groups correlated bits into partitions and gives each its own threshold by dynamic programming over
estimated candidate counts, so that two fingerprints within `distance` bits must be within some partition's
threshold there (thresholds sum to distance - partitions + 1; -1 leaves a partition out). Fingerprints are
indexed by each partition's bits and probed by all bits within its threshold; candidates are verified.

A bucket never emits all its pairs: every member close to the bucket's hub (its most frequent fingerprint) is
linked to the hub alone, and only members that are not close to it are compared with the others. Links between
different fingerprints are all kept up to connectivity, which is what components need.

Defined results: a text without words has fingerprint zero; null ids are ordinary rows and their component_id
is the least id of the component that is not null (null if there is none); repeated rows share a component.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, in_arrow, row_key
from .components import components

SEED, DISTANCE, SLICE = 42, 4, 1 << 16
PLAN_ROWS, PLAN_PAIRS = 20_000, 400_000
#: Relative cost of one probe signature and of one candidate.
SIGNATURE, CANDIDATE = 1.0, 0.03


def majority(hashes: np.ndarray) -> int:
    """The 64 bits that are set in over half of the hashes, as a signed integer; zero of none."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), SLICE):
        ones += np.unpackbits(np.ascontiguousarray(hashes[at : at + SLICE]).view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes)).view(np.int64)[0])


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 (seed 42) of each shingle of `width` words, A-Z lower-cased; the whole sequence if it is shorter."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    n = max(1, len(words) - width + 1)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    last = ends[width - 1 :] if len(words) >= width else ends[-1:]
    return np.fromiter((xxh64_intdigest(joined[a:b], SEED) for a, b in zip(starts[:n].tolist(), last.tolist(), strict=True)), np.uint64, n)


def fingerprints(docs: DataFrame, text: str = "text", width: int = 4) -> DataFrame:
    """doc_id, fp (the 64 bits as a signed integer)."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([majority(shingle_hashes(t, width)) for t in batch.column(1).to_pylist()], pa.int64())], names=["doc_id", "fp"])

    return in_arrow(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col(text).alias("text")), "doc_id bigint, fp bigint", run)


def hexadecimal(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


# -- planning ---------------------------------------------------------------------------------------------------


def grouped_bits(bits: np.ndarray, parts: int) -> list[list[int]]:
    """64 bit numbers in `parts` groups of nearly equal size, correlated bits together."""
    with np.errstate(invalid="ignore", divide="ignore"):
        near = np.abs(np.nan_to_num(np.corrcoef(bits.T))) if len(bits) > 1 else np.eye(64)
    free, out = set(range(64)), []
    for p in range(parts):
        size = 64 // parts + (p < 64 % parts)
        group = [max(free, key=lambda b: (near[b, list(free)].sum(), -b))]
        free -= set(group)
        while len(group) < size:
            group.append(max(free, key=lambda b: (near[b, group].sum(), -b)))
            free.discard(group[-1])
        out.append(sorted(group))
    return out


def thresholds(counts: list[list[float]], total: int) -> tuple[float, list[int]]:
    """The thresholds (from -1) of each partition that sum to `total` at least cost; counts[i][t + 1] is the cost of t."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for costs in counts:
        new: dict[int, tuple[float, list[int]]] = {}
        for spent, (cost, chosen) in best.items():
            for at, c in enumerate(costs):
                key = spent + at
                if key not in new or cost + c < new[key][0]:
                    new[key] = (cost + c, [*chosen, at - 1])
        best = new
    return best.get(total + len(counts), (math.inf, []))


def plan(sample: np.ndarray, n: int, distance: int) -> list[tuple[list[int], int]]:
    """Partitions (bit numbers) and thresholds for n fingerprints, from a bounded sample that only steers cost."""
    sample = np.asarray(sample, np.int64).view(np.uint64)
    bits = ((sample[:, None] >> np.arange(64, dtype=np.uint64)) & np.uint64(1)).astype(float)
    draw = np.random.default_rng(7)
    pairs = draw.integers(0, max(1, len(sample)), (2, PLAN_PAIRS)) if len(sample) > 1 else np.zeros((2, 0), int)
    differ = sample[pairs[0]] ^ sample[pairs[1]] if pairs.size else np.zeros(0, np.uint64)
    best, chosen = math.inf, []
    for parts in (p for p in range(1, 17) if p <= distance + 1):
        groups = grouped_bits(bits, parts)
        costs = []
        for g in groups:
            mask = np.uint64(sum(1 << b for b in g))
            apart = np.bitwise_count(differ & mask)
            row = [0.0]
            for t in range(4):
                signatures = sum(math.comb(len(g), e) for e in range(t + 1))
                share = max(float((apart <= t).mean()) if len(apart) else 0.0, signatures / 2.0 ** len(g))
                row.append(math.inf if signatures > 3000 else SIGNATURE * n * signatures + CANDIDATE * share * n * n / 2)
            costs.append(row)
        cost, t = thresholds(costs, distance - parts + 1)
        if cost < best:
            best, chosen = cost, [(g, x) for g, x in zip(groups, t, strict=True) if x >= 0]
    return chosen


# -- linking ----------------------------------------------------------------------------------------------------


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >= 1 << 63 else mask


def link(nodes: DataFrame, distance: int, steps: list[tuple[list[int], int]] | None = None) -> DataFrame:
    """Links (a, b) among nodes: node bigint, fp bigint, weight bigint.

    Nodes are linked if their fp differ in at most `distance` bits; links implied by a common hub are left out.
    """
    if steps is None:
        n = nodes.count()
        share = int(1_000_000 * min(1.0, PLAN_ROWS / max(1, n)))
        sample = nodes.where(F.pmod(F.xxhash64("fp", F.lit("plan")), F.lit(1_000_000)) < share).select("fp").toLocalIterator()
        steps = plan(np.array([r["fp"] for r in sample], np.int64), n, distance)

    def close(a: str, b: str) -> Column:
        return F.bit_count(F.col(f"{a}fp").bitwiseXOR(F.col(f"{b}fp"))) <= distance

    own = ["node", "fp"]

    def keyed(only: list[tuple[int, list[int], int]], probe: bool) -> DataFrame:
        keys = []
        for p, group, t in only:
            masked = F.col("fp").bitwiseAND(F.lit(_signed(sum(1 << b for b in group))))
            flips = [0] + [sum(1 << b for b in c) for e in range(1, (t if probe else 0) + 1) for c in combinations(group, e)]
            flipped = F.transform(F.array(*(F.lit(_signed(f)) for f in flips)), _flip_of(masked)) if len(flips) > 1 else F.array(masked)
            keys.append(F.transform(flipped, _struct_of(p)))
        return nodes.select(*own, "weight", F.explode(F.concat(*keys)).alias("k")).select("k.p", "k.key", *own, "weight")

    numbered = [(p, g, t) for p, (g, t) in enumerate(steps)]
    index = keyed(numbered, False)
    hubs = index.groupBy("p", "key").agg(F.count(F.lit(1)).alias("n"), F.max_by(F.struct(*own), F.struct("weight", "node")).alias("h"))
    hubs = hubs.select("p", "key", "n", *(F.col(f"h.{c}").alias(f"h_{c}") for c in own))
    out = None

    def star(rows: DataFrame) -> DataFrame:
        return rows.where(F.col("near") & (F.col("node") != F.col("h_node"))).select(F.col("node").alias("a"), F.col("h_node").alias("b"))

    def pairs(left: DataFrame, right: DataFrame) -> DataFrame:
        # Left rows are not near their hub. A pair of two such rows comes up from both sides and is kept by one, a pair with a near row only from this side.
        left = left.select("p", "key", *(F.col(c).alias(f"x_{c}") for c in own))
        right = right.select("p", "key", "near", *own)
        apart = (F.col("x_node") != F.col("node")) & (F.col("near") | (F.col("x_node") < F.col("node")))
        return left.join(right, ["p", "key"]).where(apart & close("x_", "")).select(F.col("x_node").alias("a"), F.col("node").alias("b"))

    exact, wider = [s for s in numbered if s[2] == 0], [s for s in numbered if s[2] > 0]
    parts = []
    if exact:
        rows = keyed(exact, False).join(hubs.where("n > 1"), ["p", "key"]).withColumn("near", close("", "h_"))
        parts += [star(rows), pairs(rows.where("NOT near"), rows)]
    if wider:
        rows = keyed(wider, False).join(hubs, ["p", "key"]).withColumn("near", close("", "h_"))
        probes = keyed(wider, True).join(hubs, ["p", "key"]).withColumn("near", close("", "h_"))
        parts += [star(probes), pairs(probes.where("NOT near"), rows).unionByName(pairs(rows.where("NOT near"), probes))]
    for part in parts:
        out = part if out is None else out.unionByName(part)
    return out.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _struct_of(p: int):
    return lambda key: F.struct(F.lit(p).alias("p"), key.alias("key"))


def _flip_of(masked: Column):
    return lambda flip: masked.bitwiseXOR(flip)


def near_duplicates(docs: DataFrame, text: str = "text", width: int = 4, distance: int = DISTANCE) -> DataFrame:
    """doc_id, fp, component_id of every row."""
    marked = cut(fingerprints(docs, text, width))
    nodes = marked.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("weight"))
    links = link(nodes.select(F.col("fp").alias("node"), "fp", "weight"), distance)
    roots = components(links)
    told = nodes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = told.groupBy("root").agg(F.min("first").alias("component_id"))
    return marked.join(told.join(least, "root").select("fp", "component_id"), "fp")


# -- one of each group --------------------------------------------------------------------------------------------


def keep_one(docs: DataFrame, text: str = "text") -> DataFrame:
    """The rows of `docs` with one document (least doc_id) of each group of near-duplicates.

    Near-duplicates are linked by a Jaccard similarity of their sets of five-word shingles of 0.8 or more. Texts
    without words form one group; of repeated rows one stays; null ids come last; the columns are those of `docs`.
    """
    from . import jaccard

    key, copies = f"_key_{uuid.uuid4().hex}", f"_copies_{uuid.uuid4().hex}"
    marked = cut(jaccard.sketched(docs, text))
    roots = jaccard.link(docs, marked, text)
    rows = marked.select("node", "_key", "doc_id").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    order = F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("_key"))
    kept = rows.groupBy("root").agg(F.min(order).getField("_key").alias("_key"))
    counted = rows.groupBy("_key").agg(F.count(F.lit(1)).alias("n"))
    chosen = kept.join(counted, "_key").select(F.col("_key").alias(key), F.col("n").alias(copies))
    found = docs.withColumn(key, row_key("doc_id", text)).join(chosen, key)
    repeated = found.where(F.col(copies) > 1).dropDuplicates([key])
    return found.where(F.col(copies) == 1).unionByName(repeated).select(*docs.columns)
