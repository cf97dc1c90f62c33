"""Benchmark decontamination: a BM25 inverted index of test items, searched with block-max WAND, then verified.

The items, in blocks of at most BLOCK_ITEMS (a proven bound of what is broadcast), are indexed with impacts
normalised by each item's score for its own text, so that one threshold in (0, 1] fits all items. Every
training text is cut into overlapping passages, each twice as long as the block's longest item, so any copy of
an item lies whole in one of them; each passage is a query and all items above the threshold are retrieved. A
text none of whose words is essential (items cannot pass without one) is skipped without loss, and so are, for
all passages of a text, the items for which even the whole text stays below the threshold. A retrieved item counts if its question and its answer (last sentence) both
share at least `overlap` of their word n-grams with the passage.

Defined results: null or blank texts and items match nothing; repeated rows each give their rows; an empty
benchmark gives no rows.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_arrow

K1, B = 1.2, 0.75
POSTINGS = 64
BLOCK_ITEMS = 20_000
#: ASCII bytes that are no letters or digits separate words.
SEPARATORS = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
SENTENCE = re.compile(r"(?<=[.!?:])\s+|\n+")
END = 1 << 60


def terms(text: str | None) -> list[bytes]:
    """Lower-case words as UTF-8, cut at ASCII marks and white space."""
    return (text or "").lower().encode().translate(SEPARATORS).split()


def question_answer(text: str) -> tuple[list[bytes], list[bytes]]:
    """The words of all sentences but the last, and of the last; a single sentence is question and answer."""
    parts = [p for p in (terms(s) for s in SENTENCE.split(text)) if p]
    if len(parts) < 2:
        return (parts[0], parts[0]) if parts else ([], [])
    return [w for p in parts[:-1] for w in p], parts[-1]


def grams(words: list[bytes], n: int) -> set[tuple[bytes, ...]]:
    return {tuple(words[i : i + n]) for i in range(len(words) - n + 1)}


class Index:
    """Impact-ordered postings by term, with block maxima."""

    def __init__(self, items: list[tuple[int, str]], threshold: float):
        kept = [(i, t) for i, t in items if terms(t)]
        self.ids = [i for i, _ in kept]
        self.texts = [t for _, t in kept]
        self.threshold = threshold
        bags = [Counter(terms(t)) for t in self.texts]
        sizes = [sum(b.values()) for b in bags]
        self.longest = max(sizes, default=0)
        mean = sum(sizes) / max(1, len(sizes))
        df = Counter(w for b in bags for w in b)
        idf = {w: math.log(1 + (len(bags) - n + 0.5) / (n + 0.5)) for w, n in df.items()}
        found: dict[bytes, list[tuple[int, float]]] = {w: [] for w in df}
        self.essential: set[bytes] = set()
        self.own: list[dict[bytes, float]] = []
        for at, (bag, size) in enumerate(zip(bags, sizes, strict=True)):
            own = {w: idf[w] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * size / mean)) for w, tf in bag.items()}
            total = sum(own.values())
            self.own.append({w: s / total for w, s in own.items()})
            rest = 0.0
            for w in sorted(own, key=lambda w: (-df[w], len(w), w)):  # the commonest may be missing without loss
                found[w].append((at, own[w] / total))
                rest += own[w] / total
                if rest >= threshold - 1e-9:
                    self.essential.add(w)
        self.items = {w: np.array([i for i, _ in p], np.int64) for w, p in found.items()}
        self.impacts = {w: np.array([s for _, s in p]) for w, p in found.items()}
        self.lists = {w: self._blocked(p) for w, p in found.items()}

    @staticmethod
    def _blocked(postings: list[tuple[int, float]]) -> tuple[list[int], list[float], list[float], float]:
        """Items, impacts, the greatest impact of each block, and the greatest of all."""
        impacts = [s for _, s in postings]
        return [i for i, _ in postings], impacts, [max(impacts[k : k + POSTINGS]) for k in range(0, len(impacts), POSTINGS)], max(impacts)

    def possible(self, words: set[bytes]) -> list[int]:
        """The items that some passage of a text with these words may bring above the threshold."""
        if self.essential.isdisjoint(words):
            return []
        hits = [w for w in words if w in self.items]
        sums = np.bincount(np.concatenate([self.items[w] for w in hits]), np.concatenate([self.impacts[w] for w in hits]), minlength=len(self.ids))
        return np.flatnonzero(sums >= self.threshold - 1e-9).tolist()

    def narrowed(self, items: list[int]) -> dict[bytes, tuple]:
        """The postings of these items alone."""
        if 4 * len(items) > len(self.ids):
            return self.lists
        found: dict[bytes, list[tuple[int, float]]] = {}
        for at in items:
            for w, s in self.own[at].items():
                found.setdefault(w, []).append((at, s))
        return {w: self._blocked(p) for w, p in found.items()}

    def search(self, words: set[bytes], lists: dict[bytes, tuple]) -> list[tuple[int, float]]:
        """Block-max WAND: all items of the lists whose score for this set of words reaches the threshold."""
        least = self.threshold - 1e-9
        cursors = [[p[0][0], 0, p] for w in words if (p := lists.get(w))]  # current item, place, postings
        out = []

        def move(c: list, item: int) -> None:
            at = bisect_left(c[2][0], item, c[1])
            c[1], c[0] = at, c[2][0][at] if at < len(c[2][0]) else END

        while cursors:
            cursors.sort(key=lambda c: c[0])
            bound, pivot = 0.0, None
            for k, c in enumerate(cursors):
                if c[0] == END:
                    break
                bound += c[2][3]
                if bound >= least:
                    pivot = k
                    break
            if pivot is None:
                return out
            item = cursors[pivot][0]
            while pivot + 1 < len(cursors) and cursors[pivot + 1][0] == item:
                pivot += 1
            blocks, ends = 0.0, []
            for c in cursors[: pivot + 1]:
                at = bisect_left(c[2][0], item, c[1]) // POSTINGS
                if at < len(c[2][2]):
                    blocks += c[2][2][at]
                    ends.append(c[2][0][min(len(c[2][0]), (at + 1) * POSTINGS) - 1])
            if blocks < least:
                beyond = cursors[pivot + 1][0] if pivot + 1 < len(cursors) else END
                to = max(item + 1, min([beyond, *(e + 1 for e in ends)]))
                for c in cursors[: pivot + 1]:
                    if c[0] < to:
                        move(c, to)
            elif cursors[0][0] == item:
                score = sum(c[2][1][c[1]] for c in cursors[: pivot + 1])
                if score >= least:
                    out.append((item, score))
                for c in cursors[: pivot + 1]:
                    move(c, item + 1)
            else:
                for c in cursors[:pivot]:
                    if c[0] < item:
                        move(c, item)
        return out

    def matches(self, text: str | None, overlap: float, n: int) -> Iterator[tuple[int, float, float, float]]:
        """Item id, best score, and the shares of question and answer found, of each verified item."""
        words = terms(text)
        if not words or not self.ids or not (items := self.possible(set(words))):
            return
        lists = self.narrowed(items)
        size = max(1, 2 * self.longest)
        best: dict[int, tuple[float, float, float]] = {}
        for start in range(0, max(1, len(words) - size // 2), max(1, size // 2)):
            passage = words[start : start + size]
            for at, score in self.search(set(passage), lists):
                found = self.verify(at, passage, n)
                if min(found) >= overlap - 1e-9:
                    best[at] = max(best.get(at, (0.0, 0.0, 0.0)), (score, *found))
        for at in sorted(best):
            yield self.ids[at], *best[at]

    def verify(self, at: int, passage: list[bytes], n: int) -> tuple[float, float]:
        shares = []
        for part in question_answer(self.texts[at]):
            k = max(1, min(n, len(part)))
            own = grams(part, k)
            shares.append(len(own & grams(passage, k)) / max(1, len(own)))
        return shares[0], shares[1]


def contaminated(docs: DataFrame, benchmark: DataFrame, text: str = "text", threshold: float = 0.6, overlap: float = 0.6, n: int = 4, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """doc_id, item_id, score, question_overlap, answer_overlap for each text and verified test item."""
    spark = docs.sparkSession
    schema = "doc_id bigint, item_id bigint, score double, question_overlap double, answer_overlap double"
    items = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), F.col("text").alias("text")).where("text is not null")
    blocks = max(1, math.ceil(items.count() / block_items * 1.2))
    out = None
    for b in range(blocks):
        own = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        index = spark.sparkContext.broadcast(Index([tuple(r) for r in own.toLocalIterator()], threshold))

        def find(batch: pa.RecordBatch, index=index) -> Iterator[pa.RecordBatch]:
            rows = [(i, *m) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for m in index.value.matches(t, overlap, n)]
            names = ["doc_id", "item_id", "score", "question_overlap", "answer_overlap"]
            kinds = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kinds[k]) for k in range(5)], names=names)

        part = in_arrow(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col(text).alias("text")), schema, find)
        out = part if out is None else out.unionByName(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, text: str = "text", **options) -> DataFrame:
    """The rows of `docs` whose text holds no test item; judged in place, without a join."""
    spark = docs.sparkSession
    threshold, overlap, n = options.get("threshold", 0.6), options.get("overlap", 0.6), options.get("n", 4)
    items = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), F.col("text").alias("text")).where("text is not null")
    blocks = max(1, math.ceil(items.count() / options.get("block_items", BLOCK_ITEMS) * 1.2))
    at = docs.columns.index(text)
    for b in range(blocks):
        own = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b)
        index = spark.sparkContext.broadcast(Index([tuple(r) for r in own.toLocalIterator()], threshold))

        def keep(batch: pa.RecordBatch, index=index) -> Iterator[pa.RecordBatch]:
            flags = [next(index.value.matches(t, overlap, n), None) is None for t in batch.column(at).to_pylist()]
            yield batch.filter(pa.array(flags, pa.bool_()))

        docs = in_arrow(docs, docs.schema, keep)
    return docs
