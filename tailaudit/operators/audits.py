"""Audits of the corpus itself: duplicates across the split, contamination, parse logs and cost counters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def straddling(pieces: DataFrame, key: list[str]) -> DataFrame:
    """Keys that both members and non-members have, with how many of each; one partial aggregate."""
    own = pieces.groupBy(*key).agg(F.sum(F.col("is_member").cast("int")).alias("members"), F.sum((~F.col("is_member")).cast("int")).alias("non_members"))
    return own.where("members > 0 AND non_members > 0")


def normalised(text: str = "text"):
    """Lower case, runs of anything but letters and digits as one space."""
    return F.trim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " "))


#: Min-hashes, and how many of them make a band: a pair at a similarity of 0.8 shares a band with a probability of 0.99997.
HASHES, ROWS = 80, 4


def shingle_sets(docs: DataFrame, width: int = 5) -> DataFrame:
    """doc_id, s: the distinct shingles of `width` normalised words, hashed; all words of a shorter text; empty texts go."""
    words = F.filter(F.split(normalised(), " "), lambda w: w != "")
    w = docs.select("doc_id", words.alias("w")).where(F.size("w") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("w") - (width - 1)))
    return w.select("doc_id", F.array_sort(F.array_distinct(F.transform(starts, lambda i: F.xxhash64(F.slice("w", i, F.lit(width)))))).alias("s"))


def near_classes(docs: DataFrame, width: int = 5, tenths: int = 8, hub_rounds: int = 2) -> DataFrame:
    """doc_id, class_id (least doc_id): texts linked, directly or through others, by a Jaccard similarity of tenths / 10.

    Equal sets count once. A band's texts are compared with its most frequent one, round by round, and then only those
    of different classes with each other; whole sets decide every pair.
    """
    from tailaudit.plans.storage import cut

    from .graph import components

    sets = cut(shingle_sets(docs, width).withColumn("node", F.xxhash64("s")))
    nodes = cut(sets.groupBy("node").agg(F.first("s").alias("s"), F.count(F.lit(1)).alias("weight")))
    sig = F.array(*(F.array_min(F.transform("s", _rehash(k))) for k in range(HASHES)))
    bands = F.transform(F.sequence(F.lit(0), F.lit(HASHES // ROWS - 1)), lambda b: F.xxhash64(b, F.slice("sig", b * ROWS + 1, F.lit(ROWS))))
    keyed = nodes.select("node", "weight", sig.alias("sig")).select("node", "weight", F.explode(bands).alias("key"))
    rows = cut(keyed.join(keyed.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("key"), "key"))
    links, roots = None, rows.select("node", F.col("node").alias("root")).distinct()

    def linked(found: DataFrame) -> None:
        nonlocal links, roots
        side = lambda c: nodes.select(F.col("node").alias(c), F.col("s").alias(f"s_{c}"))
        common = F.size(F.array_intersect("s_a", "s_b"))
        pairs = found.select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct().join(side("a"), "a").join(side("b"), "b")
        new = cut(pairs.where(common * 10 >= (F.size("s_a") + F.size("s_b") - common) * tenths).select("a", "b"))
        links = new if links is None else links.unionByName(new)
        roots = cut(components(links))

    def state() -> DataFrame:
        return rows.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))

    for _ in range(hub_rounds):
        now = state()
        hubs = now.groupBy("key").agg(F.max(F.struct("weight", "node", "root")).alias("h"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi")
        linked(now.join(hubs.select("key", "h"), "key").where(F.col("root") != F.col("h.root")).select(F.col("node").alias("x"), F.col("h.node").alias("y")))
    now = state()
    most = now.groupBy("key", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("key").agg(F.max_by("root", F.struct("c", "root")).alias("main"), F.count(F.lit(1)).alias("k")).where("k > 1").select("key", "main")
    mixed = now.join(most, "key")
    other = mixed.where("root <> main").select("key", F.col("node").alias("x"), F.col("root").alias("x_root"))
    linked(other.join(mixed, "key").where((F.col("x_root") != F.col("root")) & ((F.col("root") == F.col("main")) | (F.col("x") < F.col("node")))).select("x", F.col("node").alias("y")))
    all_of = sets.select("doc_id", "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    return all_of.join(all_of.groupBy("root").agg(F.min("doc_id").alias("class_id")), "root").select("doc_id", "class_id")


def _rehash(k: int):
    return lambda x: F.xxhash64(x, F.lit(k))


#: Items of fewer words than this are compared with every text, in blocks of at most SHORT_ITEMS.
LEAST_WORDS, SHORT_ITEMS = 3, 10_000


def contained_items(items: DataFrame, docs: DataFrame, width: int = 8) -> DataFrame:
    """item_id, doc_id of items whose text stands in a document.

    An item's words but its first and last stand whole in any text that holds it, so up to `width` of them make the
    probe, and containment decides. Items without such a word are compared with every text (a stated set, in blocks).
    """
    words = lambda c: F.regexp_extract_all(c, F.lit(r"([\p{L}\p{N}]+)"), F.lit(1))
    own = items.where("length(trim(text)) > 0").select("item_id", F.col("text").alias("item"), words(F.col("text")).alias("w"))
    long = own.where(F.size("w") >= LEAST_WORDS).withColumn("n", F.least(F.lit(width), F.size("w") - 2))
    probe = long.select("item_id", "n", F.xxhash64(F.slice("w", 2, F.col("n"))).alias("h"))
    sizes = [r["n"] for r in probe.select("n").distinct().collect()]  # at most `width` numbers
    texts = docs.select("doc_id", "text").where("text IS NOT NULL")
    gram = lambda n: F.when(F.size("w") >= n, F.transform(F.sequence(F.lit(1), F.size("w") - n + 1), _gram_at(n))).otherwise(F.array().cast("array<bigint>"))
    grams = F.array_distinct(F.concat(*(gram(n) for n in sizes))) if sizes else F.array().cast("array<bigint>")
    hits = texts.select("doc_id", "text", words(F.col("text")).alias("w")).select("doc_id", F.explode(grams).alias("h")).join(probe.select("item_id", "h"), "h").select("doc_id", "item_id").distinct()
    out = hits.join(texts, "doc_id").join(long.select("item_id", "item"), "item_id").where(F.contains("text", F.col("item"))).select("item_id", "doc_id")
    short = own.where(F.size("w") < LEAST_WORDS).select("item_id", "item")
    blocks = -(-short.count() // SHORT_ITEMS)
    for b in range(blocks):
        part = short.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b)
        found = texts.join(F.broadcast(part), F.contains("text", F.col("item"))).select("item_id", "doc_id")
        out = out.unionByName(found)
    return out.distinct()


def _gram_at(n: int):
    return lambda i: F.xxhash64(F.slice("w", i, F.lit(n)))


def cost(toks: DataFrame, length: int, strides: tuple[int, ...]) -> DataFrame:
    """stride, tokens, structural tokens, chunks, forward passes and token evaluations of a run."""
    each = toks.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("tclass") != "content").cast("int")).alias("s"))
    rows = each.withColumn("stride", F.explode(F.array(*map(F.lit, strides))))
    passes = F.greatest(F.lit(1), F.ceil((F.col("n") - length) / F.col("stride")) + 1)
    rows = rows.withColumn("passes", passes)
    last = F.col("n") - (F.col("passes") - 1) * F.col("stride")
    evaluations = (F.col("passes") - 1) * length + last
    return rows.groupBy("stride").agg(F.sum("n").alias("n_tokens"), F.sum("s").alias("n_struct"), F.sum(F.ceil(F.col("n") / length)).alias("n_chunks"), F.sum("passes").alias("n_passes"), F.sum(evaluations).alias("n_evaluations"))
