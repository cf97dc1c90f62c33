"""Near-duplicates, substring dedup, classifiers and decontamination against brute force or held-out labels."""

from __future__ import annotations

import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from tailaudit.llm import components, cotrain, debruijn, decontam, jaccard, simhash, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet("/root/testdata/sf0.01/labels.parquet")


def _edge(spark):
    rows = [(1, ""), (2, None), (3, " \n"), (4, "One two"), (5, "one TWO"), (6, "a b c d e"), (None, "a b c d e"), (6, "a b c d e")]
    return spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("FP", F.lit(1)).withColumn("key", F.lit("x"))


def _fingerprint(text: str | None) -> int:
    from xxhash import xxh64_intdigest

    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    shingles = [" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or ([" ".join(words)] if words else [])
    h = [xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))


def _roots(values: list[int], distance: int) -> list[int]:
    root = list(range(len(values)))

    def find(i: int) -> int:
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(values)):
        for j in range(i):
            if (values[i] ^ values[j]).bit_count() <= distance:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(values))]


def test_simhash_components_equal_brute_force(spark, docs):
    some = docs.where("doc_id < 350").select("doc_id", "text").unionByName(_edge(spark).select((F.col("doc_id") + 100000).alias("doc_id"), "text"))
    rows = some.collect()
    got = sorted((r["doc_id"] or -1, r["fp"] & (2**64 - 1), r["component_id"]) for r in simhash.near_duplicates(some).collect())
    fps = [_fingerprint(r["text"]) for r in rows]
    roots = _roots(fps, 4)
    least: dict[int, int] = {}
    for r, root in zip(rows, roots, strict=True):
        if r["doc_id"] is not None:
            least[root] = min(least.get(root, 1 << 60), r["doc_id"])
    assert got == sorted((r["doc_id"] or -1, f, least[root]) for r, f, root in zip(rows, fps, roots, strict=True))
    assert simhash.near_duplicates(some.limit(0)).count() == 0


@pytest.mark.parametrize("steps", [None, [(list(range(0, 32)), 1), (list(range(32, 64)), 2)], [([*range(16)], 1), ([*range(16, 32)], 0), ([*range(32, 48)], 0), ([*range(48, 64)], 0)]])
def test_links_keep_connectivity_of_a_dense_group(spark, steps):
    draw = random.Random(5)
    centre = draw.getrandbits(64)
    values = sorted({centre ^ sum(1 << b for b in draw.sample(range(64), draw.randint(0, 9))) for _ in range(300)} | {draw.getrandbits(64) for _ in range(100)})
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    nodes = spark.createDataFrame([(s, s, 1) for s in signed], "node bigint, fp bigint, weight bigint")
    links = simhash.link(nodes, 4, steps=steps)
    assert all(((r["a"] ^ r["b"]) & (2**64 - 1)).bit_count() <= 4 for r in links.collect())
    found = {r["node"]: r["root"] for r in components.components(links).collect()}
    expect = _roots(values, 4)
    least: dict[int, int] = {}
    for s, root in zip(signed, expect, strict=True):
        least[root] = min(least.get(root, 1 << 63), s)
    assert [found.get(s, s) for s in signed] == [least[r] for r in expect]


@pytest.mark.parametrize("hub", [0, (1 << 48) - 1])
def test_links_of_chains_in_either_order(spark, hub):
    # hub - y - x: y is near the hub, x is near y only; the second hub turns the order of the numbers round.
    y, x = (sum(1 << b for b in range(40, n)) for n in (44, 48))
    values = [hub, hub ^ y, hub ^ x]
    nodes = spark.createDataFrame([(v, v, 9 if v == hub else 1) for v in values], "node bigint, fp bigint, weight bigint")
    for steps in ([(list(range(0, 32)), 1), (list(range(32, 64)), 2)], [(list(range(0, 32)), 1)], [(list(range(0, 32)), 0)]):
        links = {frozenset((r["a"], r["b"])) for r in simhash.link(nodes, 4, steps=steps).collect()}
        assert {frozenset(values[:2]), frozenset(values[1:])} <= links


def test_plan_covers_every_difference():
    sample = np.random.default_rng(1).integers(-(2**63), 2**63, 3000)
    for n in (1_000, 10_000_000):
        for distance in (0, 1, 4, 8):
            steps = simhash.plan(sample, n, distance)
            parts = [t for _, t in steps]
            assert sum(t + 1 for t in parts) == distance + 1 and len({b for g, _ in steps for b in g}) == sum(len(g) for g, _ in steps)


def test_keep_one_keeps_clean_documents(spark):
    draw = random.Random(3)
    words = ["w%d" % i for i in range(4000)]
    base = [[draw.choice(words) for _ in range(200)] for _ in range(40)]
    rows = [(i, " ".join(w)) for i, w in enumerate(base)]
    rows += [(100 + i, " ".join([*w[:50], "changed", *w[51:]])) for i, w in enumerate(base[:10])]
    rows += [(0, rows[0][1]), (None, ""), (None, "")]
    out = simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert sorted(r["doc_id"] for r in out.collect() if r["doc_id"] is not None) == list(range(40)) and out.count() == 41
    clash = spark.createDataFrame([(r[0], r[1], 7, "r") for r in rows], "doc_id bigint, text string, _copies int, root string")
    kept = simhash.keep_one(clash)
    assert kept.columns == clash.columns and kept.count() == 41


def test_keep_one_equals_brute_force(spark, monkeypatch):
    draw, rows = random.Random(8), []
    word = lambda: "w%d" % draw.randrange(5000)
    for i in range(120):
        base = [word() for _ in range(draw.choice((8, 30, 60, 200)))]
        rows += [base, base[: len(base) // 2] + [word() for _ in range(draw.randint(1, 1 + len(base) // 4))] + base[len(base) // 2 :]]
        rows.append([word() if draw.random() < draw.choice((0.01, 0.03, 0.05)) else w for w in base])
    passage, centre = [word() for _ in range(40)], [word() for _ in range(150)]
    rows += [[*passage, *(word() for _ in range(60))] for _ in range(60)]
    rows += [[word() if draw.random() < 0.02 else w for w in centre] for _ in range(80)]
    rows += [["a", "b"], ["A", "b"], []]
    sets = [{tuple(x.lower() for x in w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in rows]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j]) and sets[i]]
    low = [p for p in pairs if 10 * len(sets[p[0]] & sets[p[1]]) < 9 * len(sets[p[0]] | sets[p[1]])]
    assert len(low) > 100
    root = list(range(len(sets)))
    for _ in root:
        for i, j in pairs:
            root[i] = root[j] = min(root[i], root[j])
    frame = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id bigint, text string")
    for rounds in (3, 0):
        monkeypatch.setattr(jaccard, "HUB_ROUNDS", rounds)
        assert sorted(r["doc_id"] for r in simhash.keep_one(frame).collect()) == sorted(set(root))
    # Recall on the pairs at 0.8 to 0.9 is 1.
    marked = jaccard.sketched(frame)
    roots = {r["node"]: r["root"] for r in jaccard.link(frame, marked).collect()}
    node = {r["doc_id"]: r["node"] for r in marked.collect()}
    assert all(roots.get(node[i], node[i]) == roots.get(node[j], node[j]) for i, j in low)
    assert simhash.keep_one(frame.limit(0)).count() == 0


def test_near_copies_are_not_compared_pair_by_pair(spark, monkeypatch):
    draw = random.Random(4)
    words = ["w%d" % i for i in range(300)]
    centre = [draw.choice(words) for _ in range(150)]
    rows = [centre]
    for _ in range(600):
        copy = list(centre)
        for at in draw.sample(range(150), draw.randint(1, 9)):
            copy[at] = draw.choice(words)
        rows.append(copy)
    asked, similar = [], jaccard.similar
    monkeypatch.setattr(jaccard, "similar", lambda pairs, sets: asked.append(pairs.count()) or similar(pairs, sets))
    frame = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id bigint, text string")
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in rows]
    near = [10 * len(sets[0] & s) >= 8 * len(sets[0] | s) for s in sets]
    kept = {r["doc_id"] for r in simhash.keep_one(frame).collect()}
    assert not any(near[i] for i in kept - {0}) and 200 < sum(near) < 450
    assert sum(asked) < 10 * len(rows)


def _remove_words(texts: list[str | None], window: int) -> list[tuple]:
    words = [WORD.findall(t or "") for t in texts]
    seen: dict[tuple, int] = {}
    for w in words:
        for i in range(len(w) - window + 1):
            key = tuple(w[i : i + window])
            seen[key] = seen.get(key, 0) + 1
    out = []
    for w in words:
        gone = set()
        for i in range(len(w) - window + 1):
            if seen[tuple(w[i : i + window])] > 1:
                gone |= set(range(i, i + window))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_substring_dedup_equals_brute_force(spark, seed):
    draw = random.Random(seed)
    passage = [draw.choice("abcdefgh") + str(draw.randint(0, 30)) for _ in range(60)]
    texts: list[str | None] = [None, "", "x " * 90, " ".join(passage), " ".join(passage)]
    for _ in range(25):
        own = [draw.choice("abcdefgh") + str(draw.randint(0, 30)) for _ in range(draw.randint(10, 80))]
        a, b = sorted(draw.sample(range(61), 2))
        at = draw.randint(0, len(own))
        texts.append("  ".join([*own[:at], *passage[a:b], *own[at:]]))
    # Words that collide under every polynomial hash modulo 2**64, between equal words.
    thue = "".join("ab"[i.bit_count() % 2] for i in range(1024))
    other = thue.translate(str.maketrans("ab", "ba"))
    texts += [" ".join([f"q{i}" for i in range(17)] + [w] + [f"r{i}" for i in range(17)]) for w in (thue, other)]
    rows = [*enumerate(texts), (len(texts), texts[5])]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("packed", F.lit(0)).withColumn("key", F.lit("k"))
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in debruijn.remove_repeats(df).collect()}
    assert got == dict(enumerate(_remove_words([t for _, t in rows], 35)))
    assert got[len(texts) - 1][1] == 0
    assert debruijn.remove_repeats(df.limit(0)).count() == 0


def test_paths_are_long_and_hold_the_same_words(spark):
    draw = random.Random(6)
    passage = [f"p{i}" for i in range(2_000)]
    texts = [" ".join([*(f"u{draw.random()}" for _ in range(50)), *passage, *(f"u{draw.random()}" for _ in range(50))]) for _ in range(3)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    paths, pieces, _ = debruijn.repeated_paths(df)
    found = paths.collect()
    assert len(found) == 1 and found[0]["length"] == 2_000 - 35 and pieces.count() > 20


def test_toxicity_on_held_out_labels(spark, docs, labels):
    model = toxicity.learn(docs, labels)
    out = toxicity.score(docs, model).join(labels, "doc_id").where(toxicity.held_out(F.col("doc_id"))).collect()
    hits = sum((r["score"] >= 0.3) == bool(r["toxic"]) for r in out)
    assert hits / len(out) > 0.9
    edge = toxicity.score(_edge(spark), model).collect()
    assert len(edge) == 8 and all(0 <= r["score"] < 0.3 for r in edge)
    assert toxicity.learn(docs, labels.limit(0)).words == {}
    told = toxicity.Model({"fool": 1.0})
    plain, aimed, denied, quoted = (told.weight(t) for t in ("a fool here", "you fool", "not a fool", 'he said "fool"'))
    assert denied < plain < aimed and quoted < told.weight("he fool")
    assert told.clauses("fool. fine. fool!") == [1.0, 1.0]


def test_quality_classifier_on_labels(spark, docs, labels):
    model = cotrain.fit(docs, labels)
    out = cotrain.score(docs, model).join(labels, "doc_id").collect()
    good = [r["quality_keep"] for r in out if r["quality"] == 1]
    bad = [r["quality_keep"] for r in out if r["quality"] == 0]
    assert sum(good) / len(good) > 0.95 and sum(bad) / len(bad) < 0.15
    assert cotrain.score(_edge(spark), model).count() == 8
    assert cotrain.fit(docs, labels.where("quality = 1")).views is None and cotrain.score(docs, cotrain.Model()).where("NOT quality_keep").count() == 0


def test_decontamination_finds_planted_items(spark, docs):
    items = spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet")
    found = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs, items).collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    exact = {(d, r["item_id"]) for r in items.collect() for d, t in texts.items() if r["text"] in t}
    assert exact <= found
    kept = {r["doc_id"] for r in decontam.clean(docs, items).collect()}
    assert kept == set(texts) - {d for d, _ in found}
    blocks = {(r["doc_id"], r["item_id"]) for r in decontam.contaminated(docs, items, block_items=15).collect()}
    assert exact <= blocks
    assert decontam.contaminated(_edge(spark), items).count() == 0 and decontam.contaminated(docs, items.limit(0)).count() == 0


def test_block_max_wand_equals_exhaustive_scores(monkeypatch):
    monkeypatch.setattr(decontam, "POSTINGS", 3)
    draw = random.Random(2)
    items = [(i, " ".join(draw.choice("abcdefghijklmnop") for _ in range(draw.randint(3, 9)))) for i in range(80)]
    index = decontam.Index(items, 0.5)
    for _ in range(200):
        words = {c.encode() for c in draw.sample("abcdefghijklmnopqrs", draw.randint(1, 8))}
        full = {}
        for w in words & set(index.items):
            for i, s in zip(index.items[w], index.impacts[w], strict=True):
                full[i] = full.get(i, 0.0) + s
        expect = {i for i, s in full.items() if s >= 0.5 - 1e-9}
        assert {i for i, _ in index.search(words, index.lists)} == expect
        assert expect == set(index.possible(words)) or index.essential.isdisjoint(words)
        assert {i for i, _ in index.search(words, index.narrowed(index.possible(words)))} == expect


def test_few_edges_take_one_task_and_the_same_roots(spark, monkeypatch):
    import random

    draw = random.Random(5)
    edges = [(i, i + 1) for i in range(300)] + [(draw.randrange(1000, 1400), draw.randrange(1000, 1400)) for _ in range(180)] + [(-7, 2**62), (3, 3), (-7, -7)]
    draw.shuffle(edges)
    frame = spark.createDataFrame(edges, "a bigint, b bigint")
    got = lambda: sorted((r["node"], r["root"]) for r in components.components(frame).collect())
    empty = frame.where("a < -100")
    assert components.components(empty).collect() == []
    with monkeypatch.context() as few:
        few.setattr(components, "_large", None)  # no contraction is asked for
        alone = got()
    assert dict(alone)[300] == 0 and dict(alone)[2**62] == -7 and 3 in dict(alone)
    monkeypatch.setattr(components, "ALONE", -1)
    assert got() == alone
