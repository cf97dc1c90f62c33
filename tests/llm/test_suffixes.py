"""Suffix dedup and its merge against brute force; the pipeline's stages against plain checks."""

from __future__ import annotations

import hashlib
import random

import pytest

from tailaudit.llm import suffixes


def test_loser_tree_merges_front_coded_runs():
    draw = random.Random(1)
    rows = [("".join(draw.choice("ab") for _ in range(draw.randint(0, 40))).encode(), b"x", 141, 0, i.to_bytes(16, "little")) for i in range(400)]
    runs = [sorted(rows[i::7]) for i in range(7)]
    got = list(suffixes.LoserTree([suffixes.decode_run(suffixes.front_code(r)) for r in runs]))
    assert [g[1] for g in got] == sorted(r[0] for r in rows) and {g[5] for g in got} == {r[4] for r in rows}
    for (_, a, *_), (n, b, *_) in zip(got, got[1:], strict=False):
        assert n == suffixes.shared(a, b) and a[:n] == b[:n] and a[n : n + 1] <= b[n : n + 1]
    assert list(suffixes.LoserTree([])) == []


def test_common_prefixes_decide_windows():
    # Windows of 6 units, an anchor of 3: which windows of several blocks around one anchor repeat.
    draw = random.Random(9)
    for _ in range(200):
        blocks = []
        for _ in range(draw.randint(1, 12)):
            before, after = ("".join(draw.choice("ab") for _ in range(draw.randint(0, 3))) for _ in range(2))
            blocks.append(("XYZ" + after, before))
        rows = sorted((s.encode(), b.encode(), 4, 0, b"") for s, b in blocks if len(s) >= 6 - len(b))
        common = [0, *(suffixes.shared(a[0], b[0]) for a, b in zip(rows, rows[1:], strict=False))]
        windows = [[(b + s)[i : i + 6] for i in range(len(b + s) - 5)] for s, b, *_ in rows]
        got = [[False] * len(ws) for ws in windows]
        for i, start, end in zip(*(x.tolist() for x in suffixes.decided(rows, common, 6)), strict=True):
            for p in range(start, end + 1):
                got[i][p] = True
        # Equal windows count where their anchors agree, as anchors are chosen by the window's content.
        expect = [[sum(1 for (s2, b2, *_), ws2 in zip(rows, windows, strict=True) if len(b2) >= len(b) - p and len(b) - p >= 6 - len(s2) and ws2[len(b2) - (len(b) - p)] == w) > 1 for p, w in enumerate(ws)] for (s, b, *_), ws in zip(rows, windows, strict=True)]
        assert got == expect


def _expect(texts: list[str | None], window: int) -> dict:
    bodies = [(t or "").encode() for t in texts]
    seen: dict[bytes, int] = {}
    for b in bodies:
        for i in range(len(b) - window + 1):
            seen[b[i : i + window]] = seen.get(b[i : i + window], 0) + 1
    out = {}
    for d, b in enumerate(bodies):
        gone = bytearray(len(b))
        for i in range(len(b) - window + 1):
            if seen[b[i : i + window]] > 1:
                gone[i : i + window] = b"\x01" * window
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out[d] = (len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest())
    return out


@pytest.mark.parametrize("hot", [20_000, 3, 1])
def test_suffix_dedup_equals_brute_force(spark, hot, monkeypatch):
    monkeypatch.setattr(suffixes, "MOST", hot)
    monkeypatch.setattr(suffixes, "RANGE_BYTES", 4096 if hot == 3 else 4 << 20)
    draw = random.Random(hot)
    words = lambda n: " ".join("".join(draw.choice("abcdeé") for _ in range(draw.randint(1, 7))) for _ in range(n))
    passage = words(120)
    texts: list[str | None] = [None, "", "ab" * 300, passage, passage, "é" * 250]
    for _ in range(30):
        a, b = sorted(draw.sample(range(len(passage)), 2))
        texts.append(words(draw.randint(0, 60)) + passage[a:b] + words(draw.randint(0, 60)))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.remove_repeats(df).collect()}
    assert got == _expect(texts, 200)
    assert suffixes.remove_repeats(df.limit(0)).count() == 0


def test_suffix_dedup_on_documents(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = df.select("doc_id", "text").orderBy("doc_id").collect()
    expect = _expect([r["text"] for r in rows], 200)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.remove_repeats(df).collect()}
    assert got == {rows[i]["doc_id"]: v for i, v in expect.items()}


def test_pipeline_runs_and_keeps_most(spark):
    import corpus_pipeline
    from tailaudit.llm import decontam

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = corpus_pipeline.run(spark, sf).collect()
    ids = [r["doc_id"] for r in out]
    assert len(ids) == len(set(ids)) and 0.5 * docs.count() < len(ids) < docs.count()
    assert not set(ids) & {r["doc_id"] for r in decontam.contaminated(docs, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
