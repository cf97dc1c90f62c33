from __future__ import annotations

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tailaudit.operators import blocks, metrics, ngram, tail, tokens
from tailaudit.plans import more_workloads, workloads
from tailaudit.plans.audit import audit

ODD = [
    (1, "a", "one two, three. one two, three!\none two"),
    (2, "a", ""),
    (3, "b", None),
    (4, "b", "  \t "),
    (5, "a", "x"),
    (6, "c", "caf\u00e9 \u4e2d\u6587 \u0663 <s> \x01 a_b \u00a0 end.\n\n"),
    (7, "c", "one two, three. " * 40),
    (7, "c", "one two, four. " * 3),
    (None, "d", "one two, nobody."),
    (1277, None, "one. two, three"),
]


def _same(a, b):
    names = sorted(a.columns)
    assert names == sorted(b.columns)
    rows = [sorted(map(repr, (tuple(r[c] for c in names) for r in x.collect()))) for x in (a, b)]
    assert rows[0] == rows[1]


@pytest.mark.parametrize("block", [16 << 20, 20])
def test_blocks_equal_token_rows(spark, monkeypatch, block):
    monkeypatch.setattr(blocks, "BLOCK", block)
    docs = spark.createDataFrame(ODD, "doc_id bigint, source string, text string")
    texts = tokens.pieces(docs, "doc_id", "source")
    toks = tokens.text_lattice(texts)
    _same(tail.text_stat(texts), tail.piece_stat(toks, ngram.score(toks, ngram.fit(toks))))


def test_scan_equals_token_rows(spark):
    texts = tokens.pieces(spark.createDataFrame(ODD[:8], "doc_id bigint, source string, text string").withColumn("doc_id", F.col("doc_id") * 180), "doc_id", "source")
    toks = tokens.text_lattice(texts)
    rows = ngram.score_checkpoints(toks, ngram.fit(toks), list(more_workloads.WEIGHTS))
    tops = tail.top_k(rows.where(tail.STRUCT), (64,), ("ckpt", "piece_id")).select("ckpt", "piece_id", "top64")
    got = blocks.statistics(texts, "text", (64,), 64, more_workloads.WEIGHTS).select("ckpt", "piece_id", blocks.mean("top64").alias("top64"))
    _same(got.where("top64 IS NOT NULL"), tops)


def test_documents_are_not_dealt_as_token_rows(spark):
    plan = audit(spark, "/root/testdata/sf0.001", stored=False).stat._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "Join" not in plan


def test_views_share_one_fit(spark):
    plan = audit(spark, "/root/testdata/sf0.001").views()._jdf.queryExecution().optimizedPlan().toString()
    assert "regr_" not in plan.lower() and "cov" not in plan.lower()


def test_no_texts(spark):
    docs = spark.createDataFrame([], "doc_id bigint, source string, text string")
    assert tail.text_stat(tokens.pieces(docs, "doc_id", "source")).count() == 0


def test_keys_of_frequent_tokens_are_short_and_whole():
    toks = [f"\tw{i * i // 9 % 40}" if i % 70 else f"\tr{i}" for i in range(3000)]
    texts = pa.table([[1], ["a"], [True], ["x"], [" ".join(toks)]], schema=blocks.TEXTS)
    words = [f"\tw{i}" for i in range(40)]
    coded, plain = blocks.Block(texts, 1024, words), blocks.Block(texts, 1024, [])
    for a, b, counts, same in zip(coded.keys, plain.keys, coded.counts, plain.counts, strict=True):
        assert len(a) == len(b) and [sorted(c.tolist()) for c in counts] == [sorted(c.tolist()) for c in same]
    size = [sum(len(blocks._pack_keys(k)) for k in made.keys[:2]) for made in (coded, plain)]
    assert size[0] < 0.8 * size[1]
    for keys in (*coded.keys, *plain.keys):
        assert (blocks._unpack_keys(blocks._pack_keys(keys), len(keys)) == keys).all()
        places, ends = blocks._dealt(keys, 7)
        assert sorted(places.tolist()) == list(range(len(keys))) and ends[-1] == len(keys)


def test_ranges_of_keys_are_shorter_and_whole():
    draw = np.random.default_rng(5)
    toks = [f"\tw{i}" for i in (draw.zipf(1.3, 60_000) % 3000).tolist()]
    texts = pa.table([[1], ["a"], [True], ["x"], [" ".join(toks)]], schema=blocks.TEXTS)
    keys = blocks.Block(texts, 1024, [f"\tw{i}" for i in range(2000)]).keys[0]
    bounds = keys[: np.searchsorted(keys, blocks.HASHED)][np.arange(1, 50) * 500]
    size = {}
    for name, where in (("hash", None), ("range", bounds)):
        places, ends = blocks._dealt(keys, 50, where)
        assert sorted(places.tolist()) == list(range(len(keys))) and len(ends) == 51 and ends[-1] == len(keys)
        parts = [keys[places[a:b]] for a, b in zip(ends[:-1], ends[1:], strict=True)]
        assert all((np.diff(p.astype(float)) > 0).all() for p in parts)
        size[name] = sum(len(blocks._pack_keys(p)) for p in parts)
    assert size["range"] < 0.9 * size["hash"]


def test_conversion_noise_is_stored_rate_by_rate(spark, monkeypatch):
    monkeypatch.setattr(more_workloads, "RATES", (0.0, 0.05))
    out = more_workloads.w43(spark, "/root/testdata/sf0.001")
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Exchange" not in plan
    toks = tokens.characters(tokens.pieces(more_workloads._bodies(spark, "/root/testdata/sf0.001", 0.05).where("reason IS NULL"), "piece_id", "group_id"))
    direct = metrics.auc(more_workloads.tail_views(toks).withColumn("rate", F.lit(0.05)), ["rate", "view"])
    assert out.count() == 8
    _same(out.where("rate = 0.05"), direct)


def _totals(losses):
    return losses.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n"), F.sum("nll_u").alias("s"), F.max("nll_u").alias("m"))


@pytest.mark.parametrize("block", [16 << 20, 20])
def test_totals_equal_token_rows(spark, monkeypatch, block):
    monkeypatch.setattr(blocks, "BLOCK", block)
    texts = tokens.pieces(spark.createDataFrame(ODD, "doc_id bigint, source string, text string"), "doc_id", "source")
    toks, lattice = tokens.text_lattice(texts, length=16), blocks.Lattice(texts, length=16)
    got = ngram.score(lattice, ngram.fit(lattice)).totals().where("n_0 > 0")
    _same(got.select("piece_id", F.col("n_0").alias("n"), F.col("sum_0").alias("s"), F.col("max_0").alias("m")), _totals(ngram.score(toks, ngram.fit(toks))))


def test_token_losses_are_not_dealt_as_token_rows(spark):
    plan = workloads.w10(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "Join" not in plan


def test_lattice_is_scored_by_its_own_model(spark):
    texts = tokens.pieces(spark.createDataFrame(ODD, "doc_id bigint, source string, text string"), "doc_id", "source")
    a, b = blocks.Lattice(texts), blocks.Lattice(texts, length=16)
    for wrong in (lambda: ngram.score(a, ngram.fit(b)), lambda: ngram.fit(a, "train"), lambda: ngram.score(a, ngram.fit(a), tail.STRUCT)):
        with pytest.raises(ValueError):
            wrong()


def test_audit_uses_its_own_frames(spark, monkeypatch):
    """The statistics of an audit come from the model and the losses that it holds, of documents too."""
    seen = []
    for name in ("fit", "score"):
        monkeypatch.setattr(ngram, name, lambda *a, f=getattr(ngram, name), **k: seen.append(f(*a, **k)) or seen[-1])
    monkeypatch.setattr(tail, "piece_stat", lambda *a, f=tail.piece_stat: seen.append(a[:2]) or f(*a))
    a = audit(spark, "/root/testdata/sf0.001", stored=False)
    model, losses, (toks, read) = seen
    assert (a.tokens, a.model, a.losses) == (toks, model, losses) and read is losses and losses.model is model and model.lattice is toks
    sums = losses.totals().join(a.stat, "piece_id")
    assert sums.where("n_0 > 0").count() > 50 and sums.where("n_0 > 0 AND NOT (floor(sum_0 / n_0) / 1e6 <=> global_mean)").count() == 0


@pytest.mark.parametrize("block", [16 << 20, 20])
def test_overlapping_windows_equal_token_rows(spark, monkeypatch, block):
    """Both strides in one pass, each by its own model; texts of one piece are read one by one."""
    monkeypatch.setattr(blocks, "BLOCK", block)
    rows = [r for r in ODD if r[0] is not None and r != ODD[7]] + [(8 + i, "c", " ".join(f"w{j * j % (7 + i)}" for j in range(15 + 13 * i))) for i in range(6)]
    texts = tokens.pieces(spark.createDataFrame(rows, "doc_id bigint, source string, text string"), "doc_id", "source")
    toks = tokens.text_lattice(texts, length=16)
    both = workloads.overlap(blocks.Lattice(texts, length=16), 16, 6)
    got = ngram.score(both, ngram.fit(both)).totals()
    for i, rows in enumerate((toks, workloads.overlap(toks, 16, 6))):
        own = got.where(f"n_{i} > 0").select("piece_id", F.col(f"n_{i}").alias("n"), F.col(f"sum_{i}").alias("s"), F.col(f"max_{i}").alias("m"))
        _same(own, _totals(ngram.score(rows, ngram.fit(rows))))
    assert got.where("sum_0 <> sum_1").count() > 3


def test_overlap_asks_once(spark):
    plan = workloads.w11(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "Join" not in plan and plan.count("FlatMapCoGroupsInArrow") == 1
    toks = " ".join(f"\tw{i}" for i in (np.random.default_rng(5).zipf(1.3, 60_000) % 3000).tolist())
    texts = pa.table([[1], ["a"], [True], ["x"], [toks]], schema=blocks.TEXTS)
    one, two = blocks.Block(texts, 256, []), blocks.Block(texts, 256, [], (256, 128))
    assert len(two.keys[0]) < 1.05 * len(one.keys[0])
    assert sum(len(blocks._pack(c)) for x in two.counts for c in x) < 1.5 * sum(len(blocks._pack(c)) for x in one.counts for c in x)
