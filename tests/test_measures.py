"""Hand fixtures of the methods and measures, brute force on small frames, and plan shapes."""

from __future__ import annotations

import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from tailaudit.functions import loss, normal, split
from tailaudit.operators import audits, debias, decide, evt, fusion, graph, metrics, ngram, resamples, tail, tokens
from tailaudit.plans.audit import tokens_of
from tailaudit.sources import losses as dumps

SF = "/root/testdata/sf0.001"


def _losses(spark, values):
    return spark.createDataFrame([(1, i, 0, "bar", int(v * 1_000_000)) for i, v in enumerate(values)], "piece_id bigint, pos int, chunk int, tclass string, nll_u bigint")


def _scored(spark, pos, neg, method="m"):
    rows = [(i, "g", True, 1, 1.0, method, float(s)) for i, s in enumerate(pos)] + [(100 + i, "g", False, 1, 1.0, method, float(s)) for i, s in enumerate(neg)]
    return spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint, density double, method string, score double")


def test_tail_means_and_percentile(spark):
    out = tail.top_k(_losses(spark, [4, 1, 3, 2]), (2, 10)).first()
    assert (out["top2"], out["top10"]) == (3.5, 2.5)
    assert tail.top_k(_losses(spark, [4]).limit(0), (2,)).count() == 0
    got = tail.windowed(_losses(spark, range(1, 21)), ((64, 32), (8, 4))).first()
    assert got["p95_64"] == pytest.approx(19.05) and got["p95_8"] == pytest.approx(19.65)
    assert tail.equal_n(_losses(spark, range(16)), 8, 8).first()["equal8"] == 7.0


def test_auc_by_hand_and_by_brute_force(spark):
    assert metrics.auc(_scored(spark, [3, 2, 2], [1, 2]), ["method"]).first()["auc"] == pytest.approx(5 / 6, abs=1e-6)
    assert metrics.auc(evt.invert(_scored(spark, [3, 2, 2], [1, 2])), ["method"]).first()["auc"] == pytest.approx(1 / 6, abs=1e-6)
    draw = random.Random(4)
    pos, neg = [round(draw.gauss(1, 1), 1) for _ in range(150)], [round(draw.gauss(0, 1), 1) for _ in range(90)]
    expect = sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / (150 * 90)
    got = metrics.auc(_scored(spark, pos, neg), ["method"]).first()
    assert got["auc"] == pytest.approx(expect, abs=1e-6) and got["lo"] < expect < got["hi"] and got["p_half"] < 1e-4
    curve = metrics.roc(_scored(spark, pos, neg), ["method"]).orderBy("fpr", "tpr").collect()
    area = sum((b["fpr"] - a["fpr"]) * (a["tpr"] + b["tpr"]) / 2 for a, b in zip(curve, curve[1:], strict=False))
    assert area == pytest.approx(expect, abs=1e-9) and (curve[-1]["fpr"], curve[-1]["tpr"]) == (1.0, 1.0)
    same = metrics.compare(_scored(spark, pos, neg, "a").unionByName(_scored(spark, pos, neg, "b")), "a", "b", []).first()
    assert same["auc_diff"] == 0 and same["p"] == 1.0


def test_partial_area(spark):
    points = spark.createDataFrame([("m", 0.0, 0.0), ("m", 0.01, 0.2)], "method string, fpr double, tpr double")
    got = metrics.pauc(points, ["method"]).first()
    assert (got["pauc"], got["pauc_share"], got["pauc_std"]) == (0.001, 0.1, pytest.approx(0.547739, abs=1e-6))


def test_thresholds(spark):
    dev = _scored(spark, [], range(1, 101))
    got = {r["alpha"]: r["tau"] for r in metrics.np_thresholds(dev, ["method"], (0.01, 0.05, 0.005)).collect()}
    assert got == {0.01: 99.0, 0.05: 95.0, 0.005: 100.0}
    flagged = decide.reference_percentile(_scored(spark, [200, 50], []), dev).where("flagged").count()
    assert flagged == 1


def test_holm(spark):
    tests = spark.createDataFrame([("a", "x", 0.01), ("b", "x", 0.04), ("c", "x", 0.03)], "method_a string, method_b string, p double")
    assert {r["method_a"]: r["p_holm"] for r in metrics.holm(tests, []).collect()} == {"a": 0.03, "b": 0.06, "c": 0.06}


def test_matching(spark):
    rows = [(1, "g", True, 8), (9, "g", True, 12), (4, "g", True, 12), (20, "g", False, 10), (21, "g", False, 12), (22, "h", False, 1000), (23, "h", False, 0)]
    df = spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint")
    got = {r["non_id"]: (r["mem_id"], r["gap"]) for r in debias.nearest_members(df).collect()}
    assert got == {20: (1, 2), 21: (4, 0), 22: (4, 988)}
    assert {r["non_id"] for r in debias.nearest_members(df, "group_id").collect()} == {20, 21}
    assert debias.nearest_members(df, caliper=1).count() == 1
    draw = random.Random(1)
    many = spark.createDataFrame([(i, "g", draw.random() < 0.5, draw.randint(1, 3000)) for i in range(300)], "piece_id bigint, group_id string, is_member boolean, n_struct bigint")
    rows = many.collect()
    members = [(r["n_struct"], r["piece_id"]) for r in rows if r["is_member"]]
    expect = {r["piece_id"]: min((abs(n - r["n_struct"]), n, p) for n, p in members)[2] for r in rows if not r["is_member"]}
    assert {r["non_id"]: r["mem_id"] for r in debias.nearest_members(many).collect()} == expect


def test_calibration(spark):
    rows = [(i, "g", False, round(math.e**i * 1000), 0.0, "m", float(1 + 2 * i)) for i in range(3)] + [(9, "g", True, 2718, 0.0, "m", 4.0)]
    df = spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint, density double, method string, score double")
    got = {r["piece_id"]: r["score"] for r in debias.apply(df, debias.fit(df)).collect()}
    assert got[9] == pytest.approx(1.0, abs=1e-3) and all(abs(got[i]) < 1e-3 for i in range(3))
    again = debias.apply(df.join(debias.apply(df, debias.fit(df)).select("piece_id", F.col("score").alias("s")), "piece_id").withColumn("score", F.col("s")).drop("s"), debias.fit(debias.apply(df, debias.fit(df))))
    assert max(abs(r["score"] - got[r["piece_id"]]) for r in again.collect()) < 1e-3


def test_logit_loss_and_normal_tail(spark):
    df = spark.createDataFrame([([1.0, 1.0, 1.0, 1.0], 2), ([1000.0, 0.0], 1), ([0.0], 5)], "v array<double>, t int")
    got = [r[0] for r in df.select(loss.nll_from_logits(F.col("v"), F.col("t"))).collect()]
    assert got[0] == pytest.approx(math.log(4)) and got[1] == pytest.approx(1000.0) and got[2] is None
    for z in (0.0, 0.5, 1.96, 3.0, 6.0):
        p = spark.range(1).select(F.expr(normal.two_sided_p(f"{z!r}D"))).first()[0]
        assert p == pytest.approx(math.erfc(z / math.sqrt(2)), rel=1e-6, abs=1e-7)


def test_headers(spark):
    text = "X:1\nT:a\nM:4/4\nL:1/8\nQ:120\nK:C\nCDEF|GABc:|\nK:G\n[GB]d|"
    df = spark.createDataFrame([(1, text), (2, text.replace("\n", "\r\n")), (3, "X:1\nK:C\n"), (4, "CDEF|")], "i int, abc string").select("i", tokens.body_of("abc").alias("x"))
    got = {r["i"]: (r["x"]["body"], r["x"]["reason"]) for r in df.collect()}
    assert got[1] == got[2] and got[1][0].startswith("CDEF") and sum(got[1][0].count(c) for c in "|:[]") == 7
    assert got[3] == (None, "no_body") and got[4] == (None, "no_header")


def test_model_is_a_distribution_and_chunks_reset(spark):
    t = tokens_of(spark, SF, "documents", length=4)
    assert t.where("off = 0 AND h1 <> '<s>'").count() == 0 and t.where("off = 1 AND h2 <> '<s>'").count() == 0
    few = t.limit(400)
    m = ngram.fit(few, "true").select("h2", "h1", "d1", "d2", "total", "vocab").distinct().limit(1).first()
    known = {r["tok"]: r for r in ngram.fit(few, "true").groupBy("tok").agg(F.max("c1").alias("c1")).collect()}
    pair = {r["tok"]: r["c2"] for r in ngram.fit(few, "true").where(F.col("h1") == m["h1"]).groupBy("tok").agg(F.max("c2").alias("c2")).collect()}
    triple = {r["tok"]: r["c3"] for r in ngram.fit(few, "true").where((F.col("h1") == m["h1"]) & (F.col("h2") == m["h2"])).collect()}
    whole = 0.0
    for tok, r in known.items():
        p1 = (r["c1"] + 0.1) / (m["total"] + 0.1 * (m["vocab"] + 1))
        p2 = (pair.get(tok, 0) + 2 * p1) / (m["d1"] + 2)
        whole += (triple.get(tok, 0) + 2 * p2) / (m["d2"] + 2)
    unseen = 0.1 / (m["total"] + 0.1 * (m["vocab"] + 1)) * 2 / (m["d1"] + 2) * 2 / (m["d2"] + 2)
    assert whole + unseen == pytest.approx(1.0, abs=1e-9)


def test_pareto_moments(spark):
    rows = _scored(spark, [30.0], [-math.log(1 - (i + 0.5) / 100) for i in range(100)])
    f = evt.fit(rows, 0.9).first()
    assert not f["unstable"] and f["n_exc"] == 10
    assert evt.score(rows, 0.9).orderBy(F.desc("score")).first()["is_member"]


def test_folds_and_fusion(spark):
    sizes = [9, 8, 7, 6, 5, 4, 3]
    df = spark.createDataFrame([(f"g{i}", 1) for i, n in enumerate(sizes) for _ in range(n)], "group_id string, x int")
    got = {r["group_id"]: r["fold"] for r in metrics.folds(df).collect()}
    assert [got[f"g{i}"] for i in range(7)] == [0, 1, 2, 3, 4, 4, 3]
    draw = random.Random(2)
    rows = []
    for i in range(200):
        y = draw.random() < 0.7
        rows.append((i, f"g{i % 10}", y, 5, 1.0, draw.gauss(1.5 * y, 1), draw.gauss(0, 1), None if i % 9 == 0 else 1.0))
    stat = spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint, density double, a double, b double, c double")
    out = fusion.out_of_fold(stat, metrics.folds(stat), ("a", "b", "c")).withColumn("method", F.lit("f"))
    assert out.count() == 200 and metrics.auc(out, ["method"]).first()["auc"] > 0.75


def test_gray_box_guard_and_dump(spark):
    spark.dataSource.register(dumps.TeacherForced)
    frame = spark.read.format("teacher_forced").option("rows", '[{"piece_id": 1, "tokens": [["a", -0.5], ["b", -1.5]]}]').load()
    assert dumps.guard(frame).count() == 2
    with pytest.raises(ValueError):
        dumps.guard(frame.withColumn("is_member", F.lit(True)))


def test_plans(spark):
    t = tokens_of(spark, SF, "documents")
    plan = tail.top_k(ngram.score(t, ngram.fit(t), "off > 0 AND " + tail.STRUCT))._jdf.queryExecution().toString()
    schemas = re.findall(r"ReadSchema: (\S+)", plan)
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan
    assert schemas and not any("n_chars" in s or "lang" in s for s in schemas)


def test_trigrams_are_shuffled_once_and_nulls_are_not_counted(spark):
    t = tokens_of(spark, SF, "documents")
    model = ngram.fit(t)
    model.collect()
    known = "h2 IS NOT NULL AND h1 IS NOT NULL AND tok IS NOT NULL"
    final = model._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    dealt = [line for line in final.splitlines() if re.search(r"Exchange hashpartitioning\(h2#\d+, h1#\d+, tok#\d+", line)]
    assert len({line.rsplit("plan_id=", 1)[1] for line in dealt if "ReusedExchange" not in line}) == 1
    assert any("ReusedExchange" in line for line in dealt)
    gap = t.limit(50).withColumn("tok", F.when(F.col("pos") != 3, F.col("tok")))
    assert gap.where("tok IS NULL").count() > 0
    assert sorted(map(tuple, ngram.fit(gap, "true").collect())) == sorted(map(tuple, ngram.fit(gap.where(known), "true").collect()))


def test_tails_of_both_classes_in_one_pass(spark):
    draw = random.Random(8)
    rows = [(p, i, 0, draw.choice(["bar", "pos", "content"]), draw.randint(0, 50)) for p in range(4) for i in range(p * 90)]
    rows += [(7, i, 0, "content", 5) for i in range(3)]
    df = spark.createDataFrame(rows, "piece_id bigint, pos int, chunk int, tclass string, nll_u bigint")
    got = {r["piece_id"]: r for r in tail.class_tails(df).collect()}
    struct = {r["piece_id"]: r for r in tail.top_k(df.where(tail.STRUCT)).collect()}
    content = {r["piece_id"]: r for r in tail.top_k(df.where(f"NOT ({tail.STRUCT})"), (64,), prefix="content").collect()}
    assert set(got) == {1, 2, 3, 7} and got[7]["top64"] is None
    for p, r in got.items():
        assert r["content64"] == content[p]["content64"]
        assert p == 7 or all(r[f"top{k}"] == struct[p][f"top{k}"] for k in tail.KS)


def test_split_shares():
    own = [eval(split.is_member(str(i))) for i in range(1276)]  # noqa: S307 - the same arithmetic in Python
    assert sum(own) == 962


def test_near_classes_equal_brute_force(spark):
    draw, rows = random.Random(3), []
    word = lambda: f"w{draw.randrange(3000)}"
    for _ in range(12):
        base = [word() for _ in range(draw.choice((20, 80, 200)))]
        rows += [[word() if draw.random() < draw.choice((0.0, 0.01, 0.04)) else w for w in base] for _ in range(6)]
    rows += [["only", "four", "words", "here"], ["Only", "four", "words,", "here"], []]
    sets = [{tuple(x.lower().strip(",") for x in w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in rows]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if sets[i] and 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j])]
    root = list(range(len(sets)))
    for _ in root:
        for i, j in pairs:
            root[i] = root[j] = min(root[i], root[j])
    got = {r["doc_id"]: r["class_id"] for r in audits.near_classes(spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id bigint, text string")).collect()}
    assert got == {i: root[i] for i, s in enumerate(sets) if s} and len(pairs) > 50


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 90), (90, 95), (7, 7)]
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {i: 0 for i in range(41)} | {90: 90, 95: 90, 100: 90}


def test_contained_items(spark):
    items = spark.createDataFrame([(1, "quantum"), (2, "the quick brown fox jumps"), (3, "not there at all"), (4, " "), (5, "?!")], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, "a quantum leap"), (2, 'he said "the quick brown fox jumpsuit'), (3, None), (4, "well?!")], "doc_id bigint, text string")
    assert {(r["item_id"], r["doc_id"]) for r in audits.contained_items(items, docs).collect()} == {(1, 1), (2, 2), (5, 4)}


def test_greedy_matching_uses_every_member(spark):
    rows = [(i, "g", True, 10, 1.0) for i in range(30)] + [(100 + i, "g", False, 10 + i % 2, 1.0) for i in range(40)]
    df = spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint, density double")
    got = debias.greedy_pairs(df).collect()
    assert len(got) == 30 == len({r["mem_id"] for r in got}) == len({r["non_id"] for r in got})
    assert debias.density_pairs(df).count() == 40


def test_fusion_equals_plain_newton(spark):
    draw = random.Random(5)
    rows = [(i, f"g{i % 10}", draw.random() < 0.6, 5, 1.0, 0.0, 0.0) for i in range(200)]
    rows = [(*r[:5], draw.gauss(1.0 * r[2], 1), draw.gauss(0.3 * r[2], 2)) for r in rows]
    stat = spark.createDataFrame(rows, "piece_id bigint, group_id string, is_member boolean, n_struct bigint, density double, a double, b double")
    folds = {r["group_id"]: r["fold"] for r in metrics.folds(stat).collect()}
    got = {r["piece_id"]: r["score"] for r in fusion.out_of_fold(stat, metrics.folds(stat), ("a", "b")).collect()}
    x, y, f = np.array([r[5:] for r in rows]), np.array([r[2] for r in rows], float), np.array([folds[r[1]] for r in rows])
    for k in range(5):
        t = f != k
        z = np.column_stack([(x - x[t].mean(0)) / x[t].std(0), np.ones(len(x))])
        weight = np.where(y == 1, t.sum() / (2 * y[t].sum()), t.sum() / (2 * (1 - y[t]).sum()))
        w, penalty = np.zeros(3), np.diag([1.0, 1.0, 0.0])
        for _ in range(50):
            p = 1 / (1 + np.exp(-z[t] @ w))
            w -= np.linalg.solve((z[t] * (weight[t] * p * (1 - p))[:, None]).T @ z[t] + penalty, z[t].T @ (weight[t] * (p - y[t])) + penalty @ w)
        assert all(abs(got[i] - z[i] @ w) < 1e-4 for i in np.flatnonzero(~t))


def test_draws_and_tails_by_other_formulas(spark):
    # The formulas that both engines share, against their own words in Python.
    prime = 2147483647
    got = spark.range(200).selectExpr("id AS b", "7 AS stratum", "id % 13 AS slot", "29 AS g").withColumn("x", F.expr(metrics.draw_sql())).collect()
    for r in got:
        x = (r["b"] * 1000003 + 7 * 7919 + r["slot"] * 104729 + 11) % prime
        assert r["x"] == ((x * 48271 % prime + 12345) * 69621 % prime) % 29
    counts = spark.createDataFrame([(3, 5, 9, 6, 20, 50, 12)], "c3 int, c2 int, c1 int, d2 int, d1 int, total int, vocab int")
    p = (9 + 0.1) / (50 + 0.1 * 13)
    p = (5 + 2 * p) / (20 + 2)
    p = (3 + 2 * p) / (6 + 2)
    assert counts.select(F.expr(ngram.loss_sql())).first()[0] == round(-math.log(p) * 1_000_000)


def test_loss_dumps_are_read_back(spark, tmp_path):
    (tmp_path / "passes.json").write_text('{"piece_id": 1, "tokens": [{"tok": "a", "logprob": -0.5}, {"tok": "b", "logprob": -1.5}]}\n')
    rows = dumps.guard(dumps.read_forward_passes(spark, str(tmp_path / "passes.json")))
    for fmt in ("parquet", "json", "csv"):
        getattr(rows.write.option("header", "true"), fmt)(str(tmp_path / fmt))
        got = dumps.read_losses(spark, str(tmp_path / fmt), fmt).orderBy("pos").collect()
        assert [(r["piece_id"], r["pos"], r["tok"], r["nll_u"]) for r in got] == [(1, 0, "a", 500_000), (1, 1, "b", 1_500_000)]


def test_frequent_tokens_do_not_change_the_model(spark, monkeypatch):
    few = tokens_of(spark, SF, "events")
    want = {tuple(r) for r in ngram.fit(few).collect()}
    for head in (1, 10, 10**9):
        monkeypatch.setattr(ngram, "HEAD", head)
        assert {tuple(r) for r in ngram.fit(few).collect()} == want


def test_running_sums_of_many_scores(spark):
    """Bins do not move with the order in which tasks are merged: a plan that places them twice counts on that."""
    n = 200_000
    table = spark.range(0, n, 1, 16).select(F.lit("a").alias("g"), (F.col("id") * 7919 % n).cast("double").alias("score"), F.lit(1).alias("m"), F.lit(2).alias("q"))
    first, second = (metrics.bounds(table.repartition(p), ["g"]).first()["bounds"] for p in (3, 13))
    assert first == second and len(first) == metrics.BINS - 1
    out = metrics.running(table.repartition(13), ["g"])
    assert out.where("m_below = score AND q_below = 2 * score AND n_pos = 200000 AND n_neg = 400000").count() == n


def test_tails_do_not_read_positions(spark):
    """Means and tails need the same columns of the token rows, so that a plan may share their exchange."""
    t = tokens_of(spark, SF, "documents")
    rows = ngram.score(t, ngram.fit(t))
    tails = tail.class_tails(rows)
    by_pos = tail.top_k(rows.where(tail.STRUCT), (64,)).withColumnRenamed("top64", "x")
    assert tails.join(by_pos, "piece_id").where("top64 <> x").count() == 0
    assert "pos" not in {c for c in re.findall(r"(\w+)#", tails._jdf.queryExecution().optimizedPlan().toString())}


def test_draws_of_large_strata(spark):
    """A slot's product passes 32 bits beyond 20,504 rows of a stratum; arrays and SQL draw the same."""
    got = spark.range(4).selectExpr("id * 333 AS b", "41L AS stratum", "20000L + id * 3000000L AS slot", "9999999L AS g").withColumn("x", F.expr(metrics.draw_sql())).collect()
    for r in got:
        assert resamples.draws(r["b"], 41, r["slot"], r["slot"] + 1, r["g"], 11).tolist() == [r["x"]]
    n = 42_000
    scored = spark.range(n).selectExpr("'a' AS method", "id AS piece_id", "'g' AS group_id", "id % 2 = 0 AS is_member", "CAST(id * 7919 % 1000 AS DOUBLE) AS score")
    row = metrics.bootstrap(scored, ["method"], 3).first()
    ids = np.arange(n)
    score = ids * 7919 % 1000
    want = []
    for b in range(3):
        taken = [score[ids % 2 == 1 - m][resamples.draws(b, 2 + m, 0, n // 2, n // 2, 11)] for m in (0, 1)]
        q, m = (np.bincount(t, minlength=1000) for t in taken)
        want.append((m * (np.cumsum(q) - q / 2)).sum() / m.sum() / q.sum())
    assert abs(row["auc_lo"] - np.quantile(want, 0.025)) < 2e-6 and abs(row["auc_hi"] - np.quantile(want, 0.975)) < 2e-6


def test_resamples_by_rows(spark):
    """Figures of resamples with ties, a group without a name and rows of no class, against the SQL of w28 in plain rows."""
    draw = random.Random(3)
    rows = [(i, draw.choice(["x", "y", "z", None]), draw.choice([True, True, False, None]), float(draw.randrange(40))) for i in range(600)]
    scored = spark.createDataFrame([("a", *r) for r in rows], "method string, piece_id bigint, group_id string, is_member boolean, score double")
    got = metrics.bootstrap(scored, ["method"], 50).first()
    strata = {}
    for i, g, member, s in sorted(r for r in rows if r[1] is not None and r[2] is not None):
        strata.setdefault(("xyz".index(g) + 1) * 2 + member, []).append(s)
    want = {c: [] for c in resamples.FIGURES}
    for b in range(50):
        pos, neg = ([s[resamples.draws(b, k, j, j + 1, len(s), 11)[0]] for k, s in strata.items() if k % 2 == c for j in range(len(s))] for c in (1, 0))
        points = [(sum(x >= t for x in neg) / len(neg), sum(x >= t for x in pos) / len(pos)) for t in sorted({*pos, *neg}, reverse=True)]
        want["auc"].append(sum((p > n) + (p == n) / 2 for p in pos for n in neg) / len(pos) / len(neg))
        for a, c in ((0.01, "tpr_1"), (0.10, "tpr_10")):
            want[c].append(max((t for f, t in points if f <= a), default=0.0))
        area = 0.0
        for (x0, y0), (x, y) in zip([(0.0, 0.0), *points], points, strict=False):
            if x0 < 0.01:
                area += (min(x, 0.01) - x0) * (y0 + (y if x <= 0.01 else y0 + (y - y0) * (0.01 - x0) / (x - x0))) / 2
        want["pauc"].append(area)
    for c, values in want.items():
        assert abs(got[f"{c}_lo"] - np.quantile(values, 0.025)) < 2e-6 and abs(got[f"{c}_hi"] - np.quantile(values, 0.975)) < 2e-6
