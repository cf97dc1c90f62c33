"""Ablations, robustness, transfer and reporting workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tailaudit.functions import split
from tailaudit.operators import audits, blocks, debias, decide, evt, metrics, ngram, tail, tokens
from tailaudit.sources import losses as losses_of
from tailaudit.sources.tables import load

from . import oracle as o
from .audit import METHODS, audit, texts_of, tokens_of
from .workloads import _SC, _SE, BASE, MV, each, notation, union_sql, workload

WEIGHTS = (0.0, 0.25, 0.5, 1.0, 2.0, 4.0, 8.0)
AUC_OUT = "SELECT * FROM auc"


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _scan_sql(rep: str) -> str:
    return o.chain(BASE[rep], o.model(), ",\n".join(o.losses(f"l{i}", w=f"{w:e}") + ",\n" + o.top(f"t{i}", o.STRUCT, (64,), "top", f"l{i}") for i, w in enumerate(WEIGHTS)), o.lengths(),
    "views AS (" + " UNION ALL ".join(f"SELECT {w:e} AS ckpt, piece_id, is_member, round(top64, 6) AS score FROM lengths JOIN t{i} USING (piece_id)" for i, w in enumerate(WEIGHTS)) + ")", o.ranked("views", "ckpt"), o.auc("ckpt"),
    "ppl AS (" + " UNION ALL ".join(f"SELECT {w:e} AS ckpt, round(exp(CAST(sum(nll_u) AS DOUBLE) / count(*) / 1e6), 4) AS held_out_perplexity FROM l{i} WHERE NOT is_member" for i, w in enumerate(WEIGHTS)) + ")", final="SELECT auc.*, held_out_perplexity FROM auc JOIN ppl USING (ckpt)")


def w32(spark, sf, rep):
    if rep == "documents":
        return text_scan(texts_of(spark, sf))
    t = tokens_of(spark, sf, rep)
    rows = ngram.score_checkpoints(t, ngram.fit(t), list(WEIGHTS))
    tops = tail.top_k(rows.where(tail.STRUCT), (64,), ("ckpt", "piece_id"))
    s = tops.join(tail.lengths(t).select("piece_id", "is_member"), "piece_id").select("ckpt", "is_member", F.round("top64", 6).alias("score"))
    ppl = rows.where("NOT is_member").groupBy("ckpt").agg(F.round(F.exp(F.sum("nll_u") / F.count(F.lit(1)) / 1e6), 4).alias("held_out_perplexity"))
    return metrics.auc(s, ["ckpt"]).join(ppl, "ckpt")


def text_scan(texts: DataFrame) -> DataFrame:
    """The scan of pieces with a text: every checkpoint's losses come from the same counts, by blocks."""
    from .storage import cut

    rows = blocks.statistics(texts, "text", (64,), 64, WEIGHTS).where("piece_id IS NOT NULL")
    one = cut(rows.groupBy("ckpt", "piece_id").agg(F.first("is_member").alias("is_member"), F.first("s_all").alias("s"), F.first("n_all").alias("n"), F.first(F.round(blocks.mean("top64"), 6)).alias("score")))
    ppl = one.where("NOT is_member AND n > 0").groupBy("ckpt").agg(F.round(F.exp(F.sum("s") / F.sum("n") / 1e6), 4).alias("held_out_perplexity"))
    return metrics.auc(one.where("score IS NOT NULL").select("ckpt", "is_member", "score"), ["ckpt"]).join(ppl, "ckpt")


workload("w32_checkpoint_scan", union_sql(("documents", "events"), _scan_sql))(each(("documents", "events"), w32))


_KS = {f"top{k}": f"top{k}" for k in tail.KS}


@workload("w33_topk_sweep", o.chain(*o.stat(BASE["events"]), o.scores(_KS), o.VIEWS, o.FOLDS, "fv AS (SELECT views.*, fold FROM views JOIN folds USING (group_id) WHERE view = 'matched')", o.ranked("fv", "method, fold"), o.auc("method, fold"),
    final="SELECT method, round(avg(auc), 6) AS mean_auc, round(stddev_samp(auc), 6) AS sd, round(1.96 * stddev_samp(auc) / sqrt(5), 6) AS half_width, count(*) AS n_folds FROM auc GROUP BY method"))
def w33(spark, sf):
    a = audit(spark, sf, "events")
    v = a.views(_KS).where("view = 'matched'").join(F.broadcast(metrics.folds(a.stat)), "group_id")
    return metrics.auc(v, ["method", "fold"]).groupBy("method").agg(F.round(F.avg("auc"), 6).alias("mean_auc"), F.round(F.stddev_samp("auc"), 6).alias("sd"), F.round(1.96 * F.stddev_samp("auc") / F.sqrt(F.lit(5)), 6).alias("half_width"), F.count(F.lit(1)).alias("n_folds"))


@workload("w34_equal_n", o.chain(BASE["documents"], o.model(), o.losses(), f"seg AS (SELECT piece_id, pos, nll_u, ntile(8) OVER (PARTITION BY piece_id ORDER BY pos) AS seg FROM losses WHERE {o.STRUCT})", "few AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY piece_id, seg ORDER BY pos) AS i FROM seg) WHERE i <= 8)", o.top("eq", "true", (64,), "equal", "few"), final="SELECT piece_id, equal64 FROM eq"))
def w34(spark, sf):
    t = tokens_of(spark, sf, "documents")
    return tail.equal_n(ngram.score(t, ngram.fit(t), "off > 0 AND " + tail.STRUCT))


@workload("w35_evt", o.chain(*_SC, "s1 AS (SELECT * FROM scores WHERE method IN ('struct_tail_64', 'global_mean'))", "u AS (SELECT method, quantile_cont(score, 0.9) AS u, count(*) AS n_non FROM s1 WHERE NOT is_member GROUP BY method)",
    "ex AS (SELECT method, u, n_non, count(*) AS n_exc, avg(score - u) AS mean, var_samp(score - u) AS var FROM s1 JOIN u USING (method) WHERE NOT is_member AND score > u GROUP BY ALL)", final="SELECT method, n_non, n_exc, round(u, 5) AS u, round(0.5 * (1 - mean * mean / var), 4) AS xi, round(0.5 * mean * (1 + mean * mean / var), 4) AS sigma, n_exc < 10 AS unstable FROM ex"))
def w35(spark, sf):
    s = audit(spark, sf).scores({m: METHODS[m] for m in ("struct_tail_64", "global_mean")})
    f = evt.fit(s)
    return f.select("method", "n_non", "n_exc", F.round("u", 5).alias("u"), F.round("xi", 4).alias("xi"), F.round("sigma", 4).alias("sigma"), "unstable")


@workload("w35_evt_auc")
def w35a(spark, sf):
    s = audit(spark, sf).scores({"struct_tail_64": "top64"})
    return metrics.auc(evt.score(s).unionByName(s).unionByName(evt.invert(s)), ["method"])


@workload("w36_debias_grid", o.chain(*_SE, o.VIEWS, o.ranked("views", "method, view"), o.auc("method, view"), final="SELECT method, view IN ('calibrated', 'matched_calibrated') AS calibrated, view IN ('matched', 'matched_calibrated') AS matched, auc, lo, hi FROM auc"))
def w36(spark, sf):
    t = metrics.auc(audit(spark, sf, "events").views(), MV)
    return t.select("method", F.col("view").isin("calibrated", "matched_calibrated").alias("calibrated"), F.col("view").isin("matched", "matched_calibrated").alias("matched"), "auc", "lo", "hi")


@workload("w36_crossfit_calibration", o.chain(*_SC, o.FOLDS, "f AS (SELECT s.*, fold FROM scores s JOIN folds USING (group_id))", "ks AS (SELECT DISTINCT fold FROM folds)", "b AS (SELECT method, ks.fold, regr_intercept(score, ln(n_struct)) AS b0, regr_slope(score, ln(n_struct)) AS b1 FROM ks JOIN f ON f.fold <> ks.fold WHERE NOT is_member GROUP BY method, ks.fold)", "views AS (SELECT f.method, is_member, round(score - (b0 + b1 * ln(n_struct)), 6) AS score FROM f JOIN b USING (method, fold))", o.ranked("views", "method"), o.auc("method"), final="SELECT method, n_pos, n_neg, round(auc, 4) AS auc FROM auc"))
def w36c(spark, sf):
    a = audit(spark, sf)
    return metrics.auc(debias.crossfit(a.scores(), metrics.folds(a.stat)), ["method"]).select("method", "n_pos", "n_neg", F.round("auc", 4).alias("auc"))


@workload("w36_match_variants")
def w36m(spark, sf):
    s = tail.lengths(tokens_of(spark, sf, "documents"))
    from .storage import cut

    s = cut(s)
    kinds = {"nearest": debias.nearest_members(s), "within_group": debias.nearest_members(s, "group_id"), "caliper_5": debias.nearest_members(s, caliper=5), "greedy": debias.greedy_pairs(s), "density": debias.density_pairs(s)}
    return _union([debias.match_quality(s, p.select("non_id", "mem_id", "gap")).withColumn("variant", F.lit(k)) for k, p in kinds.items()])


SUBSETS = {"bar": ("bar",), "pos": ("pos",), "tmp": ("tmp",), "no_bar": ("pos", "tmp"), "no_pos": ("bar", "tmp"), "no_tmp": ("bar", "pos"), "all": ("bar", "pos", "tmp")}


def _mask_sql(rep: str) -> str:
    return o.chain(BASE[rep], o.model(), o.losses(), o.lengths(), ",\n".join(o.top(f"m_{n}", "tclass IN (" + ", ".join(f"'{c}'" for c in cs) + ")", (64,), "top") for n, cs in SUBSETS.items()),
    "views AS (" + " UNION ALL ".join(f"SELECT '{n}' AS mask, is_member, round(top64, 6) AS score FROM lengths JOIN m_{n} USING (piece_id)" for n in SUBSETS) + ")", o.ranked("views", "mask"), o.auc("mask"), final=AUC_OUT)


def w37(spark, sf, rep):
    t = tokens_of(spark, sf, rep)
    rows = ngram.score(t, ngram.fit(t), "off > 0 AND " + tail.STRUCT)
    masks = F.array(*(F.when(F.col("tclass").isin(*cs), F.lit(n)) for n, cs in SUBSETS.items()))
    spread = rows.withColumn("mask", F.explode(F.filter(masks, lambda m: m.isNotNull())))
    s = tail.top_k(spread, (64,), ("mask", "piece_id")).join(tail.lengths(t).select("piece_id", "is_member"), "piece_id")
    return metrics.auc(s.select("mask", "is_member", F.round("top64", 6).alias("score")), ["mask"])


workload("w37_mask_ablation", union_sql(("documents", "events"), _mask_sql))(each(("documents", "events"), w37))


def _strata(name: str, rep: str, column: str, parts: int):
    sql = o.chain(*(_SC if rep == "documents" else _SE), o.VIEWS, f"parts AS (SELECT views.*, CAST(floor({parts} * (rank() OVER (PARTITION BY method, view ORDER BY {column}) - 1) / count(*) OVER (PARTITION BY method, view)) AS INTEGER) AS part FROM views)", o.ranked("parts", "method, view, part"), o.auc("method, view, part"), final="SELECT method, view, part, n_pos, n_neg, auc FROM auc")

    @workload(name, sql)
    def f(spark, sf):
        s = audit(spark, sf, rep).views().withColumn("_x", F.col(column).cast("double"))
        below = metrics.running(s.groupBy(*MV, F.col("_x").alias("score")).agg(F.count(F.lit(1)).alias("m"), F.lit(0).alias("q")), MV).select(*MV, F.col("score").alias("_x"), F.floor(parts * F.col("m_below") / F.col("n_pos")).cast("int").alias("part"))
        return metrics.auc(s.join(below, [*MV, "_x"]).drop("_x"), [*MV, "part"]).select(*MV, "part", "n_pos", "n_neg", "auc")


_strata("w38_length_extremes", "documents", "n_struct", 4)
_strata("w39_density_extremes", "events", "density", 4)


@workload("w40_group_imbalance", o.chain(*_SC, o.VIEWS, "big AS (SELECT group_id, row_number() OVER (ORDER BY count(*) DESC, group_id) AS r FROM stat GROUP BY group_id)", "kept AS (SELECT 'top5' AS keep, s.* FROM views s JOIN big USING (group_id) WHERE r <= 5 UNION ALL SELECT 'cap10', s.* FROM views s JOIN (SELECT piece_id, row_number() OVER (PARTITION BY group_id, is_member ORDER BY piece_id) AS k FROM stat WHERE n_struct > 0) USING (piece_id) WHERE k <= 10)", o.ranked("kept", "keep, method, view"), o.auc("keep, method, view"), final="SELECT keep, method, view, n_pos, n_neg, auc FROM auc"))
def w40(spark, sf):
    """The views are stored, since both selections read them several times over."""
    from .storage import cut

    a = audit(spark, sf)
    s = cut(a.views().select("piece_id", "group_id", "is_member", *MV, "score"))
    big = a.stat.groupBy("group_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "group_id").limit(5).select("group_id")
    few = a.stat.where("n_struct > 0").withColumn("k", F.row_number().over(Window.partitionBy("group_id", "is_member").orderBy("piece_id"))).where("k <= 10").select("piece_id")
    both = s.join(F.broadcast(big), "group_id").withColumn("keep", F.lit("top5")).select(*s.columns, "keep").unionByName(s.join(few, "piece_id").withColumn("keep", F.lit("cap10")).select(*s.columns, "keep"))
    return metrics.auc(both, ["keep", *MV]).select("keep", *MV, "n_pos", "n_neg", "auc")


_POOLS = {"full": "NOT is_member", "no_short": "NOT is_member AND n_struct >= 40", "third": "NOT is_member AND piece_id % 3 = 0", "members": "is_member"}


@workload("w41_calib_misspec", o.chain(*_SC, o.PAIRS, ",\n".join(f"b_{n} AS (SELECT method, regr_intercept(score, ln(n_struct)) AS b0, regr_slope(score, ln(n_struct)) AS b1 FROM scores WHERE {c} GROUP BY method)" for n, c in _POOLS.items()), "cal AS (" + " UNION ALL ".join(f"SELECT '{n}' AS pool, method, piece_id, is_member, round(score - (b0 + b1 * ln(n_struct)), 6) AS score FROM scores JOIN b_{n} USING (method)" for n in _POOLS) + ")",
    "views AS (SELECT *, 'calibrated' AS view FROM cal UNION ALL SELECT cal.*, 'matched_calibrated' FROM cal JOIN (SELECT non_id AS piece_id FROM pairs UNION ALL SELECT mem_id FROM pairs) USING (piece_id))", o.ranked("views", "pool, method, view"), o.auc("pool, method, view"), final="SELECT pool, method, view, n_pos, n_neg, round(auc, 4) AS auc FROM auc"))
def w41(spark, sf):
    a = audit(spark, sf)
    s = a.scores()
    v = _union([debias.apply(s, debias.fit(s, c)).withColumn("pool", F.lit(n)) for n, c in _POOLS.items()])
    sides = a.pairs().select(F.explode(F.array("non_id", "mem_id")).alias("piece_id"))
    both = v.withColumn("view", F.lit("calibrated")).unionByName(v.join(sides, "piece_id").withColumn("view", F.lit("matched_calibrated")))
    return metrics.auc(both, ["pool", *MV]).select("pool", *MV, "n_pos", "n_neg", F.round("auc", 4).alias("auc"))


_SEEDS = (104729, 7, 99991, 31, 5003)
_TAIL = {"struct_tail_64": "top64"}


def tail_views(toks: DataFrame, model: DataFrame | None = None) -> DataFrame:
    """The structural tail of tokens under all views."""
    from .storage import cut

    losses = ngram.score(toks, ngram.fit(toks) if model is None else model, "off > 0 AND " + tail.STRUCT)
    stat = cut(tail.lengths(toks).join(tail.top_k(losses, (64,)), "piece_id", "left"))
    return debias.views(tail.scores(stat, _TAIL), debias.nearest_members(stat))


def _tail_views_sql(base: str) -> list[str]:
    return [base, o.model(), o.losses(), o.lengths(), o.top("tops", o.STRUCT, (64,), "top"), "stat AS (SELECT lengths.*, top64 FROM lengths LEFT JOIN tops USING (piece_id))", o.scores(_TAIL), o.VIEWS, o.ranked("views", "method, view"), o.auc("method, view")]


@workload("w42_seed_sensitivity", "\nUNION ALL\n".join("SELECT * FROM (" + o.chain(*_tail_views_sql(o.events(seed=s)), final=f"SELECT {s} AS seed, view, n_pos, n_neg, auc FROM auc") + ")" for s in _SEEDS))
def w42(spark, sf):
    return _union([metrics.auc(tail_views(tokens_of(spark, sf, "events", seed=s)).withColumn("seed", F.lit(s)), ["seed", "view"]).select("seed", "view", "n_pos", "n_neg", "auc") for s in _SEEDS])


def _bodies(spark, sf, rate: float) -> DataFrame:
    """Notation in which a share of the characters is deleted or replaced, parsed again: piece_id, group_id, text, reason."""
    draw = lambda i: F.pmod(F.xxhash64("piece_id", i, F.lit(3)), F.lit(1_000_000))
    noisy = F.array_join(F.transform(F.split("abc", ""), _noise(draw, rate)), "") if rate else F.col("abc")
    t = notation(spark, sf).select("piece_id", "group_id", noisy.alias("abc")).select("piece_id", "group_id", tokens.body_of("abc").alias("x"))
    return t.select("piece_id", "group_id", F.col("x.body").alias("text"), F.col("x.reason").alias("reason"))


RATES = (0.0, 0.01, 0.05, 0.10)


@workload("w43_conversion_noise")
def w43(spark, sf):
    """AUC of the structural tail under all views on notation with characters deleted or replaced at several rates."""
    from .storage import cut

    parts = []
    for rate in RATES:
        toks = tokens.characters(tokens.pieces(_bodies(spark, sf, rate).where("reason IS NULL"), "piece_id", "group_id"))
        # Counts read the views several times and each rate's tables are broadcast: stored views and a stored result keep
        # one rate's at the driver at once.
        views = cut(tail_views(toks).withColumn("rate", F.lit(rate)))
        parts.append(cut(metrics.auc(views, ["rate", "view"])))
    return _union(parts)


@workload("w45_notation_log")
def w45n(spark, sf):
    """Files parsed and left out, by reason, at each rate of conversion noise."""
    return _union([_bodies(spark, sf, rate).groupBy(F.coalesce("reason", F.lit("parsed")).alias("reason")).agg(F.count(F.lit(1)).alias("n")).withColumn("rate", F.lit(rate)) for rate in RATES])


@workload("w44_notation_transfer")
def w44n(spark, sf):
    """Notation scored by a model of other texts (documents), with detection rates: transfer without training on the pieces."""
    bodies = tokens.characters(tokens.pieces(_bodies(spark, sf, 0.0).where("reason IS NULL"), "piece_id", "group_id"))
    other = tokens_of(spark, sf, "chars")
    both = bodies.withColumn("train", F.lit(False)).unionByName(other.withColumn("train", F.lit(True)))
    v = tail_views(bodies, ngram.fit(both, "train"))
    return metrics.auc(v, MV).join(metrics.tpr_at(metrics.roc(v, MV), MV), MV)


def _noise(draw, rate: float):
    return lambda c, i: F.when((c == "\n") | (draw(i) >= int(rate * 1_000_000)), c).when(draw(i) % 2 == 0, F.lit("")).otherwise(F.lit("z"))


@workload("w44_char_transfer")
def w44(spark, sf):
    """A null audit on characters: the target model is trained on pages, so no score should tell members apart."""
    pages = tokens.characters(tokens.pieces(load(spark, sf, "pages").select("page_id", "html"), "page_id", "page_id % 20"), "html").withColumn("is_member", F.lit(True))
    docs = tokens_of(spark, sf, "chars")
    both = docs.withColumn("train", F.lit(False)).unionByName(pages.withColumn("train", F.lit(True)))
    rows = ngram.score(docs, ngram.fit(both, "train"), "off > 0 AND " + tail.STRUCT)
    stat = tail.lengths(docs).join(tail.top_k(rows, (64,)), "piece_id", "left")
    from .storage import cut

    stat = cut(stat)
    return metrics.auc(debias.views(tail.scores(stat, {"transfer_tail_64": "top64"}), debias.nearest_members(stat)), MV)


@workload("w45_parse_log", "SELECT coalesce(CASE WHEN pos = 0 THEN 'no_body' END, 'parsed') AS reason, count(*) AS n FROM (SELECT instr(lower(html), '<body') AS pos FROM pages WHERE html IS NOT NULL) GROUP BY 1")
def w45(spark, sf):
    p = load(spark, sf, "pages").where("html IS NOT NULL").select(F.when(F.instr(F.lower("html"), "<body") == 0, "no_body").otherwise("parsed").alias("reason"))
    return p.groupBy("reason").agg(F.count(F.lit(1)).alias("n"))


_NORM = r"trim(regexp_replace(lower(coalesce(text, '')), '[^\p{L}\p{N}]+', ' ', 'g'))"


@workload("w46_dup_audit", f"SELECT md5(t) AS h, CAST(count(*) FILTER (m) AS BIGINT) AS members, CAST(count(*) FILTER (NOT m) AS BIGINT) AS non_members FROM (SELECT {_NORM} AS t, {split.is_member('doc_id')} AS m FROM documents) GROUP BY t HAVING count(*) FILTER (m) > 0 AND count(*) FILTER (NOT m) > 0")
def w46(spark, sf):
    d = tokens.pieces(load(spark, sf, "documents").select("doc_id", "text", "source"), "doc_id", "source")
    return audits.straddling(d.select("is_member", F.md5(audits.normalised().cast("binary")).alias("h")), ["h"])


_CLASSES = rf"""d AS (SELECT doc_id, {split.is_member('doc_id')} AS m, string_split({_NORM}, ' ') AS w FROM documents WHERE {_NORM} <> ''),
sh AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w) - 3))) AS i FROM d)),
nn AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
cm AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b USING (g) WHERE a.doc_id < b.doc_id GROUP BY 1, 2),
lk AS (SELECT a, b FROM cm JOIN nn x ON x.doc_id = a JOIN nn y ON y.doc_id = b WHERE c * 10 >= (x.n + y.n - c) * 8),
ed AS (SELECT a, b FROM lk UNION SELECT b, a FROM lk),
reach(doc_id, r) AS (SELECT doc_id, doc_id FROM d UNION SELECT ed.b, reach.r FROM reach JOIN ed ON ed.a = reach.doc_id),
cl AS (SELECT doc_id, min(r) AS class_id FROM reach GROUP BY 1)"""


@workload("w46_dup_minhash", "WITH RECURSIVE " + _CLASSES + " SELECT doc_id, class_id, m AS is_member FROM cl JOIN d USING (doc_id) WHERE class_id IN (SELECT class_id FROM cl JOIN d USING (doc_id) GROUP BY 1 HAVING bool_or(m) AND NOT bool_and(m))")
def w46m(spark, sf):
    """Documents of near-duplicate classes that hold members and non-members."""
    from .storage import cut

    d = tokens.pieces(load(spark, sf, "documents").select("doc_id", "text", "source"), "doc_id", "source")
    rows = cut(audits.near_classes(d).join(d.select("doc_id", "is_member"), "doc_id"))
    both = audits.straddling(rows, ["class_id"]).select("class_id")
    return rows.join(both, "class_id", "left_semi").select("doc_id", "class_id", "is_member")


@workload("w46_dup_metadata", "SELECT source, lang, n_chars, CAST(count(*) FILTER (m) AS BIGINT) AS members, CAST(count(*) FILTER (NOT m) AS BIGINT) AS non_members FROM (SELECT *, " + split.is_member("doc_id") + " AS m FROM documents) GROUP BY ALL HAVING count(*) FILTER (m) > 0 AND count(*) FILTER (NOT m) > 0")
def w46t(spark, sf):
    d = tokens.pieces(load(spark, sf, "documents").select("doc_id", "source", "lang", "n_chars"), "doc_id", "source")
    return audits.straddling(d, ["source", "lang", "n_chars"])


@workload("w47_contamination", f"SELECT item_id, count(*) FILTER ({split.is_member('doc_id')}) AS in_training, count(*) AS n_docs FROM benchmark b JOIN documents d ON contains(d.text, b.text) WHERE length(trim(b.text)) > 0 GROUP BY item_id")
def w47(spark, sf):
    found = audits.contained_items(load(spark, sf, "benchmark"), load(spark, sf, "documents").select("doc_id", "text"))
    return found.groupBy("item_id").agg(F.sum(F.expr(split.is_member("doc_id")).cast("int")).alias("in_training"), F.count(F.lit(1)).alias("n_docs"))


@workload("w48_reference_p95", o.chain(*_SC, "t AS (SELECT s.method, quantile_cont(score, 0.95) AS tau FROM scores s JOIN stat USING (piece_id) WHERE stat.split = 'val' GROUP BY 1)", final="SELECT s.method, s.is_member, count(*) AS n, CAST(sum(CASE WHEN score > tau THEN 1 ELSE 0 END) AS BIGINT) AS flagged FROM scores s JOIN t USING (method) JOIN stat USING (piece_id) WHERE stat.split <> 'val' GROUP BY ALL"))
def w48(spark, sf):
    a = audit(spark, sf)
    s = a.scores().join(a.stat.select("piece_id", "split"), "piece_id")
    out = decide.reference_percentile(s.where("split <> 'val'"), s.where("split = 'val'"))
    return out.groupBy("method", "is_member").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("flagged").cast("int")).alias("flagged"))


@workload("w50_label_metrics", o.chain("views AS (SELECT k AS truth, CASE WHEN k = 'quality' THEN quality ELSE toxic END = 1 AS is_member, CAST(n_chars AS DOUBLE) AS score FROM labels JOIN documents USING (doc_id), (VALUES ('quality'), ('toxic')) t(k))", o.ranked("views", "truth"), o.auc("truth"), final=AUC_OUT))
def w50(spark, sf):
    j = load(spark, sf, "labels").join(load(spark, sf, "documents").select("doc_id", "n_chars"), "doc_id")
    truths = F.array(*(F.struct(F.lit(k).alias("truth"), (F.col(k) == 1).alias("is_member")) for k in ("quality", "toxic")))
    return metrics.auc(j.select(F.explode(truths).alias("t"), F.col("n_chars").cast("double").alias("score")).select("t.truth", "t.is_member", "score"), ["truth"])


@workload("w51_region_report", o.chain(*o.stat(BASE["orders"]), final="SELECT r_name, n_name, CAST(grouping(r_name) * 2 + grouping(n_name) AS INTEGER) AS level, count(*) AS n_pieces, count(*) FILTER (is_member) AS n_members, CAST(sum(n_struct) AS BIGINT) AS n_struct, round(avg(top64), 5) AS mean_tail FROM stat JOIN nation ON CAST(n_nationkey AS VARCHAR) = group_id JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)"))
def w51(spark, sf):
    s = audit(spark, sf, "orders", stored=False).stat
    places = load(spark, sf, "nation").join(load(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").cast("string").alias("group_id"), "r_name", "n_name")
    return s.join(F.broadcast(places), "group_id").rollup("r_name", "n_name").agg(F.grouping_id().cast("int").alias("level"), F.count(F.lit(1)).alias("n_pieces"), F.sum(F.col("is_member").cast("int")).alias("n_members"), F.sum("n_struct").alias("n_struct"), F.round(F.avg("top64"), 5).alias("mean_tail"))


@workload("w53_sampled_nll")
def w53(spark, sf):
    """Mean absolute error of sampled structural losses, by draws."""
    t = tokens_of(spark, sf, "events")
    rows = ngram.score(t, ngram.fit(t), "off > 0 AND " + tail.STRUCT)
    parts = []
    for r in (10, 100, 1000):
        j = ngram.sampled(rows.withColumn("exact", F.col("nll_u")), r, 5)
        parts.append(j.select(F.lit(r).alias("draws"), F.abs(F.col("nll_u") - F.col("exact")).alias("d")))
    return _union(parts).groupBy("draws").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("d") / 1e6, 6).alias("mean_error"))


@workload("w54_cost_counters", o.chain(BASE["documents"], "e AS (SELECT piece_id, count(*) AS n, count(*) FILTER (tclass <> 'content') AS s FROM tokens GROUP BY 1)", "p AS (SELECT *, greatest(1, CAST(ceil((n - 1024) / (stride * 1e0)) AS BIGINT) + 1) AS passes FROM e, (VALUES (1024), (512), (256)) t(stride))", final="SELECT stride, CAST(sum(n) AS BIGINT) AS n_tokens, CAST(sum(s) AS BIGINT) AS n_struct, CAST(sum(ceil(n / 1024e0)) AS BIGINT) AS n_chunks, CAST(sum(passes) AS BIGINT) AS n_passes, CAST(sum((passes - 1) * 1024 + n - (passes - 1) * stride) AS BIGINT) AS n_evaluations FROM p GROUP BY stride"))
def w54(spark, sf):
    return audits.cost(tokens_of(spark, sf, "documents"), 1024, (1024, 512, 256))


@workload("w55_confounder_corr", o.chain(*_SE, o.CALIBRATED, "v AS (SELECT *, 'raw' AS view FROM scores UNION ALL SELECT *, 'calibrated' FROM calibrated)", final="SELECT method, view, round(corr(score, ln(n_struct)), 4) + 0 AS corr FROM v WHERE NOT is_member GROUP BY ALL"))
def w55(spark, sf):
    s = audit(spark, sf, "events").scores()
    v = s.withColumn("view", F.lit("raw")).unionByName(debias.apply(s, debias.fit(s)).select(*s.columns).withColumn("view", F.lit("calibrated")))
    return debias.confounding(v).withColumn("corr", F.round("corr", 4) + 0)


@workload("w21_within_pairs", o.chain(*_SC, o.PAIRS, final="SELECT method, count(*) AS n_pairs, round(avg(CASE WHEN a.score > b.score THEN 1.0 WHEN a.score = b.score THEN 0.5 ELSE 0.0 END), 6) AS within_pair FROM pairs JOIN scores a ON a.piece_id = mem_id JOIN scores b USING (method) WHERE b.piece_id = non_id GROUP BY method"))
def w21p(spark, sf):
    a = audit(spark, sf)
    return metrics.within_pairs(a.scores(), a.pairs())


@workload("w56_loss_dump", o.chain(BASE["events"], o.model(), o.losses(), final="SELECT piece_id, count(*) AS n, CAST(sum(nll_u) AS BIGINT) AS sum_u FROM losses GROUP BY piece_id"))
def w56(spark, sf):
    """Losses written as a dump of log-probabilities and read back through the checked reader."""
    from .storage import cut

    t = tokens_of(spark, sf, "events")
    dump = cut(ngram.score(t, ngram.fit(t)).select("piece_id", F.col("pos").cast("int").alias("pos"), "tok", (-F.col("nll_u") / 1e6).alias("logprob")))
    back = losses_of.scored(losses_of.guard(dump))
    return back.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n"), F.sum("nll_u").alias("sum_u"))


@workload("w35_evt_one_percent", o.chain(*_SC, "s1 AS (SELECT * FROM scores WHERE method = 'struct_tail_64')", "u AS (SELECT method, quantile_cont(score, 0.99) AS u, count(*) AS n_non FROM s1 WHERE NOT is_member GROUP BY method)", "ex AS (SELECT method, u, n_non, score - u AS y, row_number() OVER (PARTITION BY method ORDER BY score - u, piece_id) AS r, count(*) OVER (PARTITION BY method) AS n FROM s1 JOIN u USING (method) WHERE NOT is_member AND score > u)",
    "mo AS (SELECT method, u, n_non, count(*) AS n_exc, avg(y) AS a0, avg(y * (n - r) / greatest(n - 1, 1)) AS a1 FROM ex GROUP BY ALL)", final="SELECT method, n_non, n_exc, round(u, 5) AS u, round(2 - a0 / nullif(a0 - 2 * a1, 0), 3) AS xi, round(2 * a0 * a1 / nullif(a0 - 2 * a1, 0), 4) AS sigma, n_exc < 10 AS unstable FROM mo"))
def w35o(spark, sf):
    """The tail beyond the top 1 % of non-members, by probability-weighted moments."""
    f = evt.fit_pwm(audit(spark, sf).scores(_TAIL), 0.99)
    return f.select("method", "n_non", "n_exc", F.round("u", 5).alias("u"), F.round("xi", 3).alias("xi"), F.round("sigma", 4).alias("sigma"), "unstable")


@workload("w48_empirical_p", o.chain(*_SC, "t AS (SELECT s.*, stat.split FROM scores s JOIN stat USING (piece_id))", "r AS (SELECT method, count(*) AS n FROM t WHERE split = 'val' GROUP BY 1)", final="SELECT a.method, a.piece_id, round((1 + (SELECT count(*) FROM t b WHERE b.split = 'val' AND b.method = a.method AND b.score >= a.score)) / (1 + n), 6) AS p_value FROM t a JOIN r USING (method) WHERE a.split = 'test' AND a.method = 'struct_tail_64'"))
def w48p(spark, sf):
    a = audit(spark, sf)
    s = a.scores(_TAIL).join(a.stat.select("piece_id", "split"), "piece_id")
    return decide.empirical_p(s.where("split = 'test'"), s.where("split = 'val'")).select("method", "piece_id", F.round("p_value", 6).alias("p_value"))


@workload("w34_equal_n_auc", o.chain(*o.stat(BASE["events"]), "seg AS (SELECT piece_id, pos, nll_u, ntile(8) OVER (PARTITION BY piece_id ORDER BY pos) AS seg FROM losses WHERE " + o.STRUCT + ")", "few AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY piece_id, seg ORDER BY pos) AS i FROM seg) WHERE i <= 8)", o.top("eq", "true", (64,), "equal", "few"), "stat2 AS (SELECT stat.*, equal64 FROM stat LEFT JOIN eq USING (piece_id))", o.scores({"struct_tail_64": "top64", "equal_n_64": "equal64"}, "stat2"), o.VIEWS, o.FOLDS, "fv AS (SELECT views.*, fold FROM views JOIN folds USING (group_id))", o.ranked("fv", "method, view, fold"), o.auc("method, view, fold"),
    final="SELECT method, view, round(avg(auc), 6) AS mean_auc, round(stddev_samp(auc), 6) AS sd, count(*) AS n_folds FROM auc GROUP BY method, view"))
def w34a(spark, sf):
    """The tail over the same number of losses per piece beside the whole one, under all views, by fold."""
    a = audit(spark, sf, "events")
    stat = a.stat.join(tail.equal_n(a.losses.where(tail.STRUCT)), "piece_id", "left")
    v = debias.views(tail.scores(stat, {"struct_tail_64": "top64", "equal_n_64": "equal64"}), a.pairs()).join(F.broadcast(metrics.folds(a.stat)), "group_id")
    return metrics.auc(v, [*MV, "fold"]).groupBy(*MV).agg(F.round(F.avg("auc"), 6).alias("mean_auc"), F.round(F.stddev_samp("auc"), 6).alias("sd"), F.count(F.lit(1)).alias("n_folds"))


@workload("w52_stream_tail", o.chain(BASE["events"], o.model(), o.losses(), o.top("tops", o.STRUCT, (64,), "top"), "cnt0 AS (SELECT piece_id, least(64, count(*)) AS n FROM losses WHERE " + o.STRUCT + " GROUP BY 1)", final="SELECT piece_id, n, round(top64, 6) AS tail FROM tops JOIN cnt0 USING (piece_id)"))
def w52(spark, sf):
    """The structural tail kept over the stream of events; equal to the batch result."""
    import uuid

    from tailaudit.streaming import live

    from .storage import cut, shared

    t = tokens_of(spark, sf, "events")
    model = cut(ngram.fit(t).select("h2", "h1", "tok", F.expr(ngram.loss_sql()).alias("nll_u")))
    # A pattern, as a stream of one file has no folder to start from.
    # Files of one table are in no order of time, so all of them make one batch.
    files = len(load(spark, sf, "events").inputFiles())
    events = live.read_events(spark, f"{sf}/event[s].parquet", max(1, files)).where("user_id IS NOT NULL")
    return live.live_tail(events, model, f"{shared(spark)}/live-{uuid.uuid4().hex}").withColumn("tail", F.round("tail", 6))
