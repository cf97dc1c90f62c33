"""DuckDB SQL of the workloads, built from named steps so that each query states only what it adds.

The SQL is written for the oracle's dialect on its own: windows instead of arrays, global ranks instead of
binned running sums, a correlated nearest match instead of the as-of search.
"""

from __future__ import annotations

from tailaudit.functions import split
from tailaudit.functions.normal import two_sided_p
from tailaudit.operators import metrics, ngram, tokens

STRUCT = "tclass <> 'content'"


def chain(*steps: str, final: str) -> str:
    return "WITH " + ",\n".join(steps) + "\n" + final


def piece(key: str, group: str, seed: int = 104729) -> str:
    return f"CAST({key} AS BIGINT) AS piece_id, CAST({group} AS VARCHAR) AS group_id, {split.is_member(key, seed)} AS is_member, {split.split(key, seed)} AS split"


def contexts(length: int, order: str) -> str:
    return f"""ordered AS (SELECT piece_id, group_id, is_member, split, tok, tclass, row_number() OVER (PARTITION BY piece_id ORDER BY {order}) - 1 AS pos FROM raw),
tokens AS (SELECT piece_id, group_id, is_member, split, pos, pos // {length} AS chunk, pos % {length} AS off, tok, tclass,
  CASE WHEN pos % {length} >= 1 THEN lag(tok, 1) OVER (PARTITION BY piece_id ORDER BY pos) ELSE '<s>' END AS h1,
  CASE WHEN pos % {length} >= 2 THEN lag(tok, 2) OVER (PARTITION BY piece_id ORDER BY pos) ELSE '<s>' END AS h2 FROM ordered)"""


def documents(length: int = 1024, seed: int = 104729, source: str = "documents") -> str:
    word = r"regexp_matches(tok, '^[\p{L}\p{N}]')"
    return rf"""lists AS (SELECT {piece('doc_id', 'source', seed)}, regexp_extract_all(coalesce(text, ''), '[\p{{L}}\p{{N}}]+|\n|[^\s\p{{L}}\p{{N}}]') AS ts FROM {source}),
flat AS (SELECT piece_id, group_id, is_member, split, unnest(ts) AS tok, generate_subscripts(ts, 1) AS i FROM lists),
raw AS (SELECT *, {tokens.text_class().format(word=word)} AS tclass FROM flat),
""" + contexts(length, "i")


def characters(length: int = 2048, body: str = "replace(coalesce(text, ''), chr(13) || chr(10), chr(10))", key: str = "doc_id", group: str = "source", source: str = "documents", charset: tuple[str, ...] = tokens.CHARSET) -> str:
    inside = ", ".join(f"'{c}'" for c in charset)
    return f"""lists AS (SELECT {piece(key, group)}, string_split({body}, '') AS ts FROM {source}),
flat AS (SELECT piece_id, group_id, is_member, split, unnest(ts) AS tok, generate_subscripts(ts, 1) AS i FROM lists),
raw AS (SELECT *, CASE WHEN tok IN ({inside}) THEN 'bar' ELSE 'content' END AS tclass FROM flat WHERE tok <> ''),
""" + contexts(length, "i")


def events(length: int = 1024, seed: int = 104729) -> str:
    gap = tokens.gap_bucket("gap")
    return f"""timed AS (SELECT *, epoch_us(ts) AS us FROM events WHERE user_id IS NOT NULL),
steps AS (SELECT *, us // 86400000000 AS day, (us % 86400000000) // 7200000000 AS slot,
  coalesce((us - lag(us) OVER w) // 60000000, 0) AS gap, coalesce(us // 86400000000 <> lag(us // 86400000000) OVER w, true) AS new_day
  FROM timed WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
raw AS (
  SELECT {piece('user_id', 'user_id % 20', seed)}, ts, event_id, 0 AS seq, 'BAR' AS tok, 'bar' AS tclass FROM steps WHERE new_day
  UNION ALL SELECT {piece('user_id', 'user_id % 20', seed)}, ts, event_id, 1, 'POS_' || slot, 'pos' FROM steps
  UNION ALL SELECT {piece('user_id', 'user_id % 20', seed)}, ts, event_id, 2, 'TMP_' || {gap}, 'tmp' FROM steps
  UNION ALL SELECT {piece('user_id', 'user_id % 20', seed)}, ts, event_id, 3, 'TYP_' || event_type, 'content' FROM steps WHERE event_type IS NOT NULL
  UNION ALL SELECT {piece('user_id', 'user_id % 20', seed)}, ts, event_id, 4, 'VAL_' || least(15, CAST(floor(value / 10) AS BIGINT)), 'content' FROM steps WHERE value IS NOT NULL),
""" + contexts(length, "ts, event_id, seq")


def orders(length: int = 1024, seed: int = 104729) -> str:
    order = ", ".join(tokens.ORDER_ORDER)
    own = piece("c_custkey", "c_nationkey", seed)
    return f"""lines AS (SELECT *, year(o_orderdate) * 12 + month(o_orderdate) AS mon FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey),
steps AS (SELECT *, coalesce(l_orderkey <> lag(l_orderkey) OVER w, true) AS new_order, coalesce(mon - lag(mon) OVER w, 0) AS months, row_number() OVER w AS k
  FROM lines WINDOW w AS (PARTITION BY c_custkey ORDER BY {order})),
raw AS (
  SELECT {own}, k, 0 AS seq, 'BAR' AS tok, 'bar' AS tclass FROM steps WHERE new_order
  UNION ALL SELECT {own}, k, 1, 'TMP_' || least(12, months), 'tmp' FROM steps WHERE new_order
  UNION ALL SELECT {own}, k, 2, 'POS_' || l_linenumber, 'pos' FROM steps
  UNION ALL SELECT {own}, k, 3, 'QTY_' || CAST(floor(l_quantity / 5) AS BIGINT), 'content' FROM steps
  UNION ALL SELECT {own}, k, 4, 'PRC_' || least(20, CAST(floor(l_extendedprice / 5000) AS BIGINT)), 'content' FROM steps
  UNION ALL SELECT {own}, k, 5, 'FLG_' || l_returnflag, 'content' FROM steps),
""" + contexts(length, "k, seq")


def conversations(length: int = 1024) -> str:
    own = piece("conv_id", "conv_id % 20")
    return rf"""raw AS (
  SELECT {own}, turn, 0 AS seq, 'BAR' AS tok, 'bar' AS tclass FROM conversations
  UNION ALL SELECT {own}, turn, 1, 'ROLE_' || coalesce(role, ''), 'tmp' FROM conversations
  UNION ALL SELECT {own}, turn, 2, 'IDX_' || least(8, coalesce(turn, 0)), 'pos' FROM conversations
  UNION ALL SELECT * FROM (SELECT {own}, turn, 2 + generate_subscripts(ws, 1) AS seq, unnest(ws) AS tok, 'content' AS tclass FROM (SELECT *, regexp_extract_all(coalesce(text, ''), '[\p{{L}}\p{{N}}]+') AS ws FROM conversations))),
""" + contexts(length, "turn, seq")


def model(name: str = "model", source: str = "tokens", train: str = "is_member") -> str:
    return f"""{name}_g AS (SELECT h2, h1, tok, sum(CASE WHEN {train} THEN 1 ELSE 0 END) AS c3 FROM {source} GROUP BY h2, h1, tok),
{name} AS (SELECT h2, h1, tok, c3, sum(c3) OVER (PARTITION BY h1, tok) AS c2, sum(c3) OVER (PARTITION BY tok) AS c1, sum(c3) OVER (PARTITION BY h2, h1) AS d2, sum(c3) OVER (PARTITION BY h1) AS d1,
  sum(c3) OVER () AS total, (SELECT count(*) FROM (SELECT tok FROM {name}_g GROUP BY tok HAVING sum(c3) > 0)) AS vocab FROM {name}_g)"""


def losses(name: str = "losses", source: str = "tokens", table: str = "model", w: str = "1e0") -> str:
    return f"{name} AS (SELECT t.*, {ngram.loss_sql(w)} AS nll_u FROM {source} t JOIN {table} m USING (h2, h1, tok) WHERE off > 0)"


def backward(source: str = "tokens") -> str:
    return f"""turned AS (SELECT * EXCLUDE (h1, h2, off), coalesce(lead(tok, 1) OVER w, '<s>') AS h1, coalesce(lead(tok, 2) OVER w, '<s>') AS h2, row_number() OVER (PARTITION BY piece_id, chunk ORDER BY pos DESC) - 1 AS off
  FROM {source} WINDOW w AS (PARTITION BY piece_id, chunk ORDER BY pos))""" + ",\n" + model("turned_model", "turned") + ",\n" + losses("turned_losses", "turned", "turned_model")


def top(name: str, where: str, ks: tuple[int, ...], prefix: str, source: str = "losses", by: str = "piece_id") -> str:
    cols = ", ".join(f"floor(CAST(sum(nll_u) FILTER (r <= {k}) AS DOUBLE) / count(*) FILTER (r <= {k})) / 1e6 AS {prefix}{k}" for k in ks)
    return f"{name} AS (SELECT {by}, {cols} FROM (SELECT {by}, nll_u, row_number() OVER (PARTITION BY {by} ORDER BY nll_u DESC, pos) AS r FROM {source} WHERE {where}) GROUP BY {by})"


def lengths(source: str = "tokens") -> str:
    return f"""lengths AS (SELECT piece_id, group_id, is_member, split, count(*) AS n_tok, count(*) FILTER ({STRUCT}) AS n_struct, count(*) FILTER (tclass = 'bar') AS n_bar,
  CAST(count(*) FILTER (NOT ({STRUCT})) AS DOUBLE) / greatest(count(*) FILTER (tclass = 'bar'), 1) AS density FROM {source} GROUP BY ALL)"""


def baselines(source: str = "losses") -> str:
    return f"""base AS (SELECT piece_id, floor(CAST(sum(nll_u) AS DOUBLE) / count(*)) / 1e6 AS global_mean, floor(CAST(sum(nll_u) FILTER ({STRUCT}) AS DOUBLE) / count(*) FILTER ({STRUCT})) / 1e6 AS struct_mean,
  count(*) FILTER ({STRUCT}) AS n_scored, exp(floor(CAST(sum(nll_u) AS DOUBLE) / count(*)) / 1e6) AS perplexity FROM {source} GROUP BY piece_id)"""


def windowed(windows: tuple[tuple[int, int], ...], source: str = "losses") -> str:
    steps = [f"placed AS (SELECT piece_id, nll_u, row_number() OVER (PARTITION BY piece_id ORDER BY pos) - 1 AS j, count(*) OVER (PARTITION BY piece_id) AS n FROM {source} WHERE {STRUCT})"]
    for w, hop in windows:
        steps.append(f"""win{w} AS (SELECT piece_id, max(p) / 1e6 AS p95_{w} FROM (SELECT piece_id, s, quantile_cont(nll_u, 0.95) AS p FROM (
  SELECT piece_id, nll_u, unnest(range(greatest(0, CAST(ceil((j - {w} + 1) / {hop}.0) AS BIGINT)), least(j // {hop}, greatest(0, CAST(floor((n - {w}) / {hop}.0) AS BIGINT))) + 1)) AS s FROM placed) GROUP BY piece_id, s) GROUP BY piece_id)""")
    return ",\n".join(steps)


def stat(base: str, cues: bool = False, windows: tuple[tuple[int, int], ...] = ((16, 8), (32, 16), (64, 32))) -> list[str]:
    """Steps up to `stat`, one row per piece."""
    steps = [base, model(), losses(), lengths(), baselines(), top("tops", STRUCT, (32, 64, 96, 128), "top"), top("contents", f"NOT ({STRUCT})", (64,), "content")]
    more, cols = "", ""
    if cues:
        steps += [windowed(windows), backward(), top("revs", STRUCT, (64,), "rev", "turned_losses"),
            f"chunks AS (SELECT piece_id, max(p) / 1e6 AS hier_chunk_p95 FROM (SELECT piece_id, chunk, quantile_cont(nll_u, 0.95) AS p FROM losses WHERE {STRUCT} GROUP BY piece_id, chunk) GROUP BY piece_id)",
            f"""barred AS (SELECT piece_id, pos, sum(CASE WHEN tclass = 'bar' THEN 1 ELSE 0 END) OVER (PARTITION BY piece_id ORDER BY pos) AS bar FROM tokens),
bars AS (SELECT piece_id, avg(m) / 1e6 AS hier_bar_top FROM (SELECT piece_id, m, row_number() OVER (PARTITION BY piece_id ORDER BY m DESC, bar) AS r FROM (SELECT piece_id, bar, CAST(sum(nll_u) AS DOUBLE) / count(*) AS m FROM losses JOIN barred USING (piece_id, pos) WHERE {STRUCT} GROUP BY piece_id, bar)) WHERE r <= 8 GROUP BY piece_id)"""]
        more = "".join(f" LEFT JOIN {t} USING (piece_id)" for t in (*(f"win{w}" for w, _ in windows), "revs", "chunks", "bars"))
        cols = ", " + ", ".join((*(f"p95_{w}" for w, _ in windows), "rev64", "hier_chunk_p95", "hier_bar_top"))
    steps.append(f"stat AS (SELECT lengths.*, global_mean, struct_mean, n_scored, perplexity, top32, top64, top96, top128, content64, {split.noise()} AS noise{cols} FROM lengths LEFT JOIN base USING (piece_id) LEFT JOIN tops USING (piece_id) LEFT JOIN contents USING (piece_id){more})")
    return steps


def scores(methods: dict[str, str], source: str = "stat") -> str:
    union = "\n  UNION ALL ".join(f"SELECT piece_id, group_id, is_member, n_struct, density, '{m}' AS method, round(CAST({sql} AS DOUBLE), 6) AS score FROM {source}" for m, sql in methods.items())
    return f"scores AS (SELECT * FROM ({union}) WHERE score IS NOT NULL AND n_struct > 0)"


PAIRS = """pairs AS (SELECT non_id, mem_id, gap FROM (SELECT a.piece_id AS non_id, b.mem_id, abs(a.n_struct - b.n_struct) AS gap,
  row_number() OVER (PARTITION BY a.piece_id ORDER BY abs(a.n_struct - b.n_struct), b.n_struct) AS r
  FROM (SELECT * FROM stat WHERE NOT is_member AND n_struct > 0) a, (SELECT n_struct, min(piece_id) AS mem_id FROM stat WHERE is_member AND n_struct > 0 GROUP BY n_struct) b) WHERE r = 1)"""

CALIBRATED = """beta AS (SELECT method, regr_intercept(score, ln(n_struct)) AS b0, regr_slope(score, ln(n_struct)) AS b1 FROM scores WHERE NOT is_member GROUP BY method),
calibrated AS (SELECT piece_id, group_id, is_member, n_struct, density, method, round(score - (b0 + b1 * ln(n_struct)), 6) AS score FROM scores JOIN beta USING (method))"""

VIEWS = PAIRS + ",\n" + CALIBRATED + """,
twice AS (SELECT *, 'raw' AS view FROM scores UNION ALL SELECT *, 'calibrated' AS view FROM calibrated),
views AS (SELECT * FROM twice UNION ALL SELECT b.* REPLACE (CASE WHEN b.view = 'raw' THEN 'matched' ELSE 'matched_calibrated' END AS view)
  FROM twice b JOIN (SELECT non_id AS piece_id FROM pairs UNION ALL SELECT mem_id FROM pairs) s USING (piece_id))"""


def ranked(source: str, by: str) -> str:
    """Running counts by distinct score."""
    return f"""cnt AS (SELECT {by}, score, count(*) FILTER (is_member) AS m, count(*) FILTER (NOT is_member) AS q FROM {source} GROUP BY {by}, score),
run AS (SELECT *, coalesce(sum(m) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS m_below, coalesce(sum(q) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS q_below,
  sum(m) OVER (PARTITION BY {by}) AS n_pos, sum(q) OVER (PARTITION BY {by}) AS n_neg FROM cnt WINDOW w AS (PARTITION BY {by} ORDER BY score)),
place AS (SELECT *, (q_below + q / 2) / nullif(n_neg, 0) AS v10, (n_pos - m_below - m / 2) / nullif(n_pos, 0) AS v01 FROM run)"""


def auc(by: str) -> str:
    return f"""auc0 AS (SELECT {by}, max(n_pos) AS n_pos, max(n_neg) AS n_neg, sum(m * v10) / max(n_pos) AS a, sum(m * v10 * v10) AS s10, sum(q * v01 * v01) AS s01 FROM place GROUP BY {by} HAVING max(n_pos) > 0 AND max(n_neg) > 0),
auc1 AS (SELECT *, sqrt(greatest(0, (s10 - n_pos * a * a) / nullif(n_pos - 1, 0)) / n_pos + greatest(0, (s01 - n_neg * a * a) / nullif(n_neg - 1, 0)) / n_neg) AS s FROM auc0),
auc AS (SELECT {by}, CAST(n_pos AS BIGINT) AS n_pos, CAST(n_neg AS BIGINT) AS n_neg, round(a, 6) AS auc, round(s, 6) AS se, round(greatest(0, a - {metrics.Z95} * s), 6) AS lo, round(least(1, a + {metrics.Z95} * s), 6) AS hi, round({two_sided_p('z')}, 6) AS p_half
  FROM (SELECT *, CASE WHEN s > 1e-9 THEN (a - 0.5) / s END AS z FROM auc1))"""


def roc(by: str) -> str:
    return f"""pts AS (SELECT {by}, score AS threshold, (n_neg - q_below) / n_neg AS fpr, (n_pos - m_below) / n_pos AS tpr FROM run WHERE n_pos > 0 AND n_neg > 0),
roc AS (SELECT * FROM pts UNION ALL SELECT DISTINCT {by}, CAST(NULL AS DOUBLE), 0, 0 FROM pts)"""


FOLDS = """folds AS (SELECT group_id, CAST(CASE WHEN (r // 5) % 2 = 0 THEN r % 5 ELSE 4 - r % 5 END AS INTEGER) AS fold FROM (
  SELECT group_id, row_number() OVER (ORDER BY count(*) DESC, group_id) - 1 AS r FROM stat GROUP BY group_id))"""
