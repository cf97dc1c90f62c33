"""Tokenizers: pieces to token rows (piece_id, group_id, is_member, split, pos, chunk, off, tok, tclass, h1, h2).

Text stays one row per piece until contexts are computed, so tokenizing needs no shuffle; event-like tables use
one ordered window per piece. The expressions are SQL that the oracle repeats.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tailaudit.functions import split

START = "<s>"
PIECES = ("piece_id", "group_id", "is_member", "split")
STRUCTURE = ("bar", "pos", "tmp")
TEXT_TOKEN = r"[\p{L}\p{N}]+|\n|[^\s\p{L}\p{N}]"
# Structural characters of a character stream, and the letters of header fields.
CHARSET = ("|", ":", "[", "]")
HEADER = r"^[XTMLQKV]:"
#: Upper ends of the gap buckets (whole minutes).
GAPS = (1, 2, 4, 8, 16, 32, 64, 128, 256, 512)


def text_class(tok: str = "tok") -> str:
    return f"(CASE WHEN {tok} = chr(10) THEN 'bar' WHEN {tok} IN ('.', '!', '?') THEN 'pos' WHEN {{word}} THEN 'content' ELSE 'tmp' END)"


def gap_bucket(minutes: str) -> str:
    return "(CASE " + " ".join(f"WHEN {minutes} < {g} THEN {i}" for i, g in enumerate(GAPS)) + f" ELSE {len(GAPS)} END)"


def pieces(df: DataFrame, piece: str, group: str, seed: int = 104729) -> DataFrame:
    """piece_id, group_id, is_member, split beside the row's own columns."""
    return df.withColumns({"piece_id": F.col(piece).cast("bigint"), "group_id": F.expr(group).cast("string")}).withColumns({"is_member": F.expr(split.is_member(seed=seed)), "split": F.expr(split.split(seed=seed))})


def _exploded(df: DataFrame, toks: str, length: int) -> DataFrame:
    """Token rows of an array column, with contexts that restart at each chunk."""
    ctx = lambda i, back: F.when(i % length >= back, F.get(F.col(toks), i - back)).otherwise(F.lit(START))
    rows = F.transform(F.col(toks), lambda t, i: F.struct(i.alias("pos"), t.alias("tok"), ctx(i, 1).alias("h1"), ctx(i, 2).alias("h2")))
    return df.select(*PIECES, F.explode(rows).alias("t")).select(*PIECES, "t.pos", (F.col("t.pos") / length).cast("int").alias("chunk"), (F.col("t.pos") % length).alias("off"), "t.tok", "t.h1", "t.h2")


def text_lattice(df: DataFrame, text: str = "text", length: int = 1024) -> DataFrame:
    """Words, line breaks and marks of a text: line breaks are bars, sentence ends positions, other marks tempo."""
    toks = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(f"({TEXT_TOKEN})"), F.lit(1))
    word = r"tok RLIKE '^[\\p{L}\\p{N}]'"
    return _exploded(df.withColumn("_toks", toks), "_toks", length).withColumn("tclass", F.expr(text_class().format(word=word)))


def characters(df: DataFrame, text: str = "text", length: int = 2048, charset: tuple[str, ...] = CHARSET) -> DataFrame:
    """Every character of a body, carriage returns dropped; the charset is structure."""
    body = F.replace(F.coalesce(text, F.lit("")), F.lit("\r\n"), F.lit("\n"))
    toks = F.filter(F.split(body, ""), lambda c: c != "")
    return _exploded(df.withColumn("_toks", toks), "_toks", length).withColumn("tclass", F.when(F.col("tok").isin(*charset), F.lit("bar")).otherwise(F.lit("content")))


def body_of(text: str = "abc"):
    """struct<body, reason>: a notation file without its header; reason is no_header or no_body where it has no such part.

    Header lines count only before the first line of the body; directives inside the body stay.
    """
    lines = F.split(F.replace(F.coalesce(text, F.lit("")), F.lit("\r\n"), F.lit("\n")), "\n")
    is_head = lambda x: F.regexp_like(x, F.lit(HEADER))
    marks = F.transform(lines, lambda x, i: F.when(~is_head(x) & (F.length(x) > 0), i))
    first = F.array_min(marks)
    has_head = F.exists(F.slice(lines, 1, F.coalesce(first, F.size(lines))), is_head)
    body = F.array_join(F.slice(lines, first + 1, F.size(lines)), "\n")
    reason = F.when(first.isNull(), "no_body").when(~has_head, "no_header")
    return F.struct(F.when(reason.isNull(), body).alias("body"), reason.alias("reason"))


def _chunked(rows: DataFrame, order: list[str], length: int) -> DataFrame:
    """Token rows from (pieces' columns, order, tok, tclass): positions, chunks and contexts by one ordered window."""
    by = Window.partitionBy("piece_id").orderBy(*order)
    out = rows.withColumn("pos", F.row_number().over(by) - 1).withColumns({"_h1": F.lag("tok", 1).over(by), "_h2": F.lag("tok", 2).over(by)})
    return out.select(*PIECES, "pos", (F.col("pos") / length).cast("int").alias("chunk"), (F.col("pos") % length).alias("off"), "tok", F.when(F.col("pos") % length >= 1, F.col("_h1")).otherwise(START).alias("h1"), F.when(F.col("pos") % length >= 2, F.col("_h2")).otherwise(START).alias("h2"), "tclass")


def _lattice(rows: DataFrame, order: list[str], parts: list[tuple[str, str, str]], length: int) -> DataFrame:
    """Each row becomes its tokens (class, text as SQL, condition as SQL), in order."""
    made = F.filter(F.array(*(F.when(F.expr(cond), F.struct(F.lit(i).alias("seq"), F.expr(sql).alias("tok"), F.lit(c).alias("tclass"))) for i, (c, sql, cond) in enumerate(parts))), lambda x: x.isNotNull())
    return _chunked(rows.withColumn("t", F.explode(made)).select(*PIECES, *order, "t.seq", "t.tok", "t.tclass"), [*order, "seq"], length)


EVENT_PARTS = [
    ("bar", "'BAR'", "new_day"),
    ("pos", "concat('POS_', CAST(slot AS STRING))", "true"),
    ("tmp", "concat('TMP_', CAST({gap} AS STRING))".format(gap=gap_bucket("gap")), "true"),
    ("content", "concat('TYP_', event_type)", "event_type IS NOT NULL"),
    ("content", "concat('VAL_', CAST(least(15, CAST(floor(value / 10) AS BIGINT)) AS STRING))", "value IS NOT NULL"),
]


def event_lattice(events: DataFrame, length: int = 1024, seed: int = 104729) -> DataFrame:
    """User histories: a new day is a bar, two-hour slots positions, gaps tempo, type and value content."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', CAST(ts AS TIMESTAMP_NTZ))")
    rows = events.where("user_id IS NOT NULL").withColumns({"day": F.floor(us / 86_400_000_000), "slot": F.floor((us % 86_400_000_000) / 7_200_000_000), "us": us})
    rows = rows.withColumns({"gap": F.floor((F.col("us") - F.lag("us").over(by)) / 60_000_000), "new_day": F.coalesce(F.col("day") != F.lag("day").over(by), F.lit(True))})
    return _lattice(pieces(rows, "user_id", "user_id % 20", seed).select(*PIECES, "ts", "event_id", "new_day", "slot", F.coalesce("gap", F.lit(0)).alias("gap"), "event_type", "value"), ["ts", "event_id", "new_day", "slot", "gap", "event_type", "value"], EVENT_PARTS, length)


ORDER_PARTS = [
    ("bar", "'BAR'", "new_order"),
    ("tmp", "concat('TMP_', CAST(least(12, months) AS STRING))", "new_order"),
    ("pos", "concat('POS_', CAST(l_linenumber AS STRING))", "true"),
    ("content", "concat('QTY_', CAST(CAST(floor(l_quantity / 5) AS BIGINT) AS STRING))", "true"),
    ("content", "concat('PRC_', CAST(least(20, CAST(floor(l_extendedprice / 5000) AS BIGINT)) AS STRING))", "true"),
    ("content", "concat('FLG_', l_returnflag)", "true"),
]
ORDER_ORDER = ["o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_returnflag", "l_shipdate"]


def order_lattice(customer: DataFrame, orders: DataFrame, lineitem: DataFrame, length: int = 1024, seed: int = 104729) -> DataFrame:
    """Customer histories: a new order is a bar, months since the last one tempo, line numbers positions."""
    rows = lineitem.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.withColumn("month", F.year("o_orderdate") * 12 + F.month("o_orderdate"))
    by = Window.partitionBy("c_custkey").orderBy(*ORDER_ORDER)
    rows = rows.withColumns({"new_order": F.coalesce(F.col("l_orderkey") != F.lag("l_orderkey").over(by), F.lit(True)), "months": F.coalesce(F.col("month") - F.lag("month").over(by), F.lit(0))})
    keep = [*ORDER_ORDER, "new_order", "months"]
    return _lattice(pieces(rows, "c_custkey", "c_nationkey", seed).select(*PIECES, *keep), keep, ORDER_PARTS, length)


def conversation_lattice(conversations: DataFrame, length: int = 1024, seed: int = 104729) -> DataFrame:
    """Turns: a turn's start is a bar, its index a position, its role tempo, its words content."""
    words = F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit(r"([\p{L}\p{N}]+)"), F.lit(1))
    head = F.array(*(F.struct(F.lit(c).alias("tclass"), x.alias("tok")) for c, x in (("bar", F.lit("BAR")), ("tmp", F.concat(F.lit("ROLE_"), F.coalesce("role", F.lit("")))), ("pos", F.concat(F.lit("IDX_"), F.least(F.lit(8), F.coalesce("turn", F.lit(0))).cast("string"))))))
    made = F.concat(head, F.transform(words, lambda w: F.struct(F.lit("content").alias("tclass"), w.alias("tok"))))
    rows = pieces(conversations, "conv_id", "conv_id % 20", seed).select(*PIECES, "turn", F.posexplode(made).alias("seq", "t")).select(*PIECES, "turn", "seq", "t.tok", "t.tclass")
    return _chunked(rows, ["turn", "seq"], length)
