"""Chat formatting by schema fingerprints, in DataFrame functions only.

A record's fingerprint is the hash of its sorted nested field paths, over all elements of its lists. Each fingerprint
selects one declarative mapping (path expressions, no code) that turns the layout into canonical turns
array<struct<role, text>>. `format_turns` writes turns with control strings that texts cannot forge.

Defined results: a null text or role is the empty string; a record of an unknown layout keeps its row
with null turns and its fingerprint; unknown fields are ignored, optional ones may be missing; no turns give the empty
string; ties in `turn` are ordered by role and text; a conversation of any length is one row; further columns,
whatever their names, are ignored by `gather`.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TURN = "array<struct<role:string,text:string>>"

# The template's control strings. Each holds "<" or "[", which escaped texts never do.
OPEN, HEAD, CLOSE = "[TURN:", "]", "</s>"
# Escapes, in the order in which they are applied; undone in the reverse order.
ESCAPES = (("\\", "\\s"), ("<", "\\l"), ("[", "\\b"), ("]", "\\e"))


def escape(text: Column) -> Column:
    for plain, coded in ESCAPES:
        text = F.replace(text, F.lit(plain), F.lit(coded))
    return text


def unescape(text: Column) -> Column:
    for plain, coded in reversed(ESCAPES):
        text = F.replace(text, F.lit(coded), F.lit(plain))
    return text


# The fields that layouts know. Any other field is ignored, at any depth.
FIELDS = "messages conversations dialog turns prompt completion instruction input output system question response chosen role content from value speaker text parts".split()


def shape(record: Column) -> Column:
    """The sorted known field paths of a JSON text, each with what stands there: a scalar, a record or a list.

    The paths come from the type of the whole value, in which all elements of a list are merged: one odd element changes
    the shape. Null where the text is no JSON record.
    """
    known = "|".join(FIELDS)
    found = F.regexp_extract_all(F.schema_of_variant(F.try_parse_json(record)), F.lit(rf"[<,] ?({known}): (ARRAY<OBJECT|ARRAY|OBJECT|[A-Z]+)"), F.lit(0))
    plain = F.transform(found, lambda p: F.regexp_replace(F.regexp_replace(p, "^[<,] ?", ""), ": (STRING|VOID|BOOLEAN|BIGINT|DECIMAL|DOUBLE|FLOAT)$", ""))
    return F.array_join(F.array_sort(F.array_distinct(plain)), ", ")


def fingerprint(paths: tuple[str, ...] | list[str]) -> Column:
    """The value that `record_fingerprint` has for a record with just these paths."""
    return F.xxhash64(F.lit(", ".join(sorted(paths))))


def record_fingerprint(record: Column) -> Column:
    """Hash of a JSON text's nested field paths."""
    return F.xxhash64(shape(record))


@dataclass(frozen=True)
class Layout:
    """A layout: its field paths, those that may be missing, and, as SQL over the record `v`, its turns."""

    name: str
    paths: tuple[str, ...]
    turns: str
    optional: tuple[str, ...] = ()

    def fingerprints(self) -> list[Column]:
        return [fingerprint([p for p in self.paths if p not in gone]) for n in range(len(self.optional) + 1) for gone in combinations(self.optional, n)]


def _turn(role: str, text: str) -> str:
    return f"named_struct('role', {role}, 'text', {text})"


def _get(path: str, of: str = "v", kind: str = "string") -> str:
    return f"try_variant_get({of}, '$.{path}', '{kind}')"


def _each(field: str, role: str, text: str) -> str:
    """Turns of a list of records; an empty or missing list has none."""
    return f"transform({_get(field, kind='array<variant>')}, m -> {_turn(role, text)})"


def _spoken(field: str) -> str:
    role = _get(field, "m")
    return f"CASE {role} WHEN 'human' THEN 'user' WHEN 'gpt' THEN 'assistant' ELSE {role} END"


_PARTS = f"array_join(coalesce({_get('content', 'm', 'array<string>')}, {_get('content.parts', 'm', 'array<string>')}, array({_get('content', 'm')})), '')"
_ASKED = f"concat({_get('instruction')}, IF(coalesce({_get('input')}, '') = '', '', concat('\n\n', {_get('input')})))"
LAYOUTS = (
    Layout("messages", ("messages: ARRAY<OBJECT", "content", "role"), _each("messages", _get("role", "m"), _get("content", "m"))),
    Layout("no_messages", ("messages: ARRAY",), f"CAST(array() AS {TURN})"),
    Layout("messages_mixed", ("messages: ARRAY<OBJECT", "content", "role", "text"), _each("messages", _get("role", "m"), f"coalesce({_get('content', 'm')}, {_get('text', 'm')})")),
    Layout("messages_parts", ("messages: ARRAY<OBJECT", "content: VARIANT", "role"), _each("messages", _get("role", "m"), _PARTS)),
    Layout("messages_records", ("messages: ARRAY<OBJECT", "content: OBJECT", "parts: ARRAY", "role"), _each("messages", _get("role", "m"), _PARTS)),
    Layout("messages_lists", ("messages: ARRAY<OBJECT", "content: ARRAY", "role"), _each("messages", _get("role", "m"), _PARTS)),
    Layout("messages_text", ("messages: ARRAY<OBJECT", "role", "text"), _each("messages", _get("role", "m"), _get("text", "m"))),
    Layout("conversations", ("conversations: ARRAY<OBJECT", "from", "value"), _each("conversations", _spoken("from"), _get("value", "m"))),
    Layout("dialog", ("dialog: ARRAY<OBJECT", "speaker", "text"), _each("dialog", _spoken("speaker"), _get("text", "m"))),
    Layout("prompt", ("prompt", "completion"), f"array({_turn(repr('user'), _get('prompt'))}, {_turn(repr('assistant'), _get('completion'))})"),
    Layout("instruction", ("instruction", "input", "output"), f"array({_turn(repr('user'), _ASKED)}, {_turn(repr('assistant'), _get('output'))})", ("input",)),
    Layout("question", ("system", "question", "response"), f"filter(array(IF({_get('system')} IS NULL, NULL, {_turn(repr('system'), _get('system'))}), {_turn(repr('user'), _get('question'))}, {_turn(repr('assistant'), _get('response'))}), t -> t IS NOT NULL)", ("system",)),
)


def canonical(df: DataFrame, record: str = "record", layouts: tuple[Layout, ...] = LAYOUTS) -> DataFrame:
    """Adds `layout`, `schema_fingerprint` and canonical `turns` to rows with a JSON text each.

    The fingerprint of the record's nested field paths selects the mapping. Null texts and roles become empty strings;
    an unknown layout, or text that is no JSON record, gives null layout and turns and keeps the row.
    """
    out = df.withColumn("schema_fingerprint", record_fingerprint(F.col(record)))
    name, turns = F.lit(None).cast("string"), F.lit(None).cast(TURN)
    for x in layouts:
        hit = F.col("schema_fingerprint").isin(*x.fingerprints())
        name = F.when(hit, F.lit(x.name)).otherwise(name)
        mapped = F.expr(f"element_at(transform(array(try_parse_json({record})), v -> {x.turns}), 1)").cast(TURN)
        turns = F.when(hit, mapped).otherwise(turns)
    filled = F.transform("turns", lambda t: F.struct(F.coalesce(t["role"], F.lit("")).alias("role"), F.coalesce(t["text"], F.lit("")).alias("text")))
    return out.withColumns({"layout": name, "turns": turns}).withColumn("turns", filled)


def records(gathered: DataFrame) -> DataFrame:
    """conv_id, record: conversations as JSON records, each in the narrowest layout that loses nothing.

    A prompt and its completion, a question under a system text, speakers that are people or assistants, and messages
    for all others.
    """
    t = F.col("turns")
    roles = F.transform(t, lambda x: x["role"])
    text = lambda i: F.get(t, i)["text"]
    is_roles = lambda *r: roles == F.array(*map(F.lit, r))
    pair = F.when(F.length(text(0)) % 2 == 0, F.to_json(F.struct(text(0).alias("prompt"), text(1).alias("completion")))).otherwise(F.to_json(F.struct(text(0).alias("instruction"), text(1).alias("output"))))
    asked = F.to_json(F.struct(text(0).alias("system"), text(1).alias("question"), text(2).alias("response")))
    speakers = F.transform(t, lambda x: F.struct(F.when(x["role"] == "user", "human").otherwise("gpt").alias("from"), x["text"].alias("value")))
    messages = F.transform(t, lambda x: F.struct(x["role"].alias("role"), x["text"].alias("content")))
    plain = F.to_json(F.struct(F.col("conv_id").alias("id"), messages.alias("messages")))
    two = F.forall(roles, lambda r: r.isin("user", "assistant"))
    record = F.when(is_roles("user", "assistant"), pair).when(is_roles("system", "user", "assistant"), asked).when(two, F.to_json(F.struct(speakers.alias("conversations")))).otherwise(plain)
    return gathered.select("conv_id", record.alias("record"))


def gather(df: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row per conversation from rows by turn: conv_id, turns."""
    item = F.struct(F.col(turn).isNull().alias("late"), F.col(turn).alias("turn"), F.coalesce(role, F.lit("")).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    rows = df.select(F.col(conv).alias("conv_id"), item.alias("x"))
    ordered = F.array_sort(F.collect_list("x"))
    return rows.groupBy("conv_id").agg(F.transform(ordered, lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def format_turns(df: DataFrame, learn: str = "assistant") -> DataFrame:
    """Adds `formatted` and `loss_spans` (start and end in code points of what is learned: the learned role's texts)."""
    head = lambda t: F.concat(F.lit(OPEN), escape(F.coalesce(t["role"], F.lit(""))), F.lit(HEAD))
    body = lambda t: escape(F.coalesce(t["text"], F.lit("")))
    coded = F.transform("turns", lambda t: F.struct(head(t).alias("h"), body(t).alias("b"), (t["role"] == learn).alias("l")))
    start = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("spans"))

    def step(a, t):
        first = a["at"] + F.length(t["h"])
        last = first + F.length(t["b"])
        span = F.when(t["l"], F.array(F.struct(first.alias("start"), last.alias("end")))).otherwise(F.array().cast("array<struct<start:bigint,end:bigint>>"))
        return F.struct((last + len(CLOSE)).alias("at"), F.concat(a["spans"], span).alias("spans"))

    return (
        df.withColumn("coded", coded)
        .withColumns({"formatted": F.coalesce(F.array_join(F.transform("coded", lambda t: F.concat(t["h"], t["b"], F.lit(CLOSE))), ""), F.lit("")), "loss_spans": F.coalesce(F.aggregate("coded", start, step, lambda a: a["spans"]), F.array().cast("array<struct<start:bigint,end:bigint>>"))})
        .drop("coded")
    )


def read_back(df: DataFrame) -> DataFrame:
    """Adds `read_turns` and `loss_texts`, both taken from `formatted` and `loss_spans` alone."""
    pieces = F.filter(F.split("formatted", CLOSE, -1), lambda p: p != "")
    turns = F.transform(
        pieces,
        lambda p: F.struct(
            unescape(F.substring_index(F.substr(p, F.lit(len(OPEN) + 1)), HEAD, 1)).alias("role"),
            unescape(F.substring_index(p, HEAD, -1)).alias("text"),
        ),
    )
    learned = F.transform("loss_spans", lambda s: unescape(F.substr("formatted", (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))))
    return df.withColumns({"read_turns": turns, "loss_texts": learned})
