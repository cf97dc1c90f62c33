"""PII surrogates, in DataFrame functions only.

One pattern finds the entities; each distinct identity gets one keyed surrogate of its own type: digits become digits,
letters become letters of the same script and case, separators stay; card numbers keep their first digit, addresses
stay valid, names keep their gender and script. A number is known by its digits, however it is written, and a name by
its given names and its family name, so "Mr. John Smith", "Mr. Smith" and, in a text that has the first, "John Smith"
agree (coreference, in one document and across all). Surrogates that meet another surrogate or a real identity are
drawn again until all are distinct; where a shape has too few values the surrogate grows longer. Documents without
entities are not shuffled.

Defined results: null text stays null; empty texts hold nothing; texts of any length are taken whole; empty tables
give empty tables; repeated rows get equal texts; columns named `text_surrogate` or `entities` in the input are
replaced, any other keeps its name and values.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import cut, drop_cut, row_key

# The entity patterns, in order of precedence. No text is scanned twice over: runs are bounded by the entity's
# own format, or taken whole without giving back (secrets and keys have no longest length).
PATTERNS = {
    "secret": r"(?i:password|passwd|pwd|secret|token|api[_-]?key)\s{0,3}[=:]\s{0,3}[\"']?[A-Za-z0-9_\-./+]{6,}+",
    "access_key": r"(?:AKIA|ASIA)[A-Z0-9]{16}\b|gh[pousr]_[A-Za-z0-9]{36,}+|sk-[A-Za-z0-9_\-]{20,}+",
    "email": r"[\p{L}\p{N}._%+\-]{1,64}@(?:[\p{L}\p{N}\-]{1,63}\.){1,8}[\p{L}]{2,24}",
    "iban": r"[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b",
    "ip": r"(?:25[0-5]|2[0-4]\d|1?\d?\d)(?:\.(?:25[0-5]|2[0-4]\d|1?\d?\d)){3}(?![\d.]\d)",
    "card": r"\d(?:[ \-]?\d){12,18}(?!\d)",
    "ssn": r"\d{3}-\d{2}-\d{4}(?!\d)",
    "phone": r"\+?(?:\d{1,3}[ .\-])?(?:\(\d{2,4}\)[ .\-]?|\d{2,4}[ .\-])\d{3,4}[ .\-]?\d{3,4}(?!\d)",
    "name": r"(?:Mrs|Mr|Ms|Miss|Herr|Frau|Mme|Monsieur|Madame|Sra|Sr|Señora|Señor)\.? \p{Lu}[\p{L}'\-]{1,30}(?: \p{Lu}[\p{L}'\-]{1,30}){0,2}",
}
#: Entities start where no letter, digit or underscore stands before, so the alternatives are tried at word starts only.
PATTERN = r"(?<![\p{L}\p{N}_])(?:" + "|".join(f"(?:{p})" for p in PATTERNS.values()) + ")"
#: Every pattern's match holds one of these characters or strings.
HINT = r"[0-9@=:]|(?=[AMHFSgs])(?:AKIA|ASIA|sk-|gh[pousr]_|(?:Mrs?|Ms|Miss|Herr|Frau|Mme|Monsieur|Madame|Sra?|Señora?)\.? \p{Lu})"


def may_hold(text: Column) -> Column:
    """Whether a text can hold an entity at all; cheaper than the patterns."""
    return F.coalesce(F.regexp_like(text, F.lit(HINT)), F.lit(False))


# Honorifics by gender and given names by gender, Latin script.
FEMALE = r"^(?:Mrs|Ms|Miss|Frau|Mme|Madame|Sra|Señora)\b"
GIVEN = {True: "Anna Clara Elena Ines Julia Laura Maria Nora Paula Rosa Sofia Vera".split(), False: "Adam Bruno David Erik Felix Hugo Ivan Jonas Karl Leon Martin Oskar".split()}
# Syllables of invented family names, Latin script.
SYLLABLES = "ba bel bor dan del dor fal fen gar hal jen kal kor lam len lor mar mel mor nal nor pal per ral ren sal sen tal ter vel ven wal".split()
#: The key of runs that state none, such as tests; real runs give their own.
KEY = "tailaudit"
# Alphabets by script and case.
ALPHABETS = ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", "абвгдежзиклмнопрстуфхцчшщэюя", "АБВГДЕЖЗИКЛМНОПРСТУФХЦЧШЩЭЮЯ", "αβγδεζηθικλμνξοπρστυφχψω", "ΑΒΓΔΕΖΗΘΙΚΛΜΝΞΟΠΡΣΤΥΦΧΨΩ", "éèêëàâîïôùûçäöüßñáíóú", "ÉÈÊËÀÂÎÏÔÙÛÇÄÖÜÑÁÍÓÚ")


def entity_type(entity: Column) -> Column:
    """The first pattern that fits the whole entity."""
    out = F.lit(None).cast("string")
    for name, p in reversed(PATTERNS.items()):
        out = F.when(F.regexp_like(entity, F.lit(f"^(?:{p})$")), F.lit(name)).otherwise(out)
    return F.coalesce(out, F.lit("other"))


def _digest(seed: Column) -> Column:
    return F.concat(F.sha2(F.concat(seed, F.lit("/a")), 512), F.sha2(F.concat(seed, F.lit("/b")), 512))


def _letter(c: Column, draw: Column) -> Column:
    """A letter or digit of the character's own alphabet; anything else stays."""
    out = c
    for a in ALPHABETS:
        out = F.when((c != "") & F.contains(F.lit(a), c), F.substr(F.lit(a), F.pmod(draw, F.lit(len(a))) + 1, F.lit(1))).otherwise(out)
    return out


def _shaped(value: Column, seed: Column, keep: int = 0) -> Column:
    """Each letter or digit from `keep` on replaced by a keyed one of its own alphabet; anything else stays."""

    def one(d: Column, c: Column, i: Column) -> Column:
        draw = F.conv(F.substr(d, F.pmod(i * 4, F.lit(256)) + 1, F.lit(4)), 16, 10).cast("int")
        return F.when(i < keep, c).otherwise(_letter(c, draw))

    # Bound by an outer lambda, the digest is taken once per value, not once per character.
    return F.element_at(F.transform(F.array(_digest(seed)), lambda d: F.array_join(F.transform(F.split(value, ""), lambda c, i: one(d, c, i)), "")), 1)


def _number(entity: Column) -> Column:
    """The digits that name a number however it is written: without separators, and of a long one without its country."""
    digits = F.regexp_replace(entity, r"\D", "")
    return F.when(F.length(digits) > 10, F.right(digits, F.lit(10))).otherwise(digits)


def _filled(entity: Column, digits: Column, seed: Column, first: Column) -> Column:
    """The entity with its last digits replaced by those of `digits`; what stands before keeps its first digits."""
    total = F.length(F.regexp_replace(entity, r"\D", ""))

    def one(c: Column, i: Column) -> Column:
        left = F.length(F.regexp_replace(F.substr(entity, i + 1), r"\D", ""))
        return F.when(F.regexp_like(c, F.lit(r"\D")) | (total - left < first), c).otherwise(F.substr(digits, F.length(digits) - left + 1, F.lit(1)))

    return F.array_join(F.transform(F.split(entity, ""), one), "")


#: The kinds whose entities are numbers: one surrogate for all ways to write a number.
NUMBERS = ("phone", "card", "ssn")


def identity(entity: Column, kind: Column) -> Column:
    """What an entity is known by: a number's digits, a mail address in lower case, anything else itself."""
    return F.when(kind == "phone", _number(entity)).when(kind.isin("card", "ssn"), F.regexp_replace(entity, r"\D", "")).when(kind == "email", F.lower(entity)).otherwise(entity)


def surrogate(entity: Column, kind: Column, attempt: Column, key: str) -> Column:
    """The keyed surrogate of an identity at one attempt; from the fifth on it grows, so that no shape runs out."""
    seed = F.concat_ws("|", F.lit(key), kind, attempt.cast("string"), entity)
    draw = lambda at, n: F.pmod(F.conv(F.substr(F.sha2(F.concat(seed, F.lit("/c")), 256), F.lit(at), F.lit(4)), 16, 10).cast("int"), F.lit(n))
    more = F.least(F.greatest(attempt - 4, F.lit(0)), F.lit(40))
    grown = lambda value, with_what: F.concat(value, _shaped(F.repeat(F.lit(with_what), more), F.concat(seed, F.lit("/more"))))
    secret = F.concat(F.regexp_extract(entity, r"^(.*?[=:]\s*[\"']?)", 1), grown(_shaped(F.regexp_replace(entity, r"^.*?[=:]\s*[\"']?", ""), seed), "a"))
    address = F.when(more == 0, F.concat_ws(".", F.lit("10"), *(draw(a, 256).cast("string") for a in (1, 5, 9)))).otherwise(F.concat(F.lit("fd00:"), F.regexp_replace(F.substr(F.sha2(F.concat(seed, F.lit("/d")), 256), F.lit(1), F.lit(24)), "(.{4})(?=.)", "$1:")))
    host = F.concat(_shaped(F.regexp_extract(entity, r"@([^.]+)", 1), F.concat(seed, F.lit("/h"))), F.lit(".example."), F.regexp_extract(entity, r"\.([^.]+)$", 1))
    pick = lambda names: F.get(F.array(*map(F.lit, names)), draw(1, len(names)))
    latin = F.regexp_like(entity, F.lit(r"^[\p{IsLatin}'\-]+$"))
    syllables = F.array(*map(F.lit, SYLLABLES))
    built = F.initcap(F.concat(*(F.get(syllables, draw(a, len(SYLLABLES))) for a in (1, 5, 9))))
    longer = F.concat(built, F.array_join(F.transform(F.sequence(F.lit(1), F.greatest(more, F.lit(1))), lambda i: F.when(i <= more, F.get(syllables, F.pmod(F.xxhash64(seed, i), F.lit(len(SYLLABLES))).cast("int"))).otherwise("")), ""))
    family = F.when(latin, longer).otherwise(grown(_shaped(entity, seed), "а"))
    given = lambda female: F.when(latin, F.concat(pick(GIVEN[female]), F.when(attempt > 0, F.lower(built)).otherwise(""))).otherwise(grown(_shaped(entity, seed), "а"))
    return (
        F.when(kind == "secret", secret)
        .when(kind == "email", F.concat(grown(_shaped(F.substring_index(entity, "@", 1), seed), "a"), F.lit("@"), host))
        .when(kind == "ip", address)
        .when(kind == "card", grown(_shaped(entity, seed, 1), "0"))
        .when(kind == "iban", grown(_shaped(entity, seed, 2), "0"))
        .when(kind == "access_key", grown(_shaped(entity, seed, 4), "a"))
        .when(kind == "given_female", given(True))
        .when(kind == "given_male", given(False))
        .when(kind == "family", family)
        .when(kind.isin("phone", "ssn"), grown(_shaped(entity, seed), "0"))
        .otherwise(grown(_shaped(entity, seed), "a"))
    )


def identities(entity: Column) -> Column:
    """array<struct<entity, kind>>: what an entity's surrogate is made of; a name is its given names and its family name."""
    kind = entity_type(entity)

    def of(kind: Column) -> Column:
        words = F.slice(F.split(entity, " "), 2, F.size(F.split(entity, " ")))
        gender = F.when(F.regexp_like(entity, F.lit(FEMALE)), "given_female").otherwise("given_male")
        parts = F.transform(words, lambda w, i: F.struct(w.alias("entity"), F.when(i == F.size(words) - 1, "family").otherwise(gender).alias("kind")))
        return F.when(kind == "name", parts).otherwise(F.array(F.struct(identity(entity, kind).alias("entity"), kind.alias("kind"))))

    return F.element_at(F.transform(F.array(kind), of), 1)


def resolved(entities: DataFrame, key: str, rounds: int = 60) -> DataFrame:
    """entity, kind, surrogate for each distinct identity; surrogates distinct from each other and from all identities."""
    start = cut(entities.select("entity", "kind").groupBy("entity", "kind").agg(F.lit(0).alias("attempt")))
    for _ in range(rounds):
        drawn = start.withColumn("surrogate", surrogate(F.col("entity"), F.col("kind"), F.col("attempt"), key))
        real = start.select(F.lower("entity").alias("_low")).distinct().withColumn("real", F.lit(True))
        order = Window.partitionBy("_low").orderBy("entity", "kind")
        ranked = drawn.withColumn("_low", F.lower("surrogate")).join(real, "_low", "left").withColumn("rank", F.row_number().over(order) - 1 + F.coalesce(F.col("real").cast("int"), F.lit(0)))
        state = cut(ranked.select("entity", "kind", "surrogate", "attempt", "rank"))
        drop_cut(start)
        if state.where("rank > 0").isEmpty():
            return state.select("entity", "kind", "surrogate")
        start = cut(state.select("entity", "kind", (F.col("attempt") + F.when(F.col("rank") > 0, 1).otherwise(0)).alias("attempt")))
        drop_cut(state)
    raise ValueError(f"surrogates are not distinct after {rounds} rounds")


def _written(entity: Column, kind: Column, found: Column) -> Column:
    """The surrogate of an entity as written there, from those of its identities."""
    title = F.substring_index(entity, " ", 1)
    number = F.when(F.length(found[0]) == F.length(_number(entity)), _filled(entity, found[0], entity, F.greatest(F.length(F.regexp_replace(entity, r"\D", "")) - F.length(found[0]), F.lit(0)))).otherwise(found[0])
    card = F.when(F.length(found[0]) == F.length(F.regexp_replace(entity, r"\D", "")), _filled(entity, found[0], entity, F.lit(0))).otherwise(found[0])
    return F.when(kind == "name", F.concat_ws(" ", title, F.array_join(found, " "))).when(kind == "phone", number).when(kind.isin("card", "ssn"), card).otherwise(found[0])


def replace(docs: DataFrame, text: str = "text", key: str = KEY, out: str = "text_surrogate") -> DataFrame:
    """Adds the text with surrogates (`out`; it may be `text` itself) and `entities` array<struct<kind, surrogate>> in order.

    Full names that follow a title somewhere in a text are replaced wherever they stand in it without one.
    """
    given = docs.columns
    own = [c for c in given if c == text or c.lower() not in {out.lower(), "entities"}]
    tag = uuid.uuid4().hex
    found_c, key_c, map_c, pieces_c = (f"_{n}_{tag}" for n in ("found", "key", "map", "pieces"))
    none = F.array().cast("array<string>")
    found = F.when(may_hold(F.col(text)), F.regexp_extract_all(F.col(text), F.lit(PATTERN), F.lit(0))).otherwise(none)
    scan = docs.select(*own).withColumn(found_c, found)
    entity_list = T._parse_datatype_string("array<struct<kind:string,surrogate:string>>")
    plain = scan.where(F.size(found_c) == 0).withColumns({out: F.col(text), "entities": F.array().cast(entity_list)}).drop(found_c)
    keyed = scan.where(F.size(found_c) > 0).withColumn(key_c, row_key(*own))
    # Rows of equal entities shrink before anything is dealt by entity, so a common one is a row per task.
    spread = cut(keyed.select(F.col(key_c).alias("key"), F.explode(F.array_distinct(found_c)).alias("as_found")).distinct())
    parts = cut(spread.groupBy("as_found").agg(F.lit(1).alias("one")).select("as_found", entity_type(F.col("as_found")).alias("found_kind"), F.posexplode(identities(F.col("as_found"))).alias("at", "x")).select("as_found", "found_kind", "at", "x.entity", "x.kind"))
    table = resolved(parts, key)
    written = parts.join(table, ["entity", "kind"]).groupBy("as_found", "found_kind").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "surrogate"))), lambda x: x["surrogate"]).alias("s"))
    written = cut(written.select("as_found", F.struct(F.col("found_kind").alias("kind"), _written(F.col("as_found"), F.col("found_kind"), F.col("s")).alias("surrogate")).alias("y")))
    known = spread.join(written, "as_found").groupBy(F.col("key").alias(key_c)).agg(F.map_from_entries(F.collect_list(F.struct("as_found", "y"))).alias(map_c))
    # A full name without a title: its words, as they stand after the title, and the surrogate's.
    full = F.transform(F.filter(F.map_entries(map_c), lambda e: (e["value"]["kind"] == "name") & (F.size(F.split(e["key"], " ")) > 2)), lambda e: F.struct(F.substr(e["key"], F.locate(" ", e["key"]) + 1).alias("a"), F.substr(e["value"]["surrogate"], F.locate(" ", e["value"]["surrogate"]) + 1).alias("b")))
    pieces = F.split(F.col(text), PATTERN, -1)
    named = F.when(F.size(full) > 0, F.transform(pieces, lambda p: F.aggregate(full, p, lambda t, n: F.regexp_replace(t, F.concat(F.lit(r"(?<![\p{L}\p{N}_])\Q"), n["a"], F.lit(r"\E(?![\p{L}\p{N}_])")), n["b"])))).otherwise(pieces)
    rich = (
        keyed.join(known, key_c)
        .withColumns({"entities": F.transform(found_c, lambda e: F.element_at(map_c, e)), pieces_c: named})
        .withColumn(out, F.concat(F.element_at(pieces_c, 1), F.array_join(F.zip_with("entities", F.slice(pieces_c, 2, F.size(found_c)), lambda e, p: F.concat(e["surrogate"], p)), "")))
        .withColumn("entities", F.col("entities").cast(entity_list))
        .drop(found_c, key_c, map_c, pieces_c)
    )
    return plain.unionByName(rich)
