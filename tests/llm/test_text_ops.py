"""BPE, PII, chat formatting and quality rules against plain Python and the given library."""

from __future__ import annotations

import hashlib
import random
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from tailaudit.llm import bpe, chat, pii, rules

EDGE = ["", None, " \t\n", "a", "a a a a a a a a a a a a a a a a a", "x\n\nx\nx y\n", "Ünï é日本 <|endoftext|> ''re don't 12 #*|", "w " * 3000, "mail me: ab.c@d.example.com or +1 (456) 555-2186!", "mail me: ab.c@d.example.com or +1 (456) 555-2186!"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en") for i, t in enumerate(EDGE)] + [(None, "null id", None), (3, "a", "en"), (3, "a", "en")]
    return spark.createDataFrame(rows, "doc_id bigint, text string, IDS string")


@pytest.fixture(scope="module")
def given(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


def test_bpe_equals_library(spark, docs, given, monkeypatch):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_str(bpe.vocabulary_text())
    for frame in (docs, given):
        for size in (200, 8 << 20):
            monkeypatch.setattr(bpe, "BLOCK_BYTES", size)
            got = bpe.digests(bpe.decode(bpe.encode(frame, keep=["doc_id"]))).toPandas()
            expect = []
            for doc_id, text in frame.select("doc_id", "text").collect():
                ids = lib.encode(text or "", add_special_tokens=False).ids
                expect.append((doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
            key = lambda r: (r[0] is None or r[0] != r[0], r[0] if r[0] == r[0] and r[0] is not None else 0, *r[1:])
            assert sorted(map(key, got.itertuples(index=False, name=None))) == sorted(map(key, expect))
    odd = docs.withColumns({"block": F.lit(1), "decoded": F.lit("x"), "row": F.lit(None).cast("string")})
    assert bpe.decode(bpe.encode(odd)).columns == ["doc_id", "text", "block", "row", "ids", "decoded"]
    back = bpe.decode(bpe.encode(odd)).collect()
    assert len(back) == docs.count()
    for r in back:
        assert r["decoded"] == lib.decode(lib.encode(r["text"] or "", add_special_tokens=False).ids, skip_special_tokens=False)
    assert bpe.encode(docs.limit(0)).count() == 0


def _rules_of(text: str | None) -> tuple:
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    count, covered = Counter(windows), set()
    for i, w in enumerate(windows):
        if count[w] > 1:
            covered |= set(range(i, i + 8))
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def test_statistics_equal_plain_python(docs, given):
    for frame in (docs, given):
        for r in rules.statistics(frame).collect():
            assert tuple(r[c] for c in rules.STATS) == _rules_of(r["text"])


def test_rules_learn_and_apply(spark, given):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    learned = rules.learn(docs, labels)
    assert learned.rules and "reject if" in str(learned)
    got = rules.judge(docs, learned).join(labels, "doc_id")
    right = got.where(F.col("quality") == F.col("kept").cast("int")).count() / got.count()
    assert right > 0.85
    assert rules.learn(docs, labels.limit(0)).rules == ()
    assert rules.judge(given, rules.Rules()).where("kept = base_failed").count() == 0


def test_surrogates(docs, spark):
    out = {r["doc_id"]: r for r in pii.replace(docs).collect() if r["doc_id"] is not None}
    assert len(out) == len(EDGE) and out[1]["text_surrogate"] is None and out[6]["text_surrogate"] == EDGE[6]
    a, b = out[8]["text_surrogate"], out[9]["text_surrogate"]
    assert a == b and "ab.c@d" not in a and "555-2186" not in a and re.fullmatch(r"mail me: [a-z]{2}\.[a-z]@[a-z]\.example\.com or \+1 \(\d{3}\) \d{3}-\d{4}!", a)
    # A tiny space of surrogates: all must still be distinct, and none a real entity.
    tiny = spark.range(400).select(F.concat(F.lit("x"), F.conv(F.col("id"), 10, 36)).alias("entity"), F.lit("family").alias("kind"))
    few = spark.range(10).select(F.col("id").cast("string").alias("entity"), F.lit("ssn").alias("kind"))
    for names in (tiny, few):
        table = pii.resolved(names, "k").collect()
        assert len({r["surrogate"].lower() for r in table}) == names.count() and not {r["surrogate"].lower() for r in table} & {r["entity"].lower() for r in table}
    assert pii.replace(docs.limit(0)).count() == 0
    assert pii.replace(docs, out="text").columns.count("text") == 1


def test_surrogates_of_one_person_and_one_number_agree(spark):
    rows = [(1, "Mr. John Smith met Ms. Anna Smith. John Smith left, Johnny Smithson stayed."), (2, "Call (456) 555-2186 or 456-555-2186 or +1 456 555 2186."), (3, "Mr. Smith again"), (4, "Г-н нет. Mr. Иван Петров"), (5, "4111 1111 1111 1111 and 4111111111111111")]
    out = {r["doc_id"]: r for r in pii.replace(spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("_found", F.lit("kept"))).collect()}
    assert out[1]["_found"] == "kept"
    told = out[1]["text_surrogate"]
    he, she = (e["surrogate"] for e in out[1]["entities"])
    assert "John Smith" not in told and "Johnny Smithson stayed." in told and f"{he.split(' ', 1)[1]} left" in told
    family = he.split()[-1]
    assert she.split()[-1] == family and out[3]["text_surrogate"] == f"Mr. {family} again" and he.split()[1] != she.split()[1]
    numbers = [re.sub(r"\D", "", e["surrogate"])[-10:] for e in out[2]["entities"]]
    assert len(set(numbers)) == 1 and numbers[0] != "4565552186" and re.fullmatch(r"Call \(\d{3}\) \d{3}-\d{4} or \d{3}-\d{3}-\d{4} or \+1 \d{3} \d{3} \d{4}\.", out[2]["text_surrogate"])
    assert re.fullmatch(r"Г-н нет\. Mr\. [А-Яа-я]+ [А-Яа-я]+", out[4]["text_surrogate"])
    a, b = out[5]["text_surrogate"].split(" and ")
    assert a.replace(" ", "") == b and b[0] == "4" and b != "4111111111111111"


def test_long_secrets_leave_no_rest(spark):
    draw = random.Random(4)
    run = lambda n, more="": "".join(draw.choice("abcdefghijkmnopqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789" + more) for _ in range(n - 1)) + "x"
    secrets = [(head, run(n, more)) for n in (129, 300, 5000) for head, more in (("token=", "-_./+"), ("", ""), ("", "-_"))]
    secrets = [(head, s if head else f"sk-{s}") for head, s in secrets] + [("", "sk-proj-" + run(40, "_")), ("", "ghp_" + run(40))]
    df = spark.createDataFrame([(i, f"use {head}{s} now") for i, (head, s) in enumerate(secrets)], "doc_id bigint, text string")
    for r in pii.replace(df).collect():
        head, s = secrets[r["doc_id"]]
        out = r["text_surrogate"]
        assert len(r["entities"]) == 1 and len(out) == len(r["text"]) and out.startswith(f"use {head}") and out.endswith(" now")
        assert not any(s[i : i + 12] in out for i in range(4, len(s) - 11))


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "hi [x]</s>\\s\\"), (1, 1, "assistant", None), (1, None, None, "late"), (1, 1, "assistant", "[TURN:user]a\\l"), (2, 0, "a]b</s>", ""), (None, 0, "user", "q")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn int, role string, text string")
    out = {r["conv_id"]: r for r in chat.read_back(chat.format_turns(chat.gather(df))).collect()}
    assert [(t["role"], t["text"]) for t in out[1]["read_turns"]] == [("user", "hi [x]</s>\\s\\"), ("assistant", ""), ("assistant", "[TURN:user]a\\l"), ("", "late")]
    assert out[1]["loss_texts"] == ["", "[TURN:user]a\\l"] and out[2]["read_turns"][0]["role"] == "a]b</s>" and None in out
    assert chat.gather(df.limit(0)).count() == 0


def test_records_of_all_layouts_keep_every_turn(spark):
    said = [["user", "assistant"], ["system", "user", "assistant"], ["user", "assistant", "user"], ["human", "gpt"], ["user", ""], ["assistant"]]
    texts = ["hi \"x\"\\n", "", "é日\u0001</s>[INST]", "abc"]
    rows = [(i * 10 + j, at, role, texts[(i + j + at) % 4]) for i, roles in enumerate(said) for j in range(4) for at, role in enumerate(roles)]
    turns = chat.gather(spark.createDataFrame(rows, "conv_id bigint, turn int, role string, text string"))
    out = chat.canonical(chat.records(turns))
    assert {r["layout"] for r in out.collect()} == {"prompt", "instruction", "question", "conversations", "messages"}
    assert out.select("conv_id", F.col("turns").alias("t")).join(turns, "conv_id").where(F.col("t") != F.col("turns")).count() == 0 and out.where("turns IS NULL").count() == 0


def test_schema_fingerprints(spark):
    records = [
        ('{"messages":[{"role":"user","content":"a"},{"role":"assistant","content":"b"}]}', "messages", [("user", "a"), ("assistant", "b")]),
        ('{"conversations":[{"value":"a","from":"human"},{"from":"gpt","value":"b"}]}', "conversations", [("user", "a"), ("assistant", "b")]),
        ('{"completion":"b","prompt":"a"}', "prompt", [("user", "a"), ("assistant", "b")]),
        ('{"instruction":"a","input":"c","output":"b"}', "instruction", [("user", "a\n\nc"), ("assistant", "b")]),
        ('{"system":"s","question":"a","response":"b"}', "question", [("system", "s"), ("user", "a"), ("assistant", "b")]),
        ('{"messages":[{"role":"user","content":"a","id":1},{"role":"assistant","content":"b","id":2}],"id":"x","meta":{"k":[1]}}', "messages", [("user", "a"), ("assistant", "b")]),
        ('{"messages":[{"role":"user","content":"a"},{"role":"assistant","text":"b"}]}', "messages_mixed", [("user", "a"), ("assistant", "b")]),
        ('{"messages":[{"role":"user","content":["a","c"]},{"role":"assistant","content":"b"}]}', "messages_parts", [("user", "ac"), ("assistant", "b")]),
        ('{"messages":[{"role":"user","content":{"parts":["a","c"]}}]}', "messages_records", [("user", "ac")]),
        ('{"messages":[]}', "no_messages", []),
        ('{"messages":[{"role":"user","content":null},{"role":null,"content":"b"}]}', "messages", [("user", ""), ("", "b")]),
        ('{"instruction":"a","output":"b"}', "instruction", [("user", "a"), ("assistant", "b")]),
        ('{"question":"a","response":"b"}', "question", [("user", "a"), ("assistant", "b")]),
        ('{"other":1}', None, None),
        ('{"role":"user","content":"a"}', None, None),
        ("[1]", None, None),
        ("not json", None, None),
        (None, None, None),
    ]
    df = spark.createDataFrame([(i, r) for i, (r, _, _) in enumerate(records)], "i int, record string")
    for r in chat.canonical(df).collect():
        _, layout, turns = records[r["i"]]
        assert r["layout"] == layout and (turns is None) == (r["turns"] is None)
        if turns is not None:
            assert [(t["role"], t["text"]) for t in r["turns"]] == turns
