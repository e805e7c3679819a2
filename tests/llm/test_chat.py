import hashlib
import random

import pytest

from prefsearch.llm.chat import INSTRUCTION, Formatter, Reader, Template, format_turns, op7_chat_formatting, read_back


def expected(rows):
    out = {}
    for r in sorted(rows, key=lambda r: tuple((x is not None, x) for x in r[1:])):
        out.setdefault(r[0], []).append((r[2] or "", r[3] or ""))
    return {
        conv: (len(t), hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in t).encode()).hexdigest(), sum(len(b) for a, b in t if a == "assistant"), hashlib.sha256("".join(b for a, b in t if a == "assistant").encode()).hexdigest())
        for conv, t in out.items()
    }


def test_round_trip_of_hostile_texts():
    f, rnd = Formatter(), random.Random(4)
    bits = [*INSTRUCTION.controls, "\\", "[", "<", "]", ">", "/", "INST", "s>", "\n", "é", " "]
    for _ in range(3000):
        turns = [(rnd.choice(["system", "user", "assistant", "tool", "[:]", ""]), "".join(rnd.choices(bits, k=rnd.randrange(8)))) for _ in range(3)]
        text, loss, state = "", [], INSTRUCTION.start
        for role, said in turns:
            state, _, parts = f.turn(state, role, said)
            for s, flag in parts:
                if flag:
                    loss.append((len(text), len(text) + len(s)))
                text += s
        wanted = "".join(s for r, s in turns if r == "assistant")
        assert Reader(f).feed(text, loss, last=True) == (turns, wanted)
        reader, found, at = Reader(f), [], 0
        while at < len(text):  # pieces that end anywhere
            n = rnd.randrange(1, 9)
            found += reader.feed(text[at : at + n], last=at + n >= len(text))[0]
            at += n
        assert found == turns


def test_machine():
    f = Formatter()
    state, seen = INSTRUCTION.start, []
    for role in ("system", "user", "user", "assistant", "assistant", "user"):
        state, ok, _ = f.turn(state, role, "x")
        seen.append(ok)
    assert seen == [True, True, False, True, False, True]
    with pytest.raises(ValueError):
        Template(around={"user": ("<a<b>", "</a>", False)}, other=("[T]", "[:]", "[/T]"), follows={})


def test_broken_text_is_not_valid():
    f = Formatter()
    for text, ok in (("[INST]a[/INST]<s>b</s>", True), ("[INST]a[/INST]<s>b", False), ("[INST]a[/INST]<s>b</s>x", False), ("<s>b</s>", False), ("[INST]a[/INST]", False)):
        reader = Reader(f)
        reader.feed(text, last=True)
        assert reader.valid == ok, text


def test_whole_table(spark):
    rows = [tuple(r) for r in spark.read.parquet("/root/testdata/sf0.01/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    rows += [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]
    got = op7_chat_formatting(spark, "/root/testdata/sf0.01").collect()
    assert {r.conv_id: (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) for r in got} == expected(rows)
    assert next(r for r in got if r.conv_id == -7).valid


def test_nulls_repeats_and_empty(spark):
    rows = [(1, 0, "user", None), (1, 0, "user", None), (1, None, None, "x"), (None, 2, "assistant", ""), (None, 1, "assistant", "y" * 50000), (2, 5, "robot", "\\")]
    turns = spark.createDataFrame([(*r, "z") for r in rows], "conv_id long, turn long, role string, text string, formatted string")
    got = read_back(format_turns(turns)).collect()
    assert {r.conv_id: (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) for r in got} == expected(rows)
    assert read_back(format_turns(turns.limit(0))).count() == 0
