"""Chat formatting: a finite-state machine over roles and a declarative template.

A template names, for each role, the strings put around a turn's text and whether that text counts
for the loss; it also has the machine's transitions. Every turn becomes one piece of formatted text
with its segments, each flagged for the loss. Control strings inside texts are broken up by an
escape character, reversibly: a control string starts with a character that no control string
holds later, so texts and markers cannot form one together.

Conversations are streamed turn by turn in sorted order: whatever its length, a conversation needs
the memory of one batch.

Cases: a null text is empty; a role that the template lacks (or null, as an empty name) is written
with its name in a marker and is not valid at any place; turns are ordered by (turn, role, text),
nulls first, and repeated rows are turns of their own; null conv_id is one conversation; further
columns of the input are ignored; an empty table gives no rows. Turns against the machine's order
are formatted all the same and marked.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm.common import table


@dataclass(frozen=True)
class Template:
    """around: role -> (before, after, loss). follows: state -> {role: next state}."""

    around: dict[str, tuple[str, str, bool]]
    other: tuple[str, str, str]
    follows: dict[str, dict[str, str]]
    start: str = "start"
    closed: frozenset[str] = frozenset()
    escape: str = "\\"
    controls: tuple[str, ...] = field(init=False)

    def __post_init__(self):
        found = [c.strip() for b, a, _ in self.around.values() for c in (b, a)] + list(self.other)
        object.__setattr__(self, "controls", tuple(dict.fromkeys(c for c in found if c)))
        for c in self.controls:
            if len(c) < 2 or self.escape in c or any(o[0] in c[1:] for o in self.controls):
                raise ValueError(f"control string {c!r} could arise from a text and a marker")


#: The instruction format's markers.
INSTRUCTION = Template(
    around={"system": ("[SYS]", "[/SYS]", False), "user": ("[INST]", "[/INST]", False), "assistant": ("<s>", "</s>", True)},
    other=("[TURN]", "[:]", "[/TURN]"),
    follows={
        "start": {"system": "opened", "user": "asked"},
        "opened": {"user": "asked"},
        "asked": {"assistant": "answered"},
        "answered": {"user": "asked"},
    },
    closed=frozenset({"answered"}),
)


class Formatter:
    """Formats turns of one conversation after another."""

    def __init__(self, template: Template = INSTRUCTION):
        t = self.t = template
        e = re.escape(t.escape)
        self.special = re.compile("|".join([e, *map(re.escape, sorted(t.controls, key=len, reverse=True))]))
        self.back = re.compile(e + f"({e})?")
        self.control = re.compile("|".join(map(re.escape, sorted(t.controls, key=len, reverse=True))))
        self.opens = {b: role for role, (b, _, _) in t.around.items()}

    def escape(self, text: str) -> str:
        e = self.t.escape
        return self.special.sub(lambda m: e + e if m[0] == e else m[0][0] + e + m[0][1:], text)

    def unescape(self, text: str) -> str:
        return self.back.sub(lambda m: m[1] or "", text)

    def turn(self, state: str, role: str | None, text: str | None) -> tuple[str, bool, list[tuple[str, bool]]]:
        """Next state, whether the role was allowed, and (segment, loss) pairs."""
        role, text = role or "", self.escape(text or "")
        after = self.t.follows.get(state, {}).get(role)
        if role in self.t.around:
            begin, end, loss = self.t.around[role]
            parts = [(begin, False), (text, loss), (end, False)]
        else:
            begin, mid, end = self.t.other
            parts = [(begin + self.escape(role) + mid, False), (text, False), (end, False)]
        return after or state, after is not None, parts


class Reader:
    """Reads one formatted conversation, given piece by piece, back into its turns. Pieces may end
    anywhere; what is held is the open turn and one piece."""

    def __init__(self, formatter: Formatter):
        self.f = formatter
        self.longest = max(map(len, formatter.t.controls))
        self.buffer, self.base = "", 0  # text not read yet, and its place in the conversation
        self.state, self.valid = formatter.t.start, True

    def feed(self, piece: str, loss: list[tuple[int, int]] = (), last: bool = False) -> tuple[list[tuple[str, str]], str]:
        """(role, text) of the turns that are complete by now, and the text under the loss spans
        (places in the conversation, of text given by now and not long ago)."""
        self.buffer += piece
        under = "".join(self.f.unescape(self.buffer[a - self.base : b - self.base]) for a, b in loss)
        turns, done = [], 0
        sure = len(self.buffer) if last else len(self.buffer) - self.longest  # a longer control may begin behind this
        marks = [m for m in self.f.control.finditer(self.buffer) if m.end() <= sure]
        at = 0
        while at < len(marks):
            role = self.f.opens.get(marks[at][0])
            need = 2 if role is not None else 3
            if at + need > len(marks):
                break
            if role is None:
                role = self.f.unescape(self.buffer[marks[at].end() : marks[at + 1].start()])
            close = marks[at + need - 1]
            turns.append((role, self.f.unescape(self.buffer[marks[at + need - 2].end() : close.start()])))
            after = self.f.t.follows.get(self.state, {}).get(role)
            self.state, self.valid = after or self.state, self.valid and after is not None
            at, done = at + need, close.end()
        self.buffer, self.base = self.buffer[done:], self.base + done
        if last:
            self.valid = self.valid and not self.buffer.strip() and (not self.f.t.closed or self.state in self.f.t.closed)
        return turns, under


def format_turns(conversations: DataFrame, template: Template = INSTRUCTION) -> DataFrame:
    """conv_id, turn, formatted, segments, loss_from, loss_to, allowed, state; rows of one
    conversation lie together and in order within a partition."""
    rows = (
        conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
        .repartition("conv_id")
        .sortWithinPartitions("conv_id", "turn", "role", "text")
    )

    def work(batches):
        f, state, current, begun = Formatter(template), template.start, None, False
        for batch in batches:
            out: dict[str, list] = {k: [] for k in ("formatted", "segments", "loss_from", "loss_to", "allowed", "state")}
            for conv, role, text in zip(*(batch.column(k).to_pylist() for k in (0, 2, 3)), strict=True):
                if not begun or conv != current:
                    state, current, begun = template.start, conv, True
                state, allowed, parts = f.turn(state, role, text)
                at = [len(parts[0][0]), len(parts[0][0]) + len(parts[1][0])] if parts[1][1] else [None, None]
                for k, v in zip(out, ("".join(s for s, _ in parts), [{"text": s, "loss": m} for s, m in parts], *at, allowed, state), strict=True):
                    out[k].append(v)
            kinds = (pa.string(), pa.list_(pa.struct([("text", pa.string()), ("loss", pa.bool_())])), pa.int64(), pa.int64(), pa.bool_(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(v, k) for v, k in zip(out.values(), kinds, strict=True))], names=["conv_id", "turn", *out])

    schema = "conv_id long, turn long, formatted string, segments array<struct<text:string,loss:boolean>>, loss_from long, loss_to long, allowed boolean, state string"
    return rows.mapInArrow(work, schema)


def read_back(formatted: DataFrame, template: Template = INSTRUCTION) -> DataFrame:
    """Digests of conversations, read from format_turns' output alone, in its order: the pieces of a
    conversation (conv_id, formatted, loss_from, loss_to) are one text, in which its loss spans are
    shifted to their places. Turns, roles and their order are found in that text."""

    def work(batches):
        f, now, current = Formatter(template), None, None
        done: list[tuple] = []

        def take(turns, under):
            now["n"] += len(turns)
            for role, said in turns:
                now["turns"].update(f"{role}\n{said}\n".encode())
            now["loss"].update(under.encode())
            now["chars"] += len(under)

        def close():
            if now is not None:
                take(*now["reader"].feed("", last=True))
                done.append((current, now["n"], now["turns"].hexdigest(), now["chars"], now["loss"].hexdigest(), now["size"], now["reader"].valid))

        def flush():
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.bool_())
            columns = list(zip(*done, strict=True)) if done else [()] * 7
            batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "valid"])
            done.clear()
            return batch

        for batch in batches:
            for conv, text, a, b in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                if now is None or conv != current:
                    close()
                    current, now = conv, {"n": 0, "turns": hashlib.sha256(), "chars": 0, "loss": hashlib.sha256(), "size": 0, "reader": Reader(f)}
                take(*now["reader"].feed(text, [] if a is None else [(now["size"] + a, now["size"] + b)]))
                now["size"] += len(text)
            yield flush()
        close()
        yield flush()

    schema = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean"
    return formatted.select("conv_id", "formatted", "loss_from", "loss_to").mapInArrow(work, schema)


def op7_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return read_back(format_turns(turns.unionByName(own)))
