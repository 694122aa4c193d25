"""Chat formatting with a grammar round trip.

A turn is rendered between control strings that name its role. The rendered turn is parsed back by a deterministic
parser; where the turns that come back differ from the source, the text's conflicting parts are escaped and the turn is
rendered again, until they are identical. Turns are rendered and checked one by one before any shuffle; a conversation
is then read off in order by a streaming fold, so that its length is bounded by disk only.

Grammar: conversation = turn*; turn = "<s>[" role "] " text " [/" role "]</s>". An escaped text or role shows angle and
square brackets and the word joiner U+2060 as a joiner and a letter, so it holds no control string.

Defined results: a null text is empty, a null role is the empty role; rows of one conversation go by turn (nulls first),
ties by role and text; repeated rows each count; an empty table gives no conversation.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import arrow_map

JOINER = "\u2060"
CONTROL = re.compile(r"<s>|</s>|\[/?[^\[\]]*\]")
#: What an escaped text shows instead of these characters: the joiner and a letter.
CODES = {JOINER: "j", "<": "l", "[": "b", "]": "c"}
PLAIN = {v: k for k, v in CODES.items()}
RAW, ESCAPED = re.compile(f"[{JOINER}<\\[\\]]"), re.compile(f"{JOINER}([{''.join(PLAIN)}])")
HEAD = re.compile(r"<s>\[([^\[\]]*)\] ")


def escape(text: str) -> str:
    """``text`` without any control string, reversibly."""
    return RAW.sub(lambda m: JOINER + CODES[m[0]], text)


def unescape(text: str) -> str:
    return ESCAPED.sub(lambda m: PLAIN[m[1]], text)


def render_turn(role: str, text: str) -> str:
    return f"<s>[{role}] {text} [/{role}]</s>"


class Malformed(ValueError):
    """The rendered text isn't in the grammar."""


def parse(rendered: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start and stop of the text within ``rendered``) of each turn; text as rendered."""
    turns, at = [], 0
    while at < len(rendered):
        if not (head := HEAD.match(rendered, at)):
            raise Malformed(at)
        tail = f" [/{head[1]}]</s>"
        stop = rendered.find(tail, head.end())
        if stop < 0 or CONTROL.search(rendered, head.end(), stop):
            raise Malformed(at)
        turns.append((head[1], rendered[head.end() : stop], head.end(), stop))
        at = stop + len(tail)
    return turns


def format_turn(role: str, text: str) -> tuple[str, int]:
    """The rendered turn and how often it was escaped: 0 where the plain rendering already reads back the same."""
    for rounds, (r, t) in enumerate(((role, text), (role, escape(text)), (escape(role), escape(text)))):
        rendered = render_turn(r, t)
        try:
            if [(unescape(a), unescape(b)) for a, b, *_ in parse(rendered)] == [(role, text)]:
                return rendered, rounds
        except Malformed:
            continue
    raise Malformed(f"no rendering found for {text[:80]!r}")


def rendered_turns(turns: DataFrame) -> DataFrame:
    """(conv_id, turn, rendered, n_escapes) of rows (conv_id, turn, role, text), before any shuffle."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            made = [format_turn(r or "", t or "") for r, t in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.int32())], names=["conv_id", "turn", "rendered", "n_escapes"])

        return step

    kinds = {f.name: f.dataType.simpleString() for f in turns.schema.fields}
    return arrow_map(turns.select("conv_id", "turn", "role", "text"), f"conv_id {kinds['conv_id']}, turn {kinds['turn']}, rendered string, n_escapes int", make)


def format_conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, formatted) with whole conversations as one text each; for training files."""
    per = rendered_turns(turns).groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "rendered"))).alias("t"))
    return per.select("conv_id", F.array_join(F.transform("t", lambda x: x["rendered"]), "").alias("formatted"))


class Reading:
    """What is read back of one conversation, turn after turn."""

    def __init__(self, conv_id):
        self.conv_id, self.turns, self.chars, self.loss_chars = conv_id, 0, 0, 0
        self.all, self.loss = hashlib.sha256(), hashlib.sha256()

    def add(self, rendered: str) -> None:
        for role, text, *_ in parse(rendered):
            plain = unescape(text)
            self.turns += 1
            self.all.update(f"{unescape(role)}\n{plain}\n".encode())
            if role == "assistant":
                self.loss_chars += len(plain)
                self.loss.update(plain.encode())
        self.chars += len(rendered)

    def row(self) -> tuple:
        return self.conv_id, self.turns, self.all.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars


def read_back(rendered: DataFrame) -> DataFrame:
    """Counts and digests per conversation of ``rendered_turns`` rows.

    Rows are dealt by conversation and sorted on disk, then folded one after the other: a conversation of any length
    takes constant memory. Its digest is a chain over its turns, so one task must see all of them in order.
    """
    kind = rendered.schema["conv_id"].dataType.simpleString()
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
    types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]

    def fold(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, out = None, []
        conv_type = None

        def flush():
            cols = [pa.array([r[0] for r in out], conv_type), *(pa.array([r[i + 1] for r in out], t) for i, t in enumerate(types))]
            return pa.RecordBatch.from_arrays(cols, names=names)

        for batch in batches:
            conv_type = batch.schema.field(0).type
            for conv, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if now is None or now.conv_id != conv:
                    if now is not None:
                        out.append(now.row())
                    now = Reading(conv)
                now.add(text)
            if len(out) >= 5000:
                yield flush()
                out = []
        if now is not None:
            out.append(now.row())
            yield flush()

    ordered = rendered.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "rendered").select("conv_id", "rendered")
    return ordered.mapInArrow(fold, f"conv_id {kind}, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint")
