"""Chat formatting at the level of tokens.

Each turn is rendered and encoded on its own: control strings become reserved ids, contents become
byte-level BPE ids, so no merge crosses a border. Positions and the loss mask come from prefix sums
over the lengths of these segments. A content that holds a control string is escaped, reversibly:
a backslash is doubled, and each control string gets a backslash behind its first character.

Turns of a conversation are streamed in order through the task that holds it, with one running
state; no task ever gathers a conversation, however long it is.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.session import map_arrow, materialise

# The template's control strings; their ids follow the vocabulary in this order.
CONTROLS = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "[ASST]", "[ROLE]", "[/ROLE]")
BEGIN, END, USER, USER_END, SYSTEM, SYSTEM_END, ASSISTANT, ROLE, ROLE_END = range(9)
_CONTROL = re.compile("|".join(map(re.escape, sorted(CONTROLS, key=len, reverse=True))))
_ESCAPED = re.compile(r"\\(.)", re.S)

TURNS = "conv_id long, turn_no long, start long, n_tokens long, n_chars long, ids array<int>, loss array<int>"


def escape(text: str) -> str:
    text = text.replace("\\", "\\\\")
    return _CONTROL.sub(lambda m: m[0][0] + "\\" + m[0][1:], text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


class Codec:
    """The vocabulary and the reserved ids behind it."""

    def __init__(self, path: str):
        import base64

        from rankprobe import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encoding = tiktoken.Encoding("chat", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.first = max(ranks.values()) + 1

    def segments(self, role: str, text: str) -> list[tuple[str, list[int], bool]]:
        """(rendered string, ids, whether it is trained on) of each piece of a turn."""
        control = lambda k: (CONTROLS[k], [self.first + k], False)
        body = escape(text)
        content = (body, self.encoding.encode_ordinary(body), role == "assistant")
        if role == "user":
            return [control(USER), content, control(USER_END)]
        if role == "system":
            return [control(SYSTEM), content, control(SYSTEM_END)]
        if role == "assistant":
            return [control(ASSISTANT), content, control(END)]
        name = escape(role)
        return [control(ROLE), (name, self.encoding.encode_ordinary(name), False), control(ROLE_END), content, control(END)]

    def rendered(self, ids: list[int]) -> int:
        """Code points of the formatted text that ids stand for, escapes and control strings included."""
        plain = [i for i in ids if i < self.first]
        return sum(len(CONTROLS[i - self.first]) for i in ids if i >= self.first) + len(self.encoding.decode_bytes(plain).decode())

    def text(self, ids: list[int]) -> str:
        return unescape(self.encoding.decode_bytes(ids).decode())


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


def _encode_turns(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    """(conv_id, turn, role, text) with the turn's ids, its mask's borders and its rendered length."""
    c = codec(path)
    for batch in batches:
        ids, loss, chars = [], [], []
        for role, text in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
            parts = c.segments(role, text)
            ends = np.cumsum([len(p[1]) for p in parts])
            ids.append([i for p in parts for i in p[1]])
            loss.append([int(x) for p, e in zip(parts, ends, strict=True) if p[2] for x in (e - len(p[1]), e)])
            chars.append(sum(len(p[0]) for p in parts))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), batch.column(3), pa.array(ids, pa.list_(pa.int32())), pa.array(loss, pa.list_(pa.int32())), pa.array(chars, pa.int64())], names=["conv_id", "turn", "role", "text", "ids", "loss", "chars"])


def _assemble(batches: Iterator[pa.RecordBatch], begin: int) -> Iterator[pa.RecordBatch]:
    """Turns in order to turns with their place in the conversation; the first gets the begin id."""
    at: tuple | None = None
    number = start = 0
    for batch in batches:
        rows = []
        for conv_id, ids, loss, chars in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
            if at != (conv_id,):
                at, number, start = (conv_id,), 0, 0
                ids, loss, chars = [begin, *ids], [x + 1 for x in loss], chars + len(CONTROLS[BEGIN])
            rows.append((conv_id, number, start, len(ids), chars, ids, loss))
            number, start = number + 1, start + len(ids)
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), [*[pa.int64()] * 5, *[pa.list_(pa.int32())] * 2], strict=True)], names=["conv_id", "turn_no", "start", "n_tokens", "n_chars", "ids", "loss"])


def format_conversations(turns: DataFrame, vocabulary: str) -> DataFrame:
    """Formatted output, one row for each turn: its place, ids and the borders of its loss mask.

    Turns are ordered by turn, ties by role and text; repeated rows are turns of their own. Null
    role, turn or text: an empty role, first, an empty text. Turns without conv_id are one
    conversation with a null id. Empty tables give no rows; other columns are not read.
    ``loss`` holds (from, to) pairs of positions inside the row's ids: contents of assistant turns.
    The formatted conversation is its rows' ids in order of ``start``.
    """
    parts = int(turns.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    plain = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    encoded = map_arrow(plain, partial(_encode_turns, path=vocabulary), "conv_id long, turn long, role string, text string, ids array<int>, loss array<int>, chars long")
    ordered = encoded.repartition(parts, "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "ids", "loss", "chars")
    return map_arrow(ordered, partial(_assemble, begin=codec(vocabulary).first + BEGIN), TURNS)


def parse_turn(c: Codec, ids: list[int]) -> tuple[str, str]:
    """Role and text of one turn's ids, from the reserved ids alone."""
    if ids[0] == c.first + BEGIN:
        ids = ids[1:]
    kind = ids[0] - c.first
    if kind == ROLE:
        cut = ids.index(c.first + ROLE_END)
        return c.text(ids[1:cut]), c.text(ids[cut + 1 : -1])
    return {USER: "user", SYSTEM: "system", ASSISTANT: "assistant"}[kind], c.text(ids[1:-1])


def _digest(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    c, at, state = codec(path), None, []

    def out():
        n, turns, loss_chars, loss, chars = state
        return (at[0], n, turns.hexdigest(), loss_chars, loss.hexdigest(), chars)

    def batch_of(rows):
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()], strict=True)], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

    for batch in batches:
        rows = []
        for conv_id, ids, loss in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            if at != (conv_id,):
                if at is not None:
                    rows.append(out())
                at, state = (conv_id,), [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
            role, text = parse_turn(c, ids)
            state[1].update(f"{role}\n{text}\n".encode())
            for a, b in zip(loss[::2], loss[1::2], strict=True):
                trained = c.text(ids[a:b])
                state[2] += len(trained)
                state[3].update(trained.encode())
            state[0], state[4] = state[0] + 1, state[4] + c.rendered(ids)
        if rows:
            yield batch_of(rows)
    if at is not None:
        yield batch_of([out()])


def read_back(formatted: DataFrame, vocabulary: str) -> DataFrame:
    """Digest columns of each conversation, parsed from the formatted ids and masks alone.

    Rows of one conversation are taken by ``start``; a null conv_id is one conversation. An empty
    table gives no rows.
    """
    parts = int(formatted.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = formatted.repartition(parts, "conv_id").sortWithinPartitions("conv_id", "start").select("conv_id", "ids", "loss")
    return map_arrow(ordered, partial(_digest, path=vocabulary), "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def op10_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankprobe import _tokenizer_assets

    vocabulary = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    told = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    hard = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(said).alias("text"))
    return read_back(materialise(format_conversations(told.unionByName(hard), vocabulary), "formatted"), vocabulary)
