"""Chat formatting by token-level assembly.

Role and text of each turn are encoded by themselves and spliced between reserved ids, which no
text can encode to.  Lengths of the spliced parts, summed up along the conversation, give each turn's
place and the spans of the loss mask: the tokens of assistant texts, nothing else.

In the rendered text control strings are ``<|name|>``.  Where a text holds ``<``, any number of
backslashes, and ``|``, one backslash more is put in; reading takes it out again.  A role's line breaks
and backslashes are escaped first, since a line break ends the role.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import load_ranks
from .common import ship_package

START, END = "<|im_start|>", "<|im_end|>"
LOSS_ROLE = "assistant"
_OPEN = re.compile(r"<(\\*)\|")
_SHUT = re.compile(r"<\\(\\*)\|")


def escape(text: str) -> str:
    return _OPEN.sub(r"<\\\1|", text)


def unescape(text: str) -> str:
    return _SHUT.sub(r"<\1|", text)


def escape_role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(\\|n)", lambda m: "\\" if m[1] == "\\" else "\n", unescape(role))


class ChatCodec:
    """Ordinary ids of a rank file, and two reserved ids after them."""

    def __init__(self, path: str, pattern: str) -> None:
        import tiktoken

        ranks = load_ranks(path)
        self.start, self.end = max(ranks.values()) + 1, max(ranks.values()) + 2
        self.newline = ranks[b"\n"]
        self.plain = tiktoken.Encoding("chat", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def turn(self, role: str, text: str) -> tuple[list[int], int, int]:
        """Ids of a turn, and where its text begins and ends in them."""
        role_ids = self.plain.encode_ordinary(escape_role(role))
        text_ids = self.plain.encode_ordinary(escape(text))
        first = len(role_ids) + 2
        return [self.start, *role_ids, self.newline, *text_ids, self.end, self.newline], first, first + len(text_ids)

    def text(self, ids: list[int]) -> str:
        return self.plain.decode_bytes(ids).decode("utf-8", "surrogatepass")

    def render(self, ids: list[int]) -> str:
        """Formatted text of any ids."""
        out, part = [], []
        for i in ids:
            if i in (self.start, self.end):
                out += [self.text(part), START if i == self.start else END]
                part = []
            else:
                part.append(i)
        return "".join(out) + self.text(part)

    def parse(self, ids: list[int]) -> tuple[str, str]:
        """Role and text of one turn's ids."""
        if ids[0] != self.start or ids[-2:] != [self.end, self.newline] or self.start in ids[1:-2] or self.end in ids[1:-2]:
            raise ValueError("not one turn")
        role, _, text = self.text(ids[1:-2]).partition("\n")
        return unescape_role(role), unescape(text)


_CODECS: dict[tuple[str, str], ChatCodec] = {}


def codec(path: str, pattern: str) -> ChatCodec:
    if (path, pattern) not in _CODECS:
        _CODECS[path, pattern] = ChatCodec(path, pattern)
    return _CODECS[path, pattern]


def format_turns(conversations: DataFrame, path: str, pattern: str, loss_role: str = LOSS_ROLE) -> DataFrame:
    """One row per turn, in order within sorted partitions: conv_id, number, ids, start, loss_start, loss_end.

    ``start`` counts the conversation's tokens before the turn; the loss mask of the
    conversation is the union of [loss_start, loss_end), null for turns without loss.
    Turns are encoded where they are read, before the shuffle; a long conversation stays in rows.
    Rows go by turn (null first), then role, text.  Null roles and texts are
    empty, null conv_id is a conversation, repeated rows are repeated turns.
    """
    ship_package(conversations.sparkSession)
    schema = "conv_id bigint, turn bigint, role string, text string, ids array<int>, a int, b int"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, pattern)
        for batch in batches:
            made = [own.turn(r.as_py(), t.as_py()) for r, t in zip(batch.column(2), batch.column(3), strict=True)]
            ids, first, last = zip(*made, strict=True) if made else ((), (), ())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids, pa.list_(pa.int32())), pa.array(first, pa.int32()), pa.array(last, pa.int32())], names=["conv_id", "turn", "role", "text", "ids", "a", "b"])

    rows = conversations.select(F.col("conv_id").cast("bigint"), F.col("turn").cast("bigint"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    encoded = rows.mapInArrow(run, schema)
    order = [F.col("turn").asc_nulls_first(), "role", "text"]
    placed = encoded.repartition("conv_id").sortWithinPartitions(F.col("conv_id").asc_nulls_first(), *order)
    line = Window.partitionBy("conv_id").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    summed = placed.withColumn("through", F.sum(F.size("ids")).over(line)).withColumn("number", F.row_number().over(Window.partitionBy("conv_id").orderBy(*order)))
    start = F.col("through") - F.size("ids")
    loss = F.col("role") == loss_role
    return summed.select("conv_id", "number", "ids", start.alias("start"), F.when(loss, start + F.col("a")).alias("loss_start"), F.when(loss, start + F.col("b")).alias("loss_end"))


def read_back(turns: DataFrame, path: str, pattern: str) -> DataFrame:
    """Digests of formatted conversations, from ids and mask alone; rows of a conversation have to follow each other in order.

    conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, n_tokens.
    """
    ship_package(turns.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, pattern)
        names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_tokens"]
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64()]
        now: list | None = None
        done: list[tuple] = []

        def close() -> None:
            if now is not None:
                done.append((now[0], now[1], now[2].hexdigest(), now[3], now[4].hexdigest(), now[5], now[6]))

        for batch in batches:
            for conv, ids, start, low, high in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if now is None or now[0] != conv:
                    close()
                    now = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0]
                role, text = own.parse(ids)
                now[1] += 1
                now[2].update(f"{role}\n{text}\n".encode("utf-8", "surrogatepass"))
                if low is not None:
                    masked = unescape(own.text(ids[low - start : high - start]))
                    now[3] += len(masked)
                    now[4].update(masked.encode("utf-8", "surrogatepass"))
                now[5] += len(own.render(ids))
                now[6] += len(ids)
            if done:
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in done], t) for i, t in enumerate(types)], names=names)
                done = []
        close()
        if done:
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in done], t) for i, t in enumerate(types)], names=names)

    return turns.select("conv_id", "ids", "start", "loss_start", "loss_end").mapInArrow(run, "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint, n_tokens bigint")
