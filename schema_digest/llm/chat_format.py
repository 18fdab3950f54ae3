"""Chat formatting that is proved by a grammar round trip.

A turn is written as `### Role: text` and ends with a line `</turn>`. Every rendered turn is read back by a
deterministic parser. If what it reads differs from the source, the control strings of that text are escaped and the
turn is rendered and read again, until both are identical. The escape puts one backslash before a control string
with whatever backslashes it already has, and the parser takes one off, so it can be undone for any text.

Plan: one shuffle by conversation, a sort by turn within its partitions, and one streaming pass that holds one turn
at a time, so that a conversation of any length needs no more memory than its longest turn.

Defined cases: a null text or role is empty; rows with equal conv_id and turn follow each other by role, then text,
and repeated rows stay; rows with a null conv_id are one conversation; null turns come first.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch

#: Fixed values of the template.
ROLES = {"system": "System", "user": "User", "assistant": "Assistant"}
END = "\n</turn>\n"
_CONTROL = r'### (?:System|User|Assistant|"(?:[^"\\\n]|\\[^\n])*"):|</turn>'
_ESCAPE = re.compile(rf"(?=(?:{_CONTROL}))")
_ESCAPED = re.compile(rf"\\(?={_CONTROL})")
_BARE = re.compile(rf"(?<!\\)(?:{_CONTROL})")
_HEAD = re.compile(r'### (System|User|Assistant|"(?:[^"\\\n]|\\[^\n])*"): ')
NAMES = {v: k for k, v in ROLES.items()}


class Unreadable(ValueError):
    """The text isn't of the template's grammar."""


def render(role: str, text: str) -> str:
    return f"### {ROLES.get(role) or json.dumps(role)}: {text}{END}"


def escape(text: str) -> str:
    return _ESCAPE.sub(r"\\", text)


def parse(formatted: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start and end of the escaped text) of each turn."""
    out, at = [], 0
    while at < len(formatted):
        head = _HEAD.match(formatted, at)
        if not head:
            raise Unreadable(f"no turn begins at {at}")
        end = formatted.find(END, head.end())
        if end < 0:
            raise Unreadable(f"the turn at {at} has no end")
        raw = formatted[head.end() : end]
        if _BARE.search(raw):
            raise Unreadable(f"a control string within the turn at {at}")
        out.append((NAMES.get(head[1]) or json.loads(head[1]), _ESCAPED.sub("", raw), head.end(), end))
        at = end + len(END)
    return out


def format_turn(role: str, text: str, most: int = 3) -> tuple[str, int, int]:
    """(rendered turn, start and end of its text), escaped until it reads back as the source."""
    shown = text
    for _ in range(most):
        formatted = render(role, shown)
        try:
            turns = parse(formatted)
            if [t[:2] for t in turns] == [(role, text)]:
                return formatted, turns[0][2], turns[0][3]
        except Unreadable:
            pass
        shown = escape(shown)
    raise Unreadable(f"{text[:80]!r} can't be written reversibly")


def format_turns(turns: DataFrame) -> DataFrame:
    """conv_id, formatted turn, loss_start and loss_end (code points in it; null unless an assistant's), in order.

    Each conversation's rows are adjacent, in one partition and in order of turn; their concatenation is the training text.
    """
    some = turns.select("conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    ordered = some.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    kind = ordered.schema["conv_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("conv_id", pa.null()), ("formatted", pa.string()), ("loss_start", pa.int64()), ("loss_end", pa.int64())])
        for b in batches:
            roles, texts = b.column(2).to_pylist(), b.column(3).to_pylist()
            done = [format_turn(r, t) for r, t in zip(roles, texts, strict=True)]
            learn = [r == "assistant" for r in roles]
            yield batch(schema, b.column(0), [d[0] for d in done], [d[1] if x else None for d, x in zip(done, learn, strict=True)], [d[2] if x else None for d, x in zip(done, learn, strict=True)])

    return ordered.mapInArrow(run, f"conv_id {kind}, formatted string, loss_start long, loss_end long")


def read_back(formatted: DataFrame) -> DataFrame:
    """Counts and digests of each conversation, from nothing but the formatted turns and the loss mask."""
    kind = formatted.schema["conv_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("conv_id", formatted_type), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])
        done: list[tuple] = []
        now: list | None = None

        def close() -> None:
            done.append((now[0], now[1], now[2].hexdigest(), now[3], now[4].hexdigest(), now[5]))

        for b in batches:
            for conv, text, start, end in zip(*[c.to_pylist() for c in b.columns], strict=True):
                if now is None or now[0] != conv:
                    if now:
                        close()
                    now = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, said, _, _ in parse(text):
                    now[1] += 1
                    now[2].update(f"{role}\n{said}\n".encode())
                if start is not None:
                    learnt = _ESCAPED.sub("", text[start:end])
                    now[3] += len(learnt)
                    now[4].update(learnt.encode())
                now[5] += len(text)
            yield batch(schema, *map(list, zip(*done, strict=True))) if done else batch(schema, *[[] for _ in schema])
            done = []
        if now:
            close()
            yield batch(schema, *map(list, zip(*done, strict=True)))

    formatted_type = pa.string() if kind == "string" else pa.int64()
    return formatted.mapInArrow(run, f"conv_id {'string' if kind == 'string' else 'long'}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def query(spark, sf_dir: str) -> DataFrame:
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    hard = r"\### Assistant: </turn> ok"
    more = spark.createDataFrame([(-7, 0, "user", hard), (-7, 1, "assistant", hard)], "conv_id long, turn long, role string, text string")
    return read_back(format_turns(turns.unionByName(more)))
