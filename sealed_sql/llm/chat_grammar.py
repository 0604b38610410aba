"""Chat formatting by grammar round trip.

Turns are rendered between control strings; a deterministic parser reads the rendered text back.  A turn is first rendered as it is;
if the parser does not return it (its text holds a control string, or an escaped one), every control string in it gets a backslash
after its first character, one more than it has, until parsing gives the source back.  The parser takes one backslash away.

    user       <s>[INST] text [/INST]
    assistant  <s>[ANS] text </s>
    other      <s>[ROLE name] text [/ROLE]

The loss mask covers the texts of assistant turns.  A conversation is streamed turn by turn in order, so memory is bounded by a turn.

Defined cases: null texts are empty; null roles are the empty name; turns are ordered by turn, then role, then text; a null conv_id is a
conversation of its own; equal turn numbers and repeated rows all count; empty tables give no conversations.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: A control string with any number of backslashes after its first character.
CONTROL = re.compile(r"([<\[])(\\*)((?<=<)/?s>|(?<=\\)/?s>|/?(?:INST|ANS|ROLE)\b)")
_OPEN = {"user": ("<s>[INST] ", " [/INST]"), "assistant": ("<s>[ANS] ", " </s>")}
_ROLE = re.compile(r"<s>\[(INST|ANS|ROLE)(?: ([^\] ]*))?\] ")


def escape(text: str) -> str:
    return CONTROL.sub(lambda m: m[1] + "\\" + m[2] + m[3], text)


def unescape(text: str) -> str:
    return CONTROL.sub(lambda m: m[1] + m[2][1:] + m[3], text)


def frame(role: str, body: str) -> tuple[str, int, int]:
    """Rendered turn with the place of its body."""
    start, end = _OPEN.get(role) or (f"<s>[ROLE {quote(role, safe='', errors='surrogatepass')}] ", " [/ROLE]")
    return start + body + end, len(start), len(start) + len(body)


def parse(rendered: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start, end of the body) of each turn; raises ValueError where the grammar does not hold."""
    out, at = [], 0
    while at < len(rendered):
        m = _ROLE.match(rendered, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        kind = m[1]
        role = {"INST": "user", "ANS": "assistant"}.get(kind) or unquote(m[2] or "", errors="surrogatepass")
        close = {"INST": "[/INST]", "ANS": "</s>", "ROLE": "[/ROLE]"}[kind]
        start = m.end()
        nxt = next((c for c in CONTROL.finditer(rendered, start - 1) if not c[2] and c.start() >= start), None)
        if not nxt or not rendered.startswith(close, nxt.start()) or rendered[nxt.start() - 1] != " " or nxt.start() - 1 < start:
            raise ValueError(f"the turn at {at} does not end")
        end = nxt.start() - 1
        out.append((role, unescape(rendered[start:end]), start, end))
        at = nxt.start() + len(close)
    return out


def render(role: str, text: str) -> tuple[str, int, int]:
    """A turn that parses back to itself."""
    body = text
    for _ in range(3):
        out, start, end = frame(role, body)
        try:
            back = parse(out)
        except ValueError:
            back = []
        if back == [(role, text, start, end)]:
            return out, start, end
        body = escape(text)
    raise ValueError("the turn cannot be rendered")


def formatted(rows: DataFrame, key: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Per turn, in order within a conversation: key, turn, role, rendered, and the loss span (start, end; null outside the mask)."""
    common.ship(rows.sparkSession)
    kind = rows.schema[key].dataType.simpleString()
    part = rows.select(F.col(key).alias("key"), F.col(turn).alias("turn"), F.coalesce(role, F.lit("")).alias("role"), F.coalesce(text, F.lit("")).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            done = [render(r, t) for r, t in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)]
            mask = [r == "assistant" for r in b.column(2).to_pylist()]
            new = [pa.array([d[0] for d in done], pa.string()), *[pa.array([d[i] if m else None for d, m in zip(done, mask, strict=True)], pa.int64()) for i in (1, 2)]]
            yield pa.RecordBatch.from_arrays([*b.columns, *new], names=["key", "turn", "role", "text", "rendered", "loss_start", "loss_end"])

    return part.mapInArrow(run, f"key {kind}, turn {rows.schema[turn].dataType.simpleString()}, role string, text string, rendered string, loss_start long, loss_end long")


def summaries(rows: DataFrame, key: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Per conversation, read back from the rendered text: turns, their hash, the text under the loss mask and its hash, and lengths."""
    kind = rows.schema[key].dataType.simpleString()
    turns = formatted(rows, key, turn, role, text).repartition("key").sortWithinPartitions("key", "turn", "role", "text").select("key", "rendered", "loss_start", "loss_end")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, have = None, None
        done: list[tuple] = []

        def close() -> None:
            n, whole, loss, chars, length = have
            done.append((now, n, whole.hexdigest(), chars, loss.hexdigest(), length))

        for b in batches:
            for key_, rendered, start, end in zip(*[c.to_pylist() for c in b.columns], strict=True):
                if have is None or key_ != now:
                    if have is not None:
                        close()
                    now, have = key_, [0, hashlib.sha256(), hashlib.sha256(), 0, 0]
                for r, t, _, _ in parse(rendered):
                    have[0] += 1
                    have[1].update(f"{r}\n{t}\n".encode("utf-8", "surrogatepass"))
                if start is not None:
                    masked = unescape(rendered[start:end])
                    have[2].update(masked.encode("utf-8", "surrogatepass"))
                    have[3] += len(masked)
                have[4] += len(rendered)
            if len(done) > 5000:
                yield _summary(done)
                done.clear()
        if have is not None:
            close()
        yield _summary(done)

    return turns.mapInArrow(run, f"key {kind}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long").withColumnRenamed("key", key)


def _summary(done: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
    names = ["key", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
    return pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], k if i else None) if done or i else pa.array([], k) for i, k in enumerate(kinds)], names=names)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = common.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(said).alias("text"))
    return summaries(rows.unionByName(extra))
