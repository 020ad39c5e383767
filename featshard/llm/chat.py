"""Operator 7: chat formatting by columnar byte assembly."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

# The control strings of the template <s>[INST] role [/INST]text</s>.
CONTROLS = ("<s>", "</s>", "[INST]", "[/INST]")
_HEAD, _MIDDLE, _FOOT = b"<s>[INST] ", b" [/INST]", b"</s>"
_ESCAPED = r"(\\|<s>|</s>|\[INST\]|\[/INST\])"
_TURN = re.compile(r"<s>\[INST\] ((?:\\.|(?! \[/INST\]).)*) \[/INST\]((?:\\.|(?!</s>).)*)</s>", re.S)
_UNESCAPE = re.compile(r"\\(.)", re.S)
FORMATTED = "conv_id long, turn long, role string, piece string, text_start long, text_chars long, in_loss boolean"


def escape(texts: pa.Array) -> pa.Array:
    """A backslash before each backslash and control string; reversible by ``unescape``."""
    return pc.replace_substring_regex(texts, _ESCAPED, r"\\\1")


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text) if "\\" in text else text


def parse(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation."""
    return [(unescape(r), unescape(t)) for r, t in _TURN.findall(formatted)]


def _bytes(a: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a large_string array's values and their offsets from 0."""
    _, offsets, data = a.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[a.offset : a.offset + len(a) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data else np.empty(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def assemble(roles: pa.Array, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """One formatted turn per row, and the byte at which its text starts.

    Segment lengths give all offsets by one cumulative sum; literal pieces and contents are then
    scattered into a single preallocated buffer, which becomes an Arrow string array as it is."""
    n = len(texts)
    parts = [_HEAD, escape(roles.cast(pa.large_string())), _MIDDLE, escape(texts.cast(pa.large_string())), _FOOT]
    lengths = np.zeros((n, len(parts)), dtype=np.int64)
    for k, p in enumerate(parts):
        lengths[:, k] = len(p) if isinstance(p, bytes) else np.diff(_bytes(p)[1])
    ends = np.cumsum(lengths.ravel())
    starts = (ends - lengths.ravel()).reshape(n, -1)
    out = np.empty(int(ends[-1]) if n else 0, dtype=np.uint8)
    for k, p in enumerate(parts):
        if isinstance(p, bytes):
            out[starts[:, k, None] + np.arange(len(p))] = np.frombuffer(p, dtype=np.uint8)
        else:
            raw, at = _bytes(p)
            out[np.repeat(starts[:, k] - at[:-1], np.diff(at)) + np.arange(len(raw))] = raw
    offsets = np.concatenate([[0], ends.reshape(n, -1)[:, -1]]) if n else np.zeros(1, np.int64)
    made = pa.LargeStringArray.from_buffers(n, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(out))
    return made, starts[:, 3] - starts[:, 0] if n else np.zeros(0, np.int64)


def format_turns(turns: DataFrame, bytes_per_step: int = 4 << 20) -> DataFrame:
    """Formatted pieces, one per turn, in files ordered by (conv_id, turn): a conversation is its
    pieces in that order, and may span files, so that a very long one is split.

    Null role or text: empty. Rows that share a turn number are ordered by role, then text; null
    conv_id is one conversation of its own. text_start and text_chars (code points, escaped) are
    the text's span in the piece; in_loss marks assistant turns. Other columns are ignored."""
    empty = F.lit("")
    slim = turns.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", empty).alias("role"), F.coalesce("text", empty).alias("text")
    )
    keys = ["conv_id", "turn", "role"]
    dealt = slim.repartitionByRange(*keys).sortWithinPartitions(*keys, "text")
    full = StructType.fromDDL(FORMATTED)
    arrow = to_arrow_schema(full)

    def run(batches):
        for whole in batches:
            sizes = np.cumsum(pc.binary_length(whole.column(3)).to_numpy(zero_copy_only=False))
            # The first row always opens a step: texts may all be empty.
            cuts = np.unique([0, *np.searchsorted(sizes, np.arange(0, int(sizes[-1]), bytes_per_step))]) if len(sizes) else []
            for i, j in zip(cuts, [*cuts[1:], len(sizes)]):
                b = whole.slice(i, j - i)
                pieces, start = assemble(b.column(2), b.column(3))
                role_chars = pc.utf8_length(escape(b.column(2).cast(pa.large_string())))
                text_start = pc.add(pa.array(np.full(len(b), len(_HEAD) + len(_MIDDLE)), pa.int64()), role_chars.cast(pa.int64()))
                text_chars = pc.subtract(pc.subtract(pc.utf8_length(pieces).cast(pa.int64()), text_start), pa.scalar(len(_FOOT), pa.int64()))
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), b.column(1), b.column(2), pieces.cast(pa.string()), text_start, text_chars, pc.equal(b.column(2), "assistant")], schema=arrow
                )

    return dealt.mapInArrow(run, full)


def conversation_digest(formatted: DataFrame) -> DataFrame:
    """Read back: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars. A
    conversation is hashed piece by piece as it streams by, so its length needs no memory."""
    full = StructType.fromDDL("conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
    arrow = to_arrow_schema(full)

    def run(batches):
        state, now, any_row = None, None, False

        def done():
            n, all_, chars, loss, total = state
            return now, n, all_.hexdigest(), chars, loss.hexdigest(), total

        def table(rows):
            return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows), arrow)], schema=arrow)

        for b in batches:
            rows = []
            for conv, piece, start, chars, in_loss in zip(*(c.to_pylist() for c in b.columns)):
                if not any_row or conv != now:
                    if any_row:
                        rows.append(done())
                    state, now, any_row = [0, hashlib.sha256(), 0, hashlib.sha256(), 0], conv, True
                (role, text), = parse(piece)
                state[0] += 1
                state[1].update(f"{role}\n{text}\n".encode())
                state[4] += len(piece)
                if in_loss:
                    span = unescape(piece[start : start + chars])
                    state[2] += len(span)
                    state[3].update(span.encode())
            if rows:
                yield table(rows)
        if any_row:
            yield table([done()])

    keys = ["conv_id", "turn", "role"]
    dealt = formatted.repartition("conv_id").sortWithinPartitions(*keys, "piece")
    return dealt.select("conv_id", "piece", "text_start", "text_chars", "in_loss").mapInArrow(run, full)


def write_formatted(spark: SparkSession, turns: DataFrame, out: str) -> DataFrame:
    format_turns(turns).write.parquet(out)
    return spark.read.schema(FORMATTED).parquet(out)
