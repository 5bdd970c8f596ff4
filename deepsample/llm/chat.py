r"""Chat formatting by token-level assembly.

A turn is OPEN role SEP text CLOSE. Role and text are encoded on their own and reserved ids spliced between them, so no
content can produce a control id. Segment ends come from a prefix sum over segment lengths, and the loss mask from a
prefix sum over +1 at the start and -1 at the end of each assistant text. Control strings inside content are
escaped by a backslash (a backslash itself too), so the rendered text can be parsed back as well.

Conversations are written in parts of about PART_TOKENS ids that end with a turn, and read back part by part with running
hashes; neither side holds more than a part.

Defined cases: a null text or role is empty; turns sort by (turn, role, text), nulls first, and repeated rows are
turns of their own; rows with a null conv_id are one conversation; a conversation is never empty.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .bpe import load

common.by_value(__name__)

#: Control strings, in the order of their reserved ids.
CONTROLS = ("### ", ": ", "</turn>\n")
OPEN, SEP, CLOSE = range(3)
PART_TOKENS = 16_384
PART_SCHEMA = "conv_id long, part int, ids array<int>, mask array<boolean>"
_ESCAPE = {"text": r"(\\|### |</turn>)", "role": r"(\\|### |: |</turn>)"}
_UNESCAPE = r"\\(\\|### |: |</turn>)"


def escape(content: str, kind: str = "text") -> str:
    return re.sub(_ESCAPE[kind], r"\\\1", content)


def unescape(content: str) -> str:
    return re.sub(_UNESCAPE, r"\1", content)


def assemble(turns: list[tuple[str, str]], coder, first_id: int) -> tuple[np.ndarray, np.ndarray]:
    """Token ids and loss mask of (role, text) turns."""
    segments, graded = [], []
    for role, text in turns:
        segments += [[first_id + OPEN], coder.encode_ordinary(escape(role, "role")), [first_id + SEP], coder.encode_ordinary(escape(text)), [first_id + CLOSE]]
        graded += [False, False, False, role == "assistant", False]
    ends = np.cumsum([len(s) for s in segments])
    step = np.zeros(ends[-1] + 1, np.int8)
    for i in np.flatnonzero(graded):
        step[ends[i - 1]] += 1
        step[ends[i]] -= 1
    return np.fromiter((x for s in segments for x in s), np.int32, ends[-1]), np.cumsum(step[:-1]) > 0


def format_conversations(rows: DataFrame, vocabulary: str, pattern: str) -> DataFrame:
    """(conv_id, part, ids, mask): the formatted conversations in parts."""
    clean = rows.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    ordered = clean.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "role", "text")

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = load(vocabulary, pattern)
        first_id = coder.n_vocab
        conv, part, turns, chars, begun = None, 0, [], 0, False
        done: list[tuple] = []

        def flush():
            done.append((conv, part, *assemble(turns, coder, first_id)))

        def packed():
            ids, masks = [x[2] for x in done], [x[3] for x in done]
            at = pa.array(np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype(np.int32))
            out = [pa.array([x[0] for x in done], pa.int64()), pa.array([x[1] for x in done], pa.int32()), pa.ListArray.from_arrays(at, pa.array(np.concatenate(ids))), pa.ListArray.from_arrays(at, pa.array(np.concatenate(masks)))]
            done.clear()
            return pa.RecordBatch.from_arrays(out, ["conv_id", "part", "ids", "mask"])

        for batch in batches:
            for key, role, text in zip(*(c.to_pylist() for c in batch.columns)):
                if turns and (key != conv or chars >= PART_TOKENS):
                    flush()
                    part, turns, chars = part + 1, [], 0
                if key != conv or not begun:
                    conv, part, begun = key, 0, True
                turns.append((role, text))
                chars += len(role) + len(text)
            if done:
                yield packed()
        if turns:
            flush()
            yield packed()

    return common.map_stream(ordered, per_task, PART_SCHEMA)


def digests(parts: DataFrame, vocabulary: str, pattern: str) -> DataFrame:
    """What a reader of the formatted ids and masks finds in each conversation."""
    ordered = parts.repartition("conv_id").sortWithinPartitions("conv_id", "part").select("conv_id", "ids", "mask")
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = load(vocabulary, pattern)
        first_id = coder.n_vocab
        decode = lambda ids: coder.decode_bytes(ids.tolist()).decode()

        def start():
            return {"turns": 0, "all": hashlib.sha256(), "loss_chars": 0, "loss": hashlib.sha256(), "chars": 0}

        def add(state, ids, mask):
            marks = np.flatnonzero(ids >= first_id)
            for a, b, c in zip(marks[0::3], marks[1::3], marks[2::3]):
                if tuple(ids[[a, b, c]] - first_id) != (OPEN, SEP, CLOSE):
                    raise ValueError("a formatted turn must open, separate and close")
                role, text = decode(ids[a + 1 : b]), decode(ids[b + 1 : c])
                state["turns"] += 1
                state["chars"] += sum(map(len, CONTROLS)) + len(role) + len(text)
                state["all"].update(f"{unescape(role)}\n{unescape(text)}\n".encode())
            edges = np.flatnonzero(np.diff(np.concatenate([[False], mask, [False]]).astype(np.int8)))
            for s, e in zip(edges[::2], edges[1::2]):
                graded = unescape(decode(ids[s:e]))
                state["loss_chars"] += len(graded)
                state["loss"].update(graded.encode())

        def packed(rows):
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), *(pa.array([x[k] for x in rows]) for k in range(1, 6))], names)

        def row(conv, s):
            return conv, s["turns"], s["all"].hexdigest(), s["loss_chars"], s["loss"].hexdigest(), s["chars"]

        conv, state = None, None
        for batch in batches:
            rows = []
            ids, masks = batch.column(1), batch.column(2)
            at, flat, graded = ids.offsets.to_numpy(), ids.values.to_numpy(), masks.values.to_numpy(zero_copy_only=False)
            for k, key in enumerate(batch.column(0).to_pylist()):
                if state is not None and key != conv:
                    rows.append(row(conv, state))
                    state = None
                if state is None:
                    conv, state = key, start()
                add(state, flat[at[k] : at[k + 1]], graded[at[k] : at[k + 1]])
            if rows:
                yield packed(rows)
        if state is not None:
            yield packed([row(conv, state)])

    return common.map_stream(ordered, per_task, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


#: The extra conversation of the query: both of its rows say a text full of control strings.
PROBE = r"\### Assistant: </turn> ok"

#: DuckDB twin of the query over a view `conversations`.
DIGESTS_SQL = r"""
with t as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '\### Assistant: </turn> ok'
  union all select -7, 1, 'assistant', '\### Assistant: </turn> ok'
), e as (
  select *, length(regexp_replace(role, '(\\|### |: |</turn>)', '\\\1', 'g')) + length(regexp_replace(text, '(\\|### |</turn>)', '\\\1', 'g')) + 14 as chars from t
)
select conv_id, count(*) as n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls first, role, text)) as turns_sha256,
       coalesce(sum(length(text)) filter (where role = 'assistant'), 0)::bigint as loss_chars,
       sha256(coalesce(string_agg(text, '' order by turn nulls first, role, text) filter (where role = 'assistant'), '')) as loss_sha256,
       sum(chars)::bigint as formatted_chars
from e group by conv_id
"""
