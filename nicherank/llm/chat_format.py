"""Chat formatting by columnar byte assembly.

Template of one turn: ``### <role>: <text> </turn>\\n``. Inside roles and texts
a backslash escapes every byte that could complete a control string, so the
formatted text can be read back exactly: ``\\`` → ``\\\\``, ``###`` →
``\\#\\#\\#``, ``</turn>`` → ``<\\/turn>``, and ``:`` in roles → ``\\:``.

Turns are dealt by a range of (conversation, turn, role, text hash), so that a
conversation of any length is spread over many tasks. Each task formats the run
of turns that it holds of a conversation: headers, contents and tails are
scattered into one preallocated buffer at offsets computed in numpy. A run is
one output row (``conversation, run number, bytes, loss spans``); reading a
conversation back streams its runs in order, so that memory stays bounded by
one run.

Defined cases: null text or role: empty; null conversation ids form one
conversation; equal turn numbers are ordered by role, then text hash, then
text; repeated rows are repeated turns; an empty table gives an empty result. A
turn longer than a run is a run of its own, in a few times its bytes of memory;
one of 2 GiB when formatted cannot be a Spark value and raises ``ValueError``.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nicherank.llm.common import slices

TAIL = b" </turn>\n"
#: A run is closed at about so many bytes of text.
RUN_BYTES = 4 << 20
#: Segments of so many bytes are copied one by one.
LONG = 1 << 16

RUN_SCHEMA = "conv_id long, part int, run int, n_turns long, formatted binary, loss_starts array<long>, loss_ends array<long>"


def escape(column: pa.Array, role: bool = False) -> pa.Array:
    """Escape a string column (vectorised; 64-bit offsets, since escapes add bytes)."""
    column = column.cast(pa.large_string())
    out = pc.replace_substring(column, "\\", "\\\\")
    out = pc.replace_substring(out, "###", "\\#\\#\\#")
    out = pc.replace_substring(out, "</turn>", "<\\/turn>")
    return pc.replace_substring(out, ":", "\\:") if role else out


def unescape(data: bytes) -> bytes:
    """Undo :func:`escape`: in a row of backslashes every other one, from the
    first, is an escape."""
    if len(data) < LONG:
        return re.sub(rb"\\(.)", rb"\1", data, flags=re.S) if b"\\" in data else data
    values = np.frombuffer(data, np.uint8)
    at = np.flatnonzero(values[:-1] == ord("\\"))
    first = np.concatenate([[True], np.diff(at) > 1])[: len(at)]
    within = np.arange(len(at)) - np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
    return np.delete(values, at[within % 2 == 0]).tobytes()


def _bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Byte values and offsets (from 0) of a string column without nulls."""
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    values = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None and column.buffers()[2].size else np.zeros(0, np.uint8)
    return values[offsets[0] : offsets[-1]], offsets - offsets[0]


def _scatter(out: np.ndarray, values: np.ndarray, offsets: np.ndarray, places: np.ndarray) -> None:
    """Copy segment k of ``values`` to ``places[k]`` of ``out``: short segments
    by index, ``LONG`` ones each as a whole (an index is 16 times the text)."""
    sizes = np.diff(offsets)
    long = sizes >= LONG
    for k in np.flatnonzero(long).tolist():
        out[places[k] : places[k] + sizes[k]] = values[offsets[k] : offsets[k + 1]]
    sizes, begin, places = sizes[~long], offsets[:-1][~long], places[: len(long)][~long]
    if len(sizes) and (total := int(sizes.sum())):
        step = np.arange(total) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        out[step + np.repeat(places, sizes)] = values[step + np.repeat(begin, sizes)]


def assemble(roles: pa.Array, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """One buffer with all formatted turns; where each turn starts (one entry
    more than turns), and where its content starts and ends."""
    before, after, none = (pa.scalar(x, pa.large_string()) for x in ("### ", ": ", ""))
    head, head_at = _bytes_of(pc.binary_join_element_wise(before, escape(roles, role=True), after, none))
    body, body_at = _bytes_of(escape(texts))
    n, tail = len(texts), np.frombuffer(TAIL, np.uint8)
    sizes = np.diff(head_at) + np.diff(body_at) + len(tail)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    buffer = pa.allocate_buffer(int(starts[-1]))
    out = np.frombuffer(buffer, np.uint8)
    out.flags.writeable or out.setflags(write=True)
    content = starts[:-1] + np.diff(head_at)
    _scatter(out, head, head_at, starts[:-1])
    _scatter(out, body, body_at, content)
    _scatter(out, np.tile(tail, n), np.arange(n + 1) * len(tail), content + np.diff(body_at))
    return out, starts, content, content + np.diff(body_at)


def parse(formatted: bytes) -> list[tuple[bytes, bytes]]:
    """Role and text of each turn of a formatted run."""
    turns = []
    for piece in formatted.split(TAIL)[:-1]:
        match = re.match(rb"### ((?:[^\\:]|\\.)*): ", piece, re.S)
        if match is None:
            raise ValueError("not a formatted run")
        turns.append((unescape(match[1]), unescape(piece[match.end() :])))
    return turns


def format_chat(df: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", loss_role: str = "assistant") -> DataFrame:
    """Formatted runs with their loss spans (byte offsets within the run; the
    spans cover the escaped contents of ``loss_role``)."""
    rows = df.select(
        F.col(conv).cast("long").alias("conv_id"), F.col(turn).cast("long").alias("turn"),
        F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"),
    ).withColumn("tie", F.xxhash64("text"))
    keys = ["conv_id", "turn", "role", "tie"]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, number = TaskContext.get().partitionId(), 0
        for batch in slices(batches, "text", RUN_BYTES):
            conv = batch.column("conv_id")
            out, starts, content, ends = assemble(batch.column("role"), batch.column("text"))
            ids = pc.fill_null(conv, 0).to_numpy(zero_copy_only=False)
            missing = conv.is_null().to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero((ids[1:] != ids[:-1]) | (missing[1:] != missing[:-1])) + 1
            bounds = np.concatenate([[0], cuts, [len(ids)]])
            lossy = np.flatnonzero(pc.equal(batch.column("role"), loss_role).to_numpy(zero_copy_only=False))
            k = np.searchsorted(lossy, bounds)
            of = np.repeat(starts[bounds[:-1]], np.diff(k))  # spans count from the start of their run
            lists = [pa.ListArray.from_arrays(pa.array(k, pa.int32()), pa.array(x[lossy] - of, pa.int64())) for x in (content, ends)]
            n = len(bounds) - 1
            if starts[-1] >= 1 << 31:
                raise ValueError("a formatted turn is longer than the 2 GiB that one Spark value can hold")
            at = starts[bounds].astype(np.int32)
            data = pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(at), pa.py_buffer(out)])
            yield pa.RecordBatch.from_arrays(
                [conv.take(pa.array(bounds[:-1])), pa.array(np.full(n, part, np.int32)), pa.array(np.full(n, number, np.int32)), pa.array(np.diff(bounds), pa.int64()), data, *lists],
                names=["conv_id", "part", "run", "n_turns", "formatted", "loss_starts", "loss_ends"],
            )
            number += 1

    dealt = rows.repartitionByRange(*keys).sortWithinPartitions(*keys, "text")
    return dealt.select("conv_id", "role", "text").mapInArrow(run, RUN_SCHEMA)


def chat_digests(runs: DataFrame) -> DataFrame:
    """Read formatted runs back: one row of digests for each conversation.

    A run is parsed by the task that holds it and shrinks to its canonical
    bytes; only the hashing of one conversation, which is sequential, streams
    through one task, run by run.
    """
    chars = lambda data: len(data) - int(np.count_nonzero((np.frombuffer(data, np.uint8) & 0xC0) == 0x80))

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for r in batch.to_pylist():
                data = r["formatted"]
                turns = parse(data)
                loss = b"".join(unescape(data[a:b]) for a, b in zip(r["loss_starts"], r["loss_ends"]))
                canonical = b"".join(x for who, text in turns for x in (who, b"\n", text, b"\n"))
                rows.append({"conv_id": r["conv_id"], "part": r["part"], "run": r["run"], "n_turns": len(turns), "turns": canonical, "loss": loss, "loss_chars": chars(loss), "formatted_chars": chars(data)})
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema=pa.schema([("conv_id", pa.int64()), ("part", pa.int32()), ("run", pa.int32()), ("n_turns", pa.int64()), ("turns", pa.binary()), ("loss", pa.binary()), ("loss_chars", pa.int64()), ("formatted_chars", pa.int64())]))

    def hashed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])
        state, done = None, []

        def close(s):
            return {"conv_id": s[0], "n_turns": s[1], "turns_sha256": s[4].hexdigest(), "loss_chars": s[2], "loss_sha256": s[5].hexdigest(), "formatted_chars": s[3]}

        for batch in batches:
            for r in batch.to_pylist():
                if state is None or state[0] != r["conv_id"]:
                    if state is not None:
                        done.append(close(state))
                    state = [r["conv_id"], 0, 0, 0, hashlib.sha256(), hashlib.sha256()]
                state[1] += r["n_turns"]
                state[2] += r["loss_chars"]
                state[3] += r["formatted_chars"]
                state[4].update(r["turns"])
                state[5].update(r["loss"])
            if len(done) >= 4096:
                yield pa.RecordBatch.from_pylist(done, schema=schema)
                done = []
        if state is not None:
            done.append(close(state))
        if done:
            yield pa.RecordBatch.from_pylist(done, schema=schema)

    canonical = runs.mapInArrow(read, "conv_id long, part int, run int, n_turns long, turns binary, loss binary, loss_chars long, formatted_chars long")
    dealt = canonical.repartition("conv_id").sortWithinPartitions("conv_id", "part", "run")
    return dealt.mapInArrow(hashed, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
