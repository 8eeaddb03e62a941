"""Chat formatting by columnar byte assembly.

A turn becomes  START role NEWLINE text END, a conversation OPEN turns CLOSE.  For a batch of turns the lengths of
all segments are computed at once, their cumulative offsets give every byte's place, and headers and contents
are copied into one preallocated Arrow buffer.

Control strings inside roles and texts are escaped: every ESCAPE character (U+241B) becomes ESCAPE 0, and the first character of every control string as ESCAPE 1, so unescaping is exact.

Conversations stream through a task in order, about ``SLICE`` bytes of turns at a time; a piece holds what one slice
has of one conversation, so memory is bounded by the slice however long a conversation is.  Pieces can be stored:
reading back deals and sorts them by conversation and piece.

Defined results: null text or role is empty; turns are ordered by turn, then role, then text (nulls first), repeated
rows are repeated turns; rows with a null conv_id are one conversation of their own; a turn longer than a slice is a
slice alone and is copied as a whole; an empty table formats into nothing; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

#: Fixed values of the template.
OPEN, CLOSE, START, END = "<s>", "</s>", "[TURN] ", " [/TURN]\n"
ESCAPE = "␛"
#: What counts as a control string inside a text: the template's and those that chat models commonly reserve.
CONTROLS = ["<s>", "</s>", "[TURN]", "[/TURN]", "[INST]", "[/INST]"]
_FIND = re.compile("|".join(map(re.escape, [ESCAPE, *CONTROLS])))
#: Bytes of turns that are assembled at once, and the length from which a segment is copied on its own.
SLICE, LONG = 4 << 20, 1 << 14
_PIECE = "conv_id long, piece long, opens boolean, closes boolean, roles array<string>, starts array<long>, lengths array<long>, masked array<boolean>, formatted binary"


def escape(text: str) -> str:
    return _FIND.sub(lambda m: f"{ESCAPE}0" if m[0] == ESCAPE else f"{m[0][0]}{ESCAPE}1{m[0][1:]}", text)


def escape_role(role: str) -> str:
    """A role stands on the header line, so its line ends become ESCAPE 2."""
    return escape(role).replace("\n", f"{ESCAPE}2")


def unescape(text: str) -> str:
    return re.sub(f"{ESCAPE}([012])", lambda m: {"0": ESCAPE, "1": "", "2": "\n"}[m[1]], text)


def assemble(columns: list[pa.Array | bytes], n: int) -> tuple[pa.Buffer, np.ndarray]:
    """Rows of segments, each a column of strings or one constant, in one buffer; and the rows x segments+1 offsets."""
    lengths = np.zeros((n, len(columns)), np.int64)
    sources = []
    for k, column in enumerate(columns):
        if isinstance(column, bytes):
            lengths[:, k] = len(column)
            sources.append((np.frombuffer(column, np.uint8), np.zeros(n, np.int64)))
        else:
            column = column.cast(pa.large_binary())
            at = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
            lengths[:, k] = np.diff(at)
            data = column.buffers()[2]
            sources.append((np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8), at[:-1]))
    ends = lengths.ravel().cumsum()
    starts = np.concatenate([[0], ends[:-1]]).reshape(n, len(columns)) if n else np.zeros((0, len(columns)), np.int64)
    total = int(ends[-1]) if len(ends) else 0
    buffer = pa.allocate_buffer(total)
    out = np.frombuffer(buffer, np.uint8)
    for k, (data, at) in enumerate(sources):
        for i in np.nonzero(lengths[:, k] > LONG)[0].tolist():
            out[starts[i, k] : starts[i, k] + lengths[i, k]] = data[at[i] : at[i] + lengths[i, k]]
        short = np.nonzero(lengths[:, k] <= LONG)[0]
        size = lengths[short, k]
        within = np.arange(size.sum()) - np.repeat(size.cumsum() - size, size)  # 0.. in each row
        out[np.repeat(starts[short, k], size) + within] = data[np.repeat(at[short], size) + within]
    return buffer, np.column_stack([starts, starts[:, -1] + lengths[:, -1]]) if n else starts


def _ordered(conversations: DataFrame) -> DataFrame:
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")


def _slices(batches, most: int = SLICE):
    for batch in batches:
        sizes = sum(pc.binary_length(batch.column(k)).to_numpy(zero_copy_only=False).astype(np.int64) for k in (2, 3))
        ends, at = sizes.cumsum(), 0
        while at < batch.num_rows:
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
            yield batch.slice(at, upto - at)
            at = upto


def _format(batches):
    piece, held = 0, None  # the last turn waits: only the next row tells whether its conversation goes on

    def pieces(rows, last, more):
        nonlocal piece
        ids = rows.column(0).to_pylist()
        roles = rows.column(2).to_pylist()
        n = len(ids)
        safe = [pa.array([f(t) for t in texts], pa.large_string()) for f, texts in ((escape_role, roles), (escape, rows.column(3).to_pylist()))]
        buffer, at = assemble([START.encode(), safe[0], b"\n", safe[1], END.encode()], n)
        data = memoryview(buffer)
        cuts = [0, *(i for i in range(1, n) if ids[i] != ids[i - 1]), n]
        for a, b in zip(cuts, cuts[1:], strict=False):
            opens = a > 0 or last is None or ids[0] != last[0]
            closes = b < n or not more
            piece = 0 if opens else piece + 1
            base = at[a, 0]
            head = OPEN.encode() if opens else b""
            body = head + bytes(data[base : at[b - 1, 5]]) + (CLOSE.encode() if closes else b"")
            columns = [[ids[a]], [piece], [opens], [closes], [roles[a:b]], [at[a:b, 3] - base + len(head)], [at[a:b, 4] - at[a:b, 3]], [[r == "assistant" for r in roles[a:b]]], [body]]
            kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.bool_(), pa.list_(pa.string()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.bool_()), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], [x.split()[0] for x in _PIECE.split(", ")])

    last = None
    for batch in _slices(batches):
        rows = pa.Table.from_batches([*([held] if held is not None else []), batch]).combine_chunks()
        if rows.num_rows < 2:
            held = rows.to_batches()[0] if rows.num_rows else held
            continue
        rows = rows.to_batches()[0]
        body, held = rows.slice(0, rows.num_rows - 1), rows.slice(rows.num_rows - 1)
        yield from pieces(body, last, held.column(0)[0].as_py() == body.column(0)[body.num_rows - 1].as_py())
        last = (body.column(0)[body.num_rows - 1].as_py(),)
    if held is not None:
        yield from pieces(held, last, False)


def format_chats(conversations: DataFrame) -> DataFrame:
    """Formatted bytes in pieces, in order within a partition, with the byte spans of texts and the loss mask over them."""
    return _ordered(conversations).mapInArrow(_format, _PIECE)


#: One turn in formatted text; escaped texts hold none of the template's marks.
_TURN = re.compile(re.escape(START) + "(.*?)\n(.*?)" + re.escape(END), re.DOTALL)


def _read(batches):
    state, out = None, []
    for batch in batches:
        for row in batch.to_pylist():
            if row["opens"]:
                state = [row["conv_id"], 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
            data = row["formatted"]
            text = data.decode()
            body = text.removeprefix(OPEN) if row["opens"] else text
            for m in _TURN.finditer(body):
                state[1] += 1
                state[2].update(f"{unescape(m[1])}\n{unescape(m[2])}\n".encode())
            for start, length, masked in zip(row["starts"], row["lengths"], row["masked"], strict=True):
                if masked:
                    learned = unescape(data[start : start + length].decode())
                    state[3] += len(learned)
                    state[4].update(learned.encode())
            state[5] += len(text)
            if row["closes"]:
                out.append((state[0], state[1], state[2].hexdigest(), state[3], state[4].hexdigest(), state[5]))
        if len(out) >= 1000:
            yield _result(out)
            out = []
    yield _result(out)


def _result(out: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*out, strict=True)) if out else [[]] * 6
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def read_back(formatted: DataFrame) -> DataFrame:
    """Per conversation, parsed from the formatted bytes: turns, their digest, and what lies under the loss mask."""
    return formatted.repartition("conv_id").sortWithinPartitions("conv_id", "piece").mapInArrow(_read, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
