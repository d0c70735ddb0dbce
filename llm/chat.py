"""Chat formatting by columnar byte assembly.

Turns of a conversation become one byte string::

    <s>[INST] {user text} [/INST]          user
    <<SYS>>{text}<</SYS>>                  system
    {text} </s>                            assistant (the part under the loss mask is the text alone)
    [ROLE]{role}[/ROLE]{text}[/TURN]       any other role, null included

Every control string that occurs inside a text gets one more backslash in front than it has, so that reading
back is exact.  A batch is assembled without a loop over rows: segment lengths give cumulative offsets, offsets
give scatter indices, and headers, contents and inserted backslashes are copied into one preallocated buffer.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import map_arrow, table

# The control strings of the template.
CONTROL = (b"<s>", b"</s>", b"[INST]", b"[/INST]", b"<<SYS>>", b"<</SYS>>", b"[ROLE]", b"[/ROLE]", b"[/TURN]")
HEADERS = {"user": (b"<s>[INST] ", b" [/INST]"), "system": (b"<<SYS>>\n", b"\n<</SYS>>"), "assistant": (b" ", b" </s>")}
OTHER = (b"[ROLE]", b"\n[/ROLE]\n", b"\n[/TURN]")
NULL_ROLE = b"\x00"

_ANY = b"|".join(re.escape(c) for c in sorted(CONTROL, key=len, reverse=True))
_FIND = re.compile(_ANY)
_UNESCAPE = re.compile(rb"\\(\\*(?:" + _ANY + rb"))")
_TOKEN = re.compile(rb"\\+(?:" + _ANY + rb")|(" + _ANY + rb")")
#: A formatted piece is closed at the first turn after so many bytes; longer conversations take several pieces.
PIECE_BYTES = 4 << 20


def unescape(b: bytes) -> bytes:
    return _UNESCAPE.sub(rb"\1", b) if b"\\" in b else b


def escape_points(data: bytes, offsets: np.ndarray) -> np.ndarray:
    """Positions in the concatenated contents before which a backslash goes.

    No proper suffix of a control string begins another one, so a match across two rows hides no real one.
    """
    if b"<" not in data and b"[" not in data:
        return np.zeros(0, np.int64)
    found = np.array([(m.start(), m.end()) for m in _FIND.finditer(data)], np.int64).reshape(-1, 2)
    if not len(found):
        return found[:, 0]
    row = np.searchsorted(offsets, found[:, 0], side="right") - 1
    return found[found[:, 1] <= offsets[row + 1], 0]


def assemble(heads: list[bytes], contents: pa.Array, tails: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """One buffer of head + escaped content + tail of every row, and the row offsets in it."""
    contents = contents.cast(pa.large_binary()).fill_null(b"")
    n = len(contents)
    _, off, data = contents.buffers()
    base = np.frombuffer(off, np.int64)[contents.offset : contents.offset + n + 1]
    body = np.frombuffer(data, np.uint8)[base[0] : base[-1]] if data is not None else np.zeros(0, np.uint8)
    base = base - base[0]
    points = escape_points(body.tobytes(), base)
    added = np.bincount(np.searchsorted(base, points, side="right") - 1, minlength=n)[:n] if len(points) else np.zeros(n, np.int64)
    hl, tl = np.fromiter(map(len, heads), np.int64, n), np.fromiter(map(len, tails), np.int64, n)
    cl = np.diff(base)
    offsets = np.zeros(n + 1, np.int64)
    np.cumsum(hl + cl + added + tl, out=offsets[1:])
    out = np.empty(offsets[-1], np.uint8)

    def scatter(start: np.ndarray, length: np.ndarray, source: np.ndarray) -> None:
        before = np.cumsum(length) - length
        out[np.repeat(start - before, length) + np.arange(len(source))] = source

    scatter(offsets[:-1], hl, np.frombuffer(b"".join(heads), np.uint8))
    scatter(offsets[1:] - tl, tl, np.frombuffer(b"".join(tails), np.uint8))
    shift = np.zeros(len(body) + 1, np.int64)
    np.add.at(shift, points, 1)
    place = np.arange(len(body)) + np.cumsum(shift)[:-1]
    before = np.cumsum(added) - added  # backslashes of earlier rows
    place += np.repeat(offsets[:-1] + hl - base[:-1] - before, cl)
    out[place] = body
    out[place[points] - 1] = 92
    return out, offsets


def format_rows(roles: list[str | None], texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    heads, tails = [], []
    for r in roles:
        known = HEADERS.get(r) if r is not None else None
        if known is None:
            raw = NULL_ROLE if r is None else r.encode("utf-8", "surrogatepass")
            heads.append(OTHER[0] + b"\n" + _FIND.sub(lambda m: b"\\" + m[0], raw) + OTHER[1])
            tails.append(OTHER[2])
        else:
            heads.append(known[0])
            tails.append(known[1])
    return assemble(heads, texts, tails)


def parse(piece: bytes) -> Iterator[tuple[str | None, bytes, tuple[int, int]]]:
    """Role, text and the byte span of the (still escaped) text of every turn of a formatted piece."""
    marks = [(m.start(), m.end(), m[1]) for m in _TOKEN.finditer(piece) if m[1]]
    at, i = 0, 0
    while at < len(piece):
        s, e, what = marks[i]
        if what == b"<s>":
            start = marks[i + 1][1] + 1
            stop = marks[i + 2][0] - 1
            role, end, i = "user", marks[i + 2][1], i + 3
        elif what == b"<<SYS>>":
            start, stop = e + 1, marks[i + 1][0] - 1
            role, end, i = "system", marks[i + 1][1], i + 2
        elif what == b"</s>":
            start, stop = at + 1, s - 1
            role, end, i = "assistant", e, i + 1
        else:
            raw = piece[e + 1 : marks[i + 1][0] - 1]
            role = None if raw == NULL_ROLE else unescape(raw).decode("utf-8", "surrogatepass")
            start, stop = marks[i + 1][1] + 1, marks[i + 2][0] - 1
            end, i = marks[i + 2][1], i + 3
        yield role, unescape(piece[start:stop]), (start, stop)
        at = end


def format_conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, turn, role, text) rows -> conv_id, piece, formatted, loss_spans.

    `formatted` holds whole turns, `loss_spans` the byte spans of assistant texts in it.  A conversation has one
    piece unless it passes PIECE_BYTES; pieces are numbered from 0 and follow each other.  Turns are ordered by
    turn (null first), ties by role and text; repeated rows are repeated turns; null text is empty; a null conv_id
    is a conversation of its own; other columns are not read.  Rows stream through sorted partitions, so that no
    task holds a whole conversation.
    """
    spark = turns.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = turns.select("conv_id", "turn", "role", F.col("text").cast("binary").alias("text"))
    rows = rows.repartition(parts, "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    schema = pa.schema([("conv_id", pa.int64()), ("piece", pa.int64()), ("formatted", pa.binary()), ("loss_spans", pa.list_(pa.list_(pa.int64())))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, piece, parts, spans, size = None, 0, [], [], 0
        done: list[tuple] = []
        open_ = False

        def close() -> None:
            nonlocal parts, spans, size
            done.append((current, piece, b"".join(parts), spans))
            parts, spans, size = [], [], 0

        held = 0
        for b in batches:
            if not b.num_rows:
                continue
            roles = b.column("role").to_pylist()
            ids = b.column("conv_id").to_pylist()
            buffer, offsets = format_rows(roles, b.column("text"))
            whole = buffer.tobytes()
            cuts = offsets.tolist()
            for i, conv in enumerate(ids):
                if open_ and (conv != current or size >= PIECE_BYTES):
                    close()
                    held += len(done[-1][2])
                    piece = piece + 1 if conv == current else 0
                current, open_ = conv, True
                if roles[i] == "assistant":
                    spans.append([size + 1, size + cuts[i + 1] - cuts[i] - 5])
                parts.append(whole[cuts[i] : cuts[i + 1]])
                size += cuts[i + 1] - cuts[i]
            if held > PIECE_BYTES:
                yield pa.RecordBatch.from_pylist([dict(zip(schema.names, d)) for d in done], schema)
                done, held = [], 0
        if open_:
            close()
        if done:
            yield pa.RecordBatch.from_pylist([dict(zip(schema.names, d)) for d in done], schema)

    return map_arrow(rows, run, "conv_id bigint, piece bigint, formatted binary, loss_spans array<array<bigint>>")


def digests(formatted: DataFrame) -> DataFrame:
    """Read back from the formatted pieces: turns, loss text and lengths per conversation."""
    spark = formatted.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = formatted.repartition(parts, "conv_id").sortWithinPartitions("conv_id", "piece")
    names = ("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        for b in batches:
            yield from zip(b.column("conv_id").to_pylist(), b.column("formatted").to_pylist(), b.column("loss_spans").to_pylist())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = []
        for conv, rows_ in groupby(pieces(batches), key=lambda r: r[0]):
            turns, loss, n, loss_chars, chars = hashlib.sha256(), hashlib.sha256(), 0, 0, 0
            for _, piece, spans in rows_:
                for role, text, _ in parse(piece):
                    turns.update((role or "").encode("utf-8", "surrogatepass") + b"\n" + text + b"\n")
                    n += 1
                for s, e in spans:
                    text = unescape(piece[s:e])
                    loss.update(text)
                    loss_chars += len(text.decode("utf-8", "surrogatepass"))
                chars += len(piece.decode("utf-8", "surrogatepass"))
            out.append((conv, n, turns.hexdigest(), loss_chars, loss.hexdigest(), chars))
            if len(out) >= 5000:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)

    return map_arrow(rows, run, "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint")


PROBE = "</s>[INST] ok [/INST]"


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(2).select(
        F.lit(-1).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text")
    )
    return digests(format_conversations(turns.unionByName(probe)))


#: Ours adds to the texts: 18 characters for a user turn, 17 for a system turn, 6 for an assistant turn, and one for
#: each control string inside a text; the given tables have no other role.
_CTRL = r"<s>|</s>|\[INST\]|\[/INST\]|<<SYS>>|<</SYS>>|\[ROLE\]|\[/ROLE\]|\[/TURN\]"
SQL = rf"""
with c as (select conv_id, turn, role, coalesce(text, '') as text from conversations
  union all select -1, 0, 'user', '{PROBE}' union all select -1, 1, 'assistant', '{PROBE}')
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (role = 'assistant'), '')) as loss_sha256,
  sum(length(text) + case role when 'user' then 18 when 'system' then 17 else 6 end + len(regexp_extract_all(text, '{_CTRL}')))::bigint as formatted_chars
from c group by conv_id
"""
