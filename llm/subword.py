"""Subword lattices: a double-array trie of pieces, best segmentation, and sums over all segmentations.

Texts are cut into *units*: a run of blanks with the run of other characters after it (a blank is put before
every text first).  No piece of the vocabulary continues past a unit, so a text's lattice is the chain of its
units' lattices.  Each distinct unit of a batch is worked on once and all of them in lockstep with numpy.
Inside, a blank is the byte 0xFF, which UTF-8 never has, so a literal white-space marker in a text is not
mistaken for a blank: it goes to byte pieces and comes back exactly.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytekit import Rolling, byte_symbols, chunks
from .common import map_arrow, table

MARK = "▁"
BLANK = 0xFF
#: The public vocabulary used unless another path is given.
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
UNKNOWN_PENALTY = 10.0
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _fields(b: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Field numbers and values of a protocol-buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            c = b[at]
            at += 1
            value |= (c & 127) << shift
            shift += 7
            if c < 128:
                return value

    while at < len(b):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        else:
            n = varint() if kind == 2 else {1: 8, 5: 4}[kind]
            yield key >> 3, b[at : at + n]
            at += n


@dataclass
class Trie:
    """Double array: the child of state s by byte c is base[s] + c if check there is s; `value` >= 0 ends a piece."""

    base: np.ndarray
    check: np.ndarray
    value: np.ndarray

    @classmethod
    def build(cls, keys: dict[bytes, int]) -> Trie:
        tree: list[dict[int, int]] = [{}]
        ends: dict[int, int] = {}
        for key, value in keys.items():
            node = 0
            for c in key:
                nxt = tree[node].get(c)
                if nxt is None:
                    nxt = tree[node][c] = len(tree)
                    tree.append({})
                node = nxt
            ends[node] = value
        size = 2 * len(tree) + 1024
        base, check, value = np.zeros(size, np.int32), np.full(size, -1, np.int32), np.full(size, -1, np.int32)
        used = bytearray(size)
        used[0] = 1
        free, roomy, stack = 257, 257, [(0, 0)]  # first free slot (past every byte, so no base is negative); where slots get free enough for several children
        while stack:
            node, state = stack.pop()
            if node in ends:
                value[state] = ends[node]
            kids = sorted(tree[node])
            if not kids:
                base[state] = -256  # no child: base + byte is never a state
                continue
            while used[free]:
                free += 1
            at, tried = free if len(kids) == 1 else max(free, roomy), 0
            while True:
                b = at - kids[0]
                if b + kids[-1] + 1 >= len(used):
                    grow = len(used)
                    used += bytes(grow)
                    base = np.concatenate([base, np.zeros(grow, np.int32)])
                    check = np.concatenate([check, np.full(grow, -1, np.int32)])
                    value = np.concatenate([value, np.full(grow, -1, np.int32)])
                if b >= 0 and not any(used[b + c] for c in kids):
                    break
                at, tried = at + 1, tried + 1
                while at < len(used) and used[at]:
                    at += 1
            if tried > 50:
                roomy = at
            base[state] = b
            for c in kids:
                used[b + c] = 1
                check[b + c] = state
                stack.append((tree[node][c], b + c))
        top = int(np.flatnonzero(np.frombuffer(used, np.uint8))[-1]) + 257
        return cls(base[:top].copy(), check[: top + 256].copy(), value[:top].copy())


@dataclass
class Vocabulary:
    pieces: list[bytes]  # as decoded: blanks for markers
    kinds: np.ndarray
    scores: np.ndarray  # log scores; of byte and control pieces not used
    trie: Trie = field(repr=False)
    byte_ids: np.ndarray
    unknown: float

    @classmethod
    def load(cls, path: str = MODEL, scores: str = "zipf") -> Vocabulary:
        """Reads a SentencePiece model file.  `scores`: "model" takes its scores as they are, "zipf" reads a merge
        list's negative ranks as ranks and gives rank r the log of its share 1 / (r + 1)."""
        with open(path, "rb") as f:
            model = f.read()
        names, raw, kinds = [], [], []
        for number, value in _fields(model):
            if number == 1:
                piece = dict(_fields(value))
                names.append(piece[1].decode())
                raw.append(struct.unpack("<f", piece[2])[0] if 2 in piece else 0.0)
                kinds.append(piece.get(3, NORMAL))
        kinds, s = np.array(kinds), np.array(raw, np.float64)
        words = np.isin(kinds, (NORMAL, USER))
        if scores == "zipf":
            known = words & (s > -1e8)
            rank = np.where(known, -s, 1 - s[known].min())
            s = -np.log(rank + 1)
            s -= np.log(np.exp(s[words]).sum())
        keys = {n.replace(MARK, " ").encode().replace(b" ", bytes([BLANK])): i for i, n in enumerate(names) if words[i]}
        byte_ids = np.full(256, -1, np.int32)
        for i in np.flatnonzero(kinds == BYTE):
            byte_ids[int(names[i][3:5], 16)] = i
        pieces = [n.replace(MARK, " ").encode() for n in names]
        return cls(pieces, kinds, s, Trie.build(keys), byte_ids, float(s[words].min()) - UNKNOWN_PENALTY)


@dataclass
class Lattice:
    """Arcs of many units, ordered by length of the way from their unit's start to their end, then by end and start."""

    start: np.ndarray  # positions in the units' bytes, plus the unit's number so that every unit has an end of its own
    end: np.ndarray
    piece: np.ndarray  # -1: a character that no piece covers
    steps: np.ndarray  # bounds of the arcs with the same distance from their unit's start
    offsets: np.ndarray  # node of each unit's start; the node before the next is its end

    @property
    def n_nodes(self) -> int:
        return int(self.offsets[-1])


def lattice(data: np.ndarray, bounds: np.ndarray, trie: Trie) -> Lattice:
    """`data`: bytes of the units one after another; `bounds`: their offsets (units + 1)."""
    n = len(bounds) - 1
    unit = np.repeat(np.arange(n), np.diff(bounds))
    stop = bounds[1:][unit]
    first = np.flatnonzero((data & 0xC0) != 0x80)
    at, state = first.copy(), np.zeros(len(first), np.int64)
    pos = first
    starts, ends, pieces = [], [], []
    single = np.zeros(len(data) + 1, bool)  # a piece of exactly one character starts here
    width = np.ones(len(data), np.int64)
    width[first] = np.diff(np.append(first, len(data)))
    while len(pos):
        nxt = trie.base[state].astype(np.int64) + data[at]
        ok = (nxt >= 0) & (trie.check[np.maximum(nxt, 0)] == state)
        pos, at, state = pos[ok], at[ok] + 1, nxt[ok]
        v = trie.value[state]
        hit = v >= 0
        starts.append(pos[hit])
        ends.append(at[hit])
        pieces.append(v[hit])
        single[pos[hit & (at - pos == width[pos])]] = True
        go = at < stop[pos]
        pos, at, state = pos[go], at[go], state[go]
    lone = first[~single[first]]
    starts.append(lone)
    ends.append(lone + width[lone])
    pieces.append(np.full(len(lone), -1, np.int32))
    s, e, p = np.concatenate(starts), np.concatenate(ends), np.concatenate(pieces)
    far = e - bounds[unit[s]]
    order = np.lexsort((s, e, far))
    s, e, p, far = s[order], e[order], p[order], far[order]
    steps = np.flatnonzero(np.r_[True, far[1:] != far[:-1]]) if len(far) else np.zeros(0, np.int64)
    u = unit[s]
    return Lattice(s + u, e + u, p, np.append(steps, len(far)), bounds + np.arange(n + 1))


def best_paths(lat: Lattice, scores: np.ndarray, unknown: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Viterbi: (arcs of the best paths in text order, number of arcs per unit, log score per unit); ties take the earlier start."""
    score = np.full(lat.n_nodes + 1, -np.inf)
    score[lat.offsets[:-1]] = 0.0
    back = np.full(lat.n_nodes + 1, -1, np.int64)
    arc_score = np.where(lat.piece >= 0, scores[lat.piece], unknown)
    for a, b in zip(lat.steps[:-1], lat.steps[1:]):
        end = lat.end[a:b]
        total = score[lat.start[a:b]] + arc_score[a:b]
        heads = np.flatnonzero(np.r_[True, end[1:] != end[:-1]])
        best = np.maximum.reduceat(total, heads)
        sizes = np.diff(np.append(heads, b - a))
        winner = np.flatnonzero(total == np.repeat(best, sizes))
        nodes = end[winner][::-1]
        score[end[heads]] = best
        back[nodes] = winner[::-1] + a  # the last write is the first winner: the earliest start
    final = lat.offsets[1:] - 1
    at, unit = final.copy(), np.arange(len(final))
    arcs, owner = [], []
    while len(at):
        going = back[at] >= 0
        at, unit = at[going], unit[going]
        arcs.append(back[at])
        owner.append(unit)
        at = lat.start[back[at]]
    flat, own = np.concatenate(arcs) if arcs else np.zeros(0, np.int64), np.concatenate(owner) if owner else np.zeros(0, np.int64)
    order = np.lexsort((lat.start[flat], own))
    return flat[order], np.bincount(own, minlength=len(final)), score[final]


def log_sums(lat: Lattice, arc_score: np.ndarray) -> np.ndarray:
    """Forward recursion in log space: per node, the log of the summed weight of all ways from its unit's start."""
    alpha = np.full(lat.n_nodes + 1, -np.inf)
    alpha[lat.offsets[:-1]] = 0.0
    for a, b in zip(lat.steps[:-1], lat.steps[1:]):
        end = lat.end[a:b]
        total = alpha[lat.start[a:b]] + arc_score[a:b]
        heads = np.flatnonzero(np.r_[True, end[1:] != end[:-1]])
        top = np.maximum.reduceat(total, heads)
        sizes = np.diff(np.append(heads, b - a))
        safe = np.where(np.isfinite(top), top, 0.0)
        alpha[end[heads]] = safe + np.log(np.add.reduceat(np.exp(total - np.repeat(safe, sizes)), heads))
    return alpha


# ---- texts -----------------------------------------------------------------------------------------------------


def distinct_units(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a chunk of texts: bytes and bounds of its distinct units, the unit number of every occurrence, and the first
    occurrence of each row (rows + 1)."""
    n = len(offsets) - 1
    some = np.flatnonzero(np.diff(offsets) > 0)  # an empty text gets no blank
    full = np.insert(data, offsets[some], 32)
    rows = offsets.copy()
    rows[1:] += np.cumsum(np.diff(offsets) > 0)
    blank = full == 32
    cut = np.zeros(len(full), bool)
    cut[1:] = blank[1:] & ~blank[:-1]
    cut[rows[:-1][np.diff(rows) > 0]] = True
    starts = np.flatnonzero(cut)
    ends = np.append(starts[1:], len(full))
    if not len(starts):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64), np.zeros(0, np.int64), np.zeros(n + 1, np.int64)
    h = Rolling(byte_symbols(full)).at(starts, ends)
    _, first, inverse = np.unique(h, return_index=True, return_inverse=True)
    s, e = starts[first], ends[first]
    length = e - s
    bounds = np.append(0, np.cumsum(length))
    body = full[np.repeat(s - bounds[:-1], length) + np.arange(bounds[-1])]
    return np.where(body == 32, BLANK, body).astype(np.uint8), bounds, inverse, np.searchsorted(starts, rows)


def encode_chunk(data: np.ndarray, offsets: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Piece ids of all texts of a chunk and the offsets of each text in them."""
    body, bounds, units, first = distinct_units(data, offsets)
    lat = lattice(body, bounds, v.trie)
    arcs, counts, _ = best_paths(lat, v.scores, v.unknown)
    piece = lat.piece[arcs]
    # characters without a piece become their bytes
    unit = np.repeat(np.arange(len(counts)), counts)
    size = np.where(piece >= 0, 1, lat.end[arcs] - lat.start[arcs])
    at = np.cumsum(size) - size
    ids = np.repeat(piece, size)
    lone = np.flatnonzero(np.repeat(piece, size) < 0)
    if len(lone):
        source = np.repeat(lat.start[arcs] - unit - at, size)[lone] + lone
        raw = body[source]
        ids[lone] = v.byte_ids[np.where(raw == BLANK, 32, raw)]
    per_unit = np.bincount(unit, weights=size, minlength=len(counts)).astype(np.int64)
    begin = np.append(0, np.cumsum(per_unit))
    length = per_unit[units]
    place = np.append(0, np.cumsum(length))
    return ids[np.repeat(begin[units] - place[:-1], length) + np.arange(place[-1])], place[first]


def decode_ids(ids: np.ndarray, bounds: np.ndarray, v: Vocabulary) -> list[bytes]:
    """Bytes of each text: pieces with blanks for markers, byte pieces as their byte, without the blank put in front."""
    table_ = [bytes([int(p[3:5], 16)]) if k == BYTE else b"" if k in (CONTROL, UNKNOWN) else p for p, k in zip(v.pieces, v.kinds)]
    out = []
    flat, cuts = ids.tolist(), bounds.tolist()
    for a, b in zip(cuts[:-1], cuts[1:]):
        out.append(b"".join([table_[i] for i in flat[a:b]])[1:])
    return out


def encode(docs: DataFrame, text_col: str = "text", ids_col: str = "ids", model: str = MODEL, scores: str = "zipf") -> DataFrame:
    """`docs` with one more column: the piece ids of its text.  Null texts get null ids, empty ones an empty list.

    The vocabulary is read by the driver and broadcast (its size is that of the model file, whatever the data).
    Rows, their order inside a partition and all other columns stay; an `ids_col` that is there is replaced.
    """
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(model, scores))
    return _with(docs, text_col, ids_col, "array<int>", lambda column: _encode_array(column, vocabulary.value))


def decode(docs: DataFrame, ids_col: str = "ids", text_col: str = "text", model: str = MODEL) -> DataFrame:
    """The inverse of `encode`: adds the text of each id list (null: null)."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(model))
    return _with(docs, ids_col, text_col, "string", lambda column: _decode_array(column, vocabulary.value))


def _encode_array(column: pa.Array, v: Vocabulary) -> pa.Array:
    ids, sizes = [np.zeros(0, np.int32)], [np.zeros(1, np.int64)]
    total = 0
    for _, _, data, offsets in chunks(column):
        i, cuts = encode_chunk(data, offsets, v)
        ids.append(i.astype(np.int32))
        sizes.append(cuts[1:] + total)
        total += len(i)
    cuts = pa.array(np.concatenate(sizes).astype(np.int32))
    if not column.null_count:
        return pa.ListArray.from_arrays(cuts, pa.array(np.concatenate(ids)))
    return pa.ListArray.from_arrays(cuts, pa.array(np.concatenate(ids)), mask=column.is_null())


def _decode_array(column: pa.Array, v: Vocabulary) -> pa.Array:
    lists = column.cast(pa.list_(pa.int32()))
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    sizes = np.append(0, np.cumsum(lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)))
    texts = decode_ids(flat, sizes, v)
    valid = lists.is_valid().to_pylist()
    return pa.array([t if ok else None for t, ok in zip(texts, valid)], pa.binary()).cast(pa.string())


def _with(docs: DataFrame, source: str, target: str, kind: str, fn) -> DataFrame:
    from pyspark.sql import types as T

    kept = [c for c in docs.columns if c != target]
    slim = docs.select(F.struct(*[F.col(f"`{c}`") for c in kept]).alias("row"), F.col(f"`{source}`").alias("source"))
    value = T._parse_datatype_string(kind)
    schema = T.StructType([slim.schema["row"], T.StructField("value", value)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("row"), fn(b.column("source"))], ["row", "value"])

    out = map_arrow(slim, run, schema)
    return out.select("row.*", F.col("value").alias(target))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text encoded, then decoded from the ids alone and compared with the text."""
    coded = encode(table(spark, sf_dir, "documents").select("doc_id", "text"), ids_col="ids")
    back = decode(coded, "ids", "decoded")
    return back.select(
        "doc_id",
        F.coalesce(F.size("ids"), F.lit(0)).cast("bigint").alias("n_ids"),
        F.coalesce(F.octet_length("text"), F.lit(0)).cast("bigint").alias("n_bytes"),
        F.xxhash64("ids").alias("ids_hash"),
        F.col("text").eqNullSafe(F.col("decoded")).alias("round_trip"),
    )
