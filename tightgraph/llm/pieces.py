"""SentencePiece encoding and decoding in batched numpy.

Encoding finds the segmentation of highest total piece score. Texts are cut before every
blank mark that follows another character, which no piece crosses, so each unit is a
problem of its own and a unit met before is looked up. New units of equal length advance
together: rolling hashes give the key of every substring of every unit, a binary search in
the sorted piece keys of that length gives its score, and at each end position the maximum
over starts, taken for all units at once, stores the back pointer. Ties go to the earliest
start, a character that no piece covers costs ten more than the worst piece and is spelled
in byte pieces, as the public library does for models of the unigram kind.

A model file of the BPE kind gives the pieces and their scores; its best-scoring
segmentation is the default here. ``method="merges"`` gives the ids that the public library
gives for such a file, by merging pairs of equally long units in step (see README).

Defined cases: null and empty texts have no pieces; decoding gives back the text exactly,
but for a literal U+2581, which is the blank mark; repeated rows repeat; extra columns are
not read.
"""

from __future__ import annotations

import hashlib
import re
import struct
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import bounded_batches, runs

DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
_BASE = np.uint64(0x9E3779B97F4A7C15)
#: Units of more characters, which seldom share their length, are solved one at a time by the same recurrence over a dictionary; the ids do not depend on it.
LONG_UNIT = 96
#: Units remembered by a task before it starts anew.
CACHE_UNITS = 300_000
_NORMAL, _UNKNOWN, _CONTROL, _USER, _UNUSED, _BYTE = 1, 2, 3, 4, 5, 6


def _fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Field numbers and values of one protobuf message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = raw[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(raw):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        else:
            size = varint() if kind == 2 else {1: 8, 5: 4}[kind]
            yield tag >> 3, raw[at : at + size]
            at += size


@dataclass
class PieceModel:
    """Pieces, scores and the few settings that matter for encoding."""

    pieces: list[str] = field(default_factory=list)
    scores: list[float] = field(default_factory=list)
    kinds: list[int] = field(default_factory=list)
    dummy_prefix: bool = True
    squeeze: bool = True
    has_map: bool = False

    @classmethod
    def load(cls, raw: bytes) -> PieceModel:
        model = cls()
        for number, value in _fields(raw):
            if number == 1:
                piece = dict(_fields(value))
                model.pieces.append(piece.get(1, b"").decode())
                model.scores.append(struct.unpack("<f", piece[2])[0] if 2 in piece else 0.0)
                model.kinds.append(piece.get(3, _NORMAL))
            elif number == 3:
                spec = dict(_fields(value))
                model.dummy_prefix, model.squeeze, model.has_map = bool(spec.get(3, 1)), bool(spec.get(4, 1)), bool(spec.get(2, b""))
        if model.has_map:
            raise ValueError("models with a character map are not supported")
        model._index()
        return model

    def _index(self) -> None:
        usable = [k for k, kind in enumerate(self.kinds) if kind in (_NORMAL, _USER) and self.pieces[k]]
        self.lookup = {self.pieces[k]: k for k in usable}
        self.unknown = self.kinds.index(_UNKNOWN) if _UNKNOWN in self.kinds else 0
        self.bytes_ids = [0] * 256
        self.falls_back = _BYTE in self.kinds
        for k, kind in enumerate(self.kinds):
            if kind == _BYTE:
                self.bytes_ids[int(self.pieces[k][3:5], 16)] = k
        self.unknown_score = min((self.scores[k] for k in usable), default=0.0) - 10
        self.raw_pieces = [
            bytes([int(p[3:5], 16)]) if kind == _BYTE else b"" if kind == _CONTROL else " ⁇ ".encode() if kind == _UNKNOWN else p.replace(MARK, " ").encode()
            for p, kind in zip(self.pieces, self.kinds)
        ]
        self.cuttable = not any(re.search(f"[^{MARK}]{MARK}", p) for p in self.lookup)
        self.by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        lengths: dict[int, list[int]] = {}
        for p, k in self.lookup.items():
            lengths.setdefault(len(p), []).append(k)
        for size, ids in sorted(lengths.items()):
            keys = _prefix_hashes(_points([self.pieces[k] for k in ids]))[:, -1]
            order = np.argsort(keys)
            if len(np.unique(keys)) != len(keys):
                raise ValueError("two pieces share a key")
            self.by_length[size] = keys[order], np.array(ids)[order], np.array([self.scores[k] for k in ids])[order]


def _points(units: list[str]) -> np.ndarray:
    """Code points of units of equal length, one row each."""
    return np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(units), -1)


def _prefix_hashes(points: np.ndarray) -> np.ndarray:
    out = np.zeros((points.shape[0], points.shape[1] + 1), np.uint64)
    for k in range(points.shape[1]):
        out[:, k + 1] = out[:, k] * _BASE + points[:, k] + np.uint64(1)
    return out


def _spell(model: PieceModel, text: str) -> list[int]:
    return [model.bytes_ids[b] for b in text.encode("utf-8", "surrogatepass")] if model.falls_back else [model.unknown]


def viterbi(model: PieceModel, units: list[str]) -> list[tuple[int, ...]]:
    """Best segmentation of units of one length, all advancing together."""
    n, size = len(units), len(units[0])
    hashes = _prefix_hashes(_points(units))
    found: list[tuple[int, np.ndarray, np.ndarray]] = []
    power, by_length = 1, model.by_length
    for length in range(1, min(size, max(by_length, default=1)) + 1):
        power = power * int(_BASE) % (1 << 64)
        if length not in by_length and length > 1:
            continue
        score = np.full((n, size - length + 1), -np.inf)
        ids = np.full((n, size - length + 1), -1, np.int64)
        if length in by_length:
            keys, piece, value = by_length[length]
            want = hashes[:, length:] - hashes[:, :-length] * np.uint64(power)
            at = np.minimum(np.searchsorted(keys, want.ravel()), len(keys) - 1).reshape(want.shape)
            hit = keys[at] == want
            score[hit], ids[hit] = value[at[hit]], piece[at[hit]]
        if length == 1:
            score[ids < 0] = model.unknown_score
        found.append((length, score, ids))
    best = np.full((n, size + 1), -np.inf)
    best[:, 0] = 0
    back = np.zeros((n, size + 1), np.int64)
    for end in range(1, size + 1):
        usable = [k for k in range(len(found) - 1, -1, -1) if found[k][0] <= end]  # earliest start first
        total = np.stack([best[:, end - found[k][0]] + found[k][1][:, end - found[k][0]] for k in usable])
        pick = total.argmax(axis=0)
        best[:, end] = np.take_along_axis(total, pick[None], 0)[0]
        back[:, end] = np.array(usable)[pick]
    steps = np.array([f[0] for f in found])
    end, out = np.full(n, size), []
    rows = np.arange(n)
    while (end > 0).any():
        use = back[rows, end]
        begin = np.maximum(end - steps[use], 0)
        got = np.full(n, -2, np.int64)
        for k, (_, _, ids) in enumerate(found):
            mine = (use == k) & (end > 0)
            got[mine] = ids[mine, begin[mine]]
        out.append((got, begin))
        end = np.where(end > 0, begin, 0)
    result: list[list[int]] = [[] for _ in units]
    for got, begin in reversed(out):
        for row, (k, b) in enumerate(zip(got.tolist(), begin.tolist())):
            if k >= 0:
                result[row].append(k)
            elif k == -1:
                result[row] += _spell(model, units[row][b])
    return [tuple(x) for x in result]


def merge_pairs(model: PieceModel, units: list[str]) -> list[tuple[int, ...]]:
    """Byte-pair merges of units of one length, all advancing together.

    Every unit merges its best-scoring neighbouring pair, the leftmost of equals, until no
    pair is a piece. Only the pairs beside a merge are looked up again.
    """
    n, size = len(units), len(units[0])
    hashes = _prefix_hashes(_points(units))
    powers = np.array([pow(int(_BASE), k, 1 << 64) for k in range(size + 1)], np.uint64)
    after = np.tile(np.arange(1, size + 1), (n, 1))  # end of the symbol that starts here
    before = np.tile(np.arange(-1, size - 1), (n, 1))  # start of the symbol before
    gain = np.full((n, size), -np.inf)

    def look(rows: np.ndarray, start: np.ndarray) -> None:
        middle = after[rows, start]
        ok = middle < size
        gain[rows[~ok], start[~ok]] = -np.inf
        rows, start = rows[ok], start[ok]
        end = after[rows, middle[ok]]
        want = hashes[rows, end] - hashes[rows, start] * powers[end - start]
        value = np.full(len(rows), -np.inf)
        for length in np.unique(end - start).tolist():
            if length in model.by_length:
                keys, _, score = model.by_length[length]
                mine = np.flatnonzero(end - start == length)
                at = np.minimum(np.searchsorted(keys, want[mine]), len(keys) - 1)
                hit = keys[at] == want[mine]
                value[mine[hit]] = score[at[hit]]
        gain[rows, start] = value

    every = np.arange(n)
    for k in range(size):
        look(every, np.full(n, k))
    rows = every
    while len(rows):
        best = gain[rows].argmax(axis=1)
        go = gain[rows, best] > -np.inf
        rows, best = rows[go], best[go]
        if not len(rows):
            break
        middle = after[rows, best]
        end = after[rows, middle]
        after[rows, best] = end
        gain[rows, middle] = -np.inf
        inner = end < size
        before[rows[inner], end[inner]] = best[inner]
        look(rows, best)
        left = before[rows, best]
        look(rows[left >= 0], left[left >= 0])
    out = []
    for unit, ends in zip(units, after.tolist()):
        ids, k = [], 0
        while k < size:
            found = model.lookup.get(unit[k : ends[k]], -1)
            ids += [found] if found >= 0 else _spell(model, unit[k : ends[k]])
            k = ends[k]
        out.append(tuple(ids))
    return out


def _solve_long(model: PieceModel, unit: str) -> tuple[int, ...]:
    longest = max(model.by_length, default=1)
    best, back = [0.0] + [-np.inf] * len(unit), [(0, -1)] * (len(unit) + 1)
    for end in range(1, len(unit) + 1):
        for begin in range(max(0, end - longest), end):
            k = model.lookup.get(unit[begin:end], -1)
            if k < 0 and end - begin > 1:
                continue
            value = best[begin] + (model.scores[k] if k >= 0 else model.unknown_score)
            if value > best[end]:
                best[end], back[end] = value, (begin, k)
    out: list[list[int]] = []
    end = len(unit)
    while end:
        begin, k = back[end]
        out.append([k] if k >= 0 else _spell(model, unit[begin]))
        end = begin
    return tuple(x for part in reversed(out) for x in part)


def _packed(ids: tuple[int, ...]) -> bytes:
    """Ids as the bytes that a text's array takes over."""
    return array("i", ids).tobytes()


class Encoder:
    """Encodes and decodes texts with one model; remembers the units it has met.

    ``method`` is viterbi, the best-scoring segmentation, or merges, the order in which the
    public library joins pairs for models of the BPE kind.
    """

    def __init__(self, model: PieceModel, method: str = "viterbi", long_unit: int = LONG_UNIT):
        if method not in ("viterbi", "merges"):
            raise ValueError(f"unknown method {method}")
        self.model, self.long_unit = model, long_unit
        self.known: dict[str, bytes] = {}
        self.solve = viterbi if method == "viterbi" else merge_pairs
        self.cut = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+").findall if model.cuttable else lambda t: [t] if t else []

    def _units(self, text: str) -> list[str]:
        if self.model.squeeze:
            text = re.sub(" +", " ", text).strip(" ")
        if not text:
            return []
        return self.cut((" " + text if self.model.dummy_prefix else text).replace(" ", MARK))

    def encode(self, texts: list[str | None]) -> list[array]:
        """Piece ids of each text."""
        cut = [self._units(t or "") for t in texts]
        if len(self.known) > CACHE_UNITS:
            self.known = {}
        fresh = {u for units in cut for u in units}.difference(self.known)
        lengths: dict[int, list[str]] = {}
        for u in sorted(fresh):
            if len(u) > self.long_unit and self.solve is viterbi:
                self.known[u] = _packed(_solve_long(self.model, u))
            else:
                lengths.setdefault(len(u), []).append(u)
        for units in lengths.values():
            step = max(1, 400_000 // (16 * len(units[0])))  # rows that fit a few megabytes
            for k in range(0, len(units), step):
                part = units[k : k + step]
                self.known.update(zip(part, map(_packed, self.solve(self.model, part))))
        return [array("i", b"".join(map(self.known.__getitem__, units))) for units in cut]

    def decode(self, ids: array | list[int]) -> str:
        raw = b"".join(map(self.model.raw_pieces.__getitem__, ids))
        return (raw[1:] if self.model.dummy_prefix and raw[:1] == b" " else raw).decode("utf-8", "replace")


@lru_cache(maxsize=2)
def _encoder(key: str, raw: bytes, method: str = "viterbi") -> Encoder:
    return Encoder(PieceModel.load(raw), method)


def _encode_batches(raw: bytes, keep: int, method: str):
    key = hashlib.sha256(raw).hexdigest()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(key, raw, method)
        encoder.known = {}  # workers live on between tasks and stages
        for batch in batches:
            for part in runs(batch, "text"):
                texts = part.column("text").to_pylist()
                coded = encoder.encode(texts)
                sizes = np.array([len(c) for c in coded])
                offsets = np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)
                flat = np.concatenate([np.frombuffer(c, np.int32) for c in coded if len(c)] or [np.zeros(0, np.int32)])
                same = [encoder.decode(c) == (t or "") for c, t in zip(coded, texts)]
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))
                digest = [hashlib.sha256(c.tobytes()).hexdigest() for c in coded]
                yield pa.RecordBatch.from_arrays(
                    [*[part.column(k) for k in range(keep)], pa.array(sizes, pa.int64()), ids, pa.array(digest), pa.array(same)],
                    [*part.schema.names[:keep], "n_pieces", "piece_ids", "ids_sha256", "exact"],
                )
        encoder.known = {}

    return work


def encode(docs: DataFrame, model_path: str = DEFAULT_MODEL, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), method: str = "viterbi") -> DataFrame:
    """The columns ``keep`` with ``n_pieces, piece_ids, ids_sha256`` and whether decoding gives the text back.

    The model file is read on the driver and travels with the tasks; vocabularies are of a
    fixed size, whatever the data.
    """
    bounded_batches(docs.sparkSession)
    with open(model_path, "rb") as file:
        raw = file.read()
    rows = docs.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keep)], F.col(text_col).cast("string").alias("text"))
    kinds = "".join(f"k{i} {docs.schema[k].dataType.simpleString()}, " for i, k in enumerate(keep))
    found = rows.mapInArrow(_encode_batches(raw, len(keep), method), f"{kinds}n_pieces long, piece_ids array<int>, ids_sha256 string, exact boolean")
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(keep)], "n_pieces", "piece_ids", "ids_sha256", "exact")


def _decode_batches(raw: bytes):
    key = hashlib.sha256(raw).hexdigest()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(key, raw)
        for batch in batches:
            texts = [encoder.decode(ids) if ids is not None else None for ids in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("k"), pa.array(texts, pa.string())], ["k", "text"])

    return work


def decode(coded: DataFrame, model_path: str = DEFAULT_MODEL, ids_col: str = "piece_ids", id_col: str = "doc_id") -> DataFrame:
    """``<id>, text`` of piece ids; null ids give a null text."""
    with open(model_path, "rb") as file:
        raw = file.read()
    rows = coded.select(F.col(id_col).alias("k"), F.col(ids_col).alias("ids"))
    kind = coded.schema[id_col].dataType.simpleString()
    return rows.mapInArrow(_decode_batches(raw), f"k {kind}, text string").withColumnRenamed("k", id_col)
