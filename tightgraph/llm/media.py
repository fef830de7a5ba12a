"""Media columns: baseline JPEG bytes, their dimensions, DC-only luminance thumbnails and hashes.

``analyse`` reads any baseline JPEG column: it parses the markers, Huffman-decodes the
scans and rebuilds the luminance thumbnail that the DC coefficients alone give (one pixel
for each 8 x 8 block). Decoding is vectorised over restart intervals: every interval of
every image in a run is a lane, all lanes read one symbol at a time in step, and a table of
65,536 entries for each Huffman code answers all lanes with one gather.

``pack_texts`` stores bytes losslessly in the format's own unit, the quantised coefficient.
64 bytes fill one block. Byte ``v`` becomes the coefficient of magnitude category 8 whose
extra bits are ``v``, the quantiser is 1 throughout and each block is a restart interval,
so a coefficient costs nine bits and blocks can be read side by side.

Defined cases: a null text is empty; an empty text still has one block of zero bytes; equal
texts give equal bytes and features. ``analyse`` gives a null media value null results, and
bytes that are not a complete baseline JPEG ``error`` and null for everything else but their
own size and hash; a picture that only claims to be packed, with a length that its blocks
cannot hold, has no payload.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.llm.batches import runs, utf8

UNIT = 64
#: Blocks in a row of a packed image; JPEG dimensions are 16-bit.
MAX_SIDE = 65535 // 8
_NOTE = b"packed bytes "


class NotBaseline(ValueError):
    """The bytes are no complete baseline JPEG."""


@dataclass
class Image:
    """What the markers say, and the entropy-coded intervals of each scan."""

    width: int = 0
    height: int = 0
    parts: list[tuple[int, int, int, int]] = field(default_factory=list)  # id, h, v, quantiser
    quantisers: dict[int, np.ndarray] = field(default_factory=dict)
    scans: list[tuple[list[tuple[int, bytes, bytes]], list[bytes], int]] = field(default_factory=list)  # (part, dc, ac), intervals, restart
    note: bytes = b""


def parse(raw: bytes) -> Image:
    """Walk the markers of a baseline JPEG."""
    if raw[:2] != b"\xff\xd8":
        raise NotBaseline("no start of image")
    image, codes, restart, at = Image(), {}, 0, 2
    while True:
        if at + 2 > len(raw) or raw[at] != 0xFF:
            raise NotBaseline("marker expected")
        kind = raw[at + 1]
        if kind == 0xFF:
            at += 1
            continue
        if kind == 0xD9:
            break
        size = int.from_bytes(raw[at + 2 : at + 4], "big")
        body = raw[at + 4 : at + 2 + size]
        if size < 2 or len(body) != size - 2:
            raise NotBaseline("cut short")
        at += 2 + size
        if kind == 0xDB:
            while body:
                wide, slot = body[0] >> 4, body[0] & 15
                n = 128 if wide else 64
                if len(body) <= n:
                    raise NotBaseline("quantiser cut short")
                image.quantisers[slot] = np.frombuffer(body[1 : 1 + n], ">u2" if wide else "u1").astype(np.int64)
                body = body[1 + n :]
        elif kind == 0xC4:
            while body:
                n = 17 + sum(body[1:17])
                if len(body) < n or sum(c << (16 - k) for k, c in enumerate(body[1:17], 1)) > 1 << 16:
                    raise NotBaseline("no Huffman code")
                codes[body[0]] = body[1:n]
                body = body[n:]
        elif kind in (0xC0, 0xC1):
            if body[0] != 8:
                raise NotBaseline("samples of 8 bits only")
            image.height, image.width = int.from_bytes(body[1:3], "big"), int.from_bytes(body[3:5], "big")
            image.parts = [(body[k], body[k + 1] >> 4, body[k + 1] & 15, body[k + 2]) for k in range(6, 6 + 3 * body[5], 3)]
            if not 1 <= len(image.parts) <= 4 or any(not 1 <= h <= 4 or not 1 <= v <= 4 for _, h, v, _ in image.parts):
                raise NotBaseline("components or sampling factors out of range")
        elif 0xC2 <= kind <= 0xCF and kind != 0xCC:
            raise NotBaseline("not a baseline frame")
        elif kind == 0xDD:
            restart = int.from_bytes(body[:2], "big")
        elif kind == 0xFE:
            image.note = body
        elif kind == 0xDA:
            order = {p[0]: k for k, p in enumerate(image.parts)}
            try:
                use = [(order[body[1 + 2 * k]], codes[body[2 + 2 * k] >> 4], codes[16 | body[2 + 2 * k] & 15]) for k in range(body[0])]
            except (KeyError, IndexError) as error:
                raise NotBaseline("scan names what is not defined") from error
            if not use or len({part for part, _, _ in use}) < len(use):
                raise NotBaseline("scan without components or with one twice")
            intervals, at = _intervals(raw, at)
            image.scans.append((use, intervals, restart))
    if not image.scans or not image.width or not image.height or not image.parts:
        raise NotBaseline("no picture")
    return image


def _intervals(raw: bytes, at: int) -> tuple[list[bytes], int]:
    """Entropy-coded data from ``at`` on, cut at restart markers and freed of stuffed bytes."""
    view = np.frombuffer(raw, np.uint8, offset=at)
    mark = np.flatnonzero(view[:-1] == 0xFF)
    after = view[mark + 1]
    stop = mark[(after != 0) & ((after < 0xD0) | (after > 0xD7)) & (after != 0xFF)]
    if not len(stop):
        raise NotBaseline("scan without an end")
    end = int(stop[0])
    cuts = mark[(after >= 0xD0) & (after <= 0xD7) & (mark < end)]
    starts, ends = [0, *(cuts + 2).tolist()], [*cuts.tolist(), end]
    data = raw[at : at + end]
    return [data[a:b].replace(b"\xff\x00", b"\xff") for a, b in zip(starts, ends)], at + end


@lru_cache(maxsize=256)
def _lookup(code: bytes) -> np.ndarray:
    """For every 16 bits ahead: length of the code word there times 256 plus its symbol; 0 if none."""
    table, word, at = np.zeros(1 << 16, np.uint16), 0, 16
    for length in range(1, 17):
        for _ in range(code[length - 1]):
            low = word << (16 - length)
            table[low : low + (1 << (16 - length))] = length << 8 | code[at]
            word, at = word + 1, at + 1
        word <<= 1
    return table


def _grid(image: Image, use: list) -> tuple[list[tuple[int, int, int]], int, int]:
    """Blocks of one MCU as (place in ``use``, dx, dy), and how many MCUs there are across and down."""
    hmax, vmax = max(p[1] for p in image.parts), max(p[2] for p in image.parts)
    if len(use) == 1:
        _, h, v, _ = image.parts[use[0][0]]
        return [(0, 0, 0)], -(-(-(-image.width * h // hmax)) // 8), -(-(-(-image.height * v // vmax)) // 8)
    inside = [(k, dx, dy) for k, (part, _, _) in enumerate(use) for dy in range(image.parts[part][2]) for dx in range(image.parts[part][1])]
    return inside, -(-image.width // (8 * hmax)), -(-image.height // (8 * vmax))


def decode_scans(images: list[Image]) -> list[list[np.ndarray]]:
    """Coefficients (blocks in coding order, 64 in zigzag order) of each scan of each image."""
    lanes, tables, plans, out, total = [], {}, [], [], 0
    for image in images:
        shapes = []
        for use, intervals, restart in image.scans:
            inside, across, down = _grid(image, use)
            mcus = across * down
            step = restart or mcus
            if 8 * sum(map(len, intervals)) < 2 * mcus * len(inside):  # a block takes two code words at least
                raise NotBaseline("scan too short for its picture")
            if len(intervals) != -(-mcus // step):
                raise NotBaseline("restart intervals missing")
            plans.append([(k, tables.setdefault(use[k][1], len(tables)), tables.setdefault(use[k][2], len(tables))) for k, _, _ in inside])
            for k, data in enumerate(intervals):
                lanes.append((data, len(plans) - 1, min(step, mcus - k * step), total + k * step * len(inside)))
            shapes.append((total, total + mcus * len(inside)))
            total += mcus * len(inside)
        out.append(shapes)
    coefficients = np.zeros(total * 64, np.int16)
    _step_lanes(lanes, plans, np.concatenate([_lookup(c) for c in tables]), coefficients)
    blocks = coefficients.reshape(-1, 64)
    return [[blocks[a:b] for a, b in shapes] for shapes in out]


def _step_lanes(lanes: list, plans: list, lookup: np.ndarray, coefficients: np.ndarray) -> None:
    """Advance all lanes together, one Huffman symbol with its extra bits at each step."""
    sizes = np.array([len(x[0]) for x in lanes], np.int64)
    joined = np.frombuffer(b"".join(x[0] + b"\0" * 8 for x in lanes), np.uint8).astype(np.uint32)
    ahead = joined[:-3] << 24 | joined[1:-2] << 16 | joined[2:-1] << 8 | joined[3:]
    start = np.cumsum(sizes + 8) - sizes - 8
    deep = max(map(len, plans))
    grid = np.zeros((len(plans), deep, 3), np.int64)
    for k, p in enumerate(plans):
        grid[k, : len(p)] = p
    per_mcu = np.array([len(p) for p in plans])
    pos, last = start * 8, (start + sizes) * 8
    plan, left, block = (np.array([x[k] for x in lanes], np.int64) for k in (1, 2, 3))
    inner, place = np.zeros(len(lanes), np.int64), np.zeros(len(lanes), np.int64)
    before = np.zeros((len(lanes), 4), np.int64)
    own = np.arange(len(lanes))
    while len(own):
        part, dc, ac = grid[plan, inner].T
        first = place == 0
        peek = (ahead[pos >> 3] >> (16 - (pos & 7)).astype(np.uint32)) & 0xFFFF
        entry = lookup[np.where(first, dc, ac) << 16 | peek]
        if not entry.all():
            raise NotBaseline("undefined code word")
        pos += entry >> 8
        symbol = (entry & 255).astype(np.int64)
        size = symbol & 15
        extra = (ahead[pos >> 3] >> (32 - size - (pos & 7)).clip(0, 31).astype(np.uint32)).astype(np.int64) & ((1 << size) - 1)
        value = np.where(extra < (1 << size) >> 1, extra - (1 << size) + 1, extra)
        pos += size
        if (pos > last).any():
            raise NotBaseline("scan ends early")
        if first.any():
            sums = before[own, part] + value
            before[own[first], part[first]] = sums[first]
            value = np.where(first, sums, value)
        place += np.where(first, 0, symbol >> 4)
        write = (size > 0) | first
        if (place[write] > 63).any():
            raise NotBaseline("too many coefficients")
        coefficients[(block * 64 + place)[write]] = value[write]
        place += 1
        place[(size == 0) & ~first & (symbol != 0xF0)] = 64
        done = place >= 64
        if done.any():
            place[done] = 0
            block += done
            inner += done
            turn = inner >= per_mcu[plan]
            inner[turn] = 0
            left -= turn
            if (left == 0).any():
                go = left > 0
                pos, last, plan, left, block, inner, place, own = (x[go] for x in (pos, last, plan, left, block, inner, place, own))


def thumbnail(image: Image, scans: list[np.ndarray]) -> np.ndarray:
    """Luminance of each 8 x 8 block by its DC coefficient alone."""
    hmax, vmax = max(p[1] for p in image.parts), max(p[2] for p in image.parts)
    _, h, v, slot = image.parts[0]
    wide, high = -(-(-(-image.width * h // hmax)) // 8), -(-(-(-image.height * v // vmax)) // 8)
    for (use, _, _), blocks in zip(image.scans, scans):
        inside, across, _ = _grid(image, use)
        mine = [(k, dx, dy) for k, (u, dx, dy) in enumerate(inside) if use[u][0] == 0]
        if not mine:
            continue
        if slot not in image.quantisers:
            raise NotBaseline("quantiser missing")
        by_mcu = blocks[:, 0].reshape(-1, across, len(inside))
        step_x, step_y = max(dx for _, dx, _ in mine) + 1, max(dy for _, _, dy in mine) + 1
        plane = np.zeros((by_mcu.shape[0] * step_y, across * step_x), np.int64)
        for k, dx, dy in mine:
            plane[dy::step_y, dx::step_x] = by_mcu[:, :, k]
        level = plane[:high, :wide] * int(image.quantisers[slot][0]) / 8 + 128
        return np.clip(np.rint(level), 0, 255).astype(np.uint8)
    raise NotBaseline("no luminance scan")


def mean_hash(thumb: np.ndarray, side: int = 8) -> str:
    """Bits of an 8 x 8 reduction that lie above its mean, as hexadecimal digits."""
    small = thumb.astype(np.float64)
    for axis in (0, 1):
        edge = np.arange(side + 1) * small.shape[axis] / side
        low = np.minimum(edge[:-1].astype(int), small.shape[axis] - 1)
        high = np.maximum(np.ceil(edge[1:]).astype(int), low + 1)
        sums = np.concatenate([np.zeros_like(small.take([0], axis)), small.cumsum(axis)], axis)
        span = (high - low).reshape((-1, 1) if axis == 0 else (1, -1))
        small = (sums.take(high, axis) - sums.take(low, axis)) / span
    return np.packbits(small.ravel() > small.mean()).tobytes().hex()


@lru_cache(maxsize=1)
def _fixed_head() -> tuple[bytes, bytes]:
    """Markers before and after the frame header; one code word, a single 0 bit, in each Huffman code."""

    def segment(kind: int, body: bytes) -> bytes:
        return bytes([0xFF, kind]) + (len(body) + 2).to_bytes(2, "big") + body

    one = bytes([1]) + bytes(15)
    before = segment(0xDB, b"\0" + b"\1" * 64)
    after = segment(0xC4, b"\x00" + one + b"\x08") + segment(0xC4, b"\x10" + one + b"\x08") + segment(0xDD, (1).to_bytes(2, "big"))
    return before, after + segment(0xDA, bytes([1, 1, 0, 0, 63, 0]))


def pack_bytes(raw: bytes) -> bytes:
    """A grey baseline JPEG whose coefficients are ``raw``, padded with bytes 0 to whole blocks."""
    blocks = max(1, -(-len(raw) // UNIT))
    wide = min(MAX_SIDE, max(1, int(np.ceil(np.sqrt(blocks)))))
    high = -(-blocks // wide)
    if high > MAX_SIDE:
        raise ValueError("more bytes than one image can hold")
    payload = np.zeros((wide * high, UNIT), np.uint8)
    payload.reshape(-1)[: len(raw)] = np.frombuffer(raw, np.uint8)
    bits = np.zeros((len(payload), UNIT, 9), np.uint8)
    bits[:, :, 1:] = np.unpackbits(payload, axis=1).reshape(-1, UNIT, 8)
    coded = np.packbits(bits.reshape(len(payload), -1), axis=1)
    marks = np.full((len(payload), 2), 0xFF, np.uint8)
    marks[:, 1] = 0xD0 + np.arange(len(payload)) % 8
    stuffed = coded.reshape(-1)
    lined = np.concatenate([coded, marks], axis=1).reshape(-1)
    hits = np.flatnonzero(stuffed == 0xFF)
    hits += 2 * (hits // coded.shape[1])
    scan = np.insert(lined, hits + 1, 0)[:-2].tobytes()
    note = _NOTE + str(len(raw)).encode()
    before, after = _fixed_head()
    frame = b"\xff\xc0\0\x0b\x08" + (8 * high).to_bytes(2, "big") + (8 * wide).to_bytes(2, "big") + b"\1\1\x11\0"
    comment = b"\xff\xfe" + (len(note) + 2).to_bytes(2, "big") + note
    return b"\xff\xd8" + comment + before + frame + after + scan + b"\xff\xd9"


def unpack_payload(image: Image, scans: list[np.ndarray]) -> tuple[int, bytes] | None:
    """Length and padded bytes that ``pack_bytes`` stored; None for any other picture."""
    if not image.note.startswith(_NOTE):
        return None
    said = image.note[len(_NOTE) :]
    if not said.isdigit() or len(said) > 18:
        return None
    size = int(said)
    kept = max(1, -(-size // UNIT))
    if kept > len(scans[0]):
        return None
    value = scans[0].astype(np.int64).copy()
    value[:, 0] = scans[0][:, 0]
    flat = np.where(value < 0, value + 255, value).astype(np.uint8)
    return size, flat.reshape(-1)[: kept * UNIT].tobytes()


def _pack_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "text"):
            media = pa.array([pack_bytes(raw) for raw in utf8(part, "text")], pa.binary())
            yield pa.RecordBatch.from_arrays([part.column("row_key"), media], ["row_key", "media"])


def pack_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``<id>, media``: each text's UTF-8 bytes as a lossless baseline JPEG."""
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("row_key"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(_pack_batches, f"row_key {kind}, media binary").withColumnRenamed("row_key", id_col)


def _decoded(raws: list[bytes | None]) -> list[tuple[Image, list[np.ndarray]] | str | None]:
    """Decode a run together; if one picture is broken, decode each alone to find it."""
    out: list = [None] * len(raws)
    good = []
    for k, raw in enumerate(raws):
        if raw is not None:
            try:
                good.append((k, parse(raw)))
            except (ValueError, IndexError) as error:
                out[k] = str(error) or "broken"
    try:
        for (k, image), scans in zip(good, decode_scans([x for _, x in good]) if good else []):
            out[k] = (image, scans)
    except (ValueError, IndexError):
        for k, image in good:
            try:
                out[k] = (image, decode_scans([image])[0])
            except (ValueError, IndexError) as error:
                out[k] = str(error) or "broken"
    return out


_FIELDS = pa.schema(
    [
        ("width", pa.int32()), ("height", pa.int32()), ("thumb", pa.binary()), ("thumb_sha256", pa.string()), ("thumb_hash", pa.string()),
        ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()),
        ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("error", pa.string()),
    ]
)


def _features(raw: bytes | None, got) -> tuple:
    if raw is None:
        return (None,) * len(_FIELDS)
    stored = (len(raw), hashlib.sha256(raw).hexdigest())
    if isinstance(got, str):
        return (*(None,) * 5, *stored, *(None,) * 4, got)
    image, scans = got
    try:
        thumb = thumbnail(image, scans)
    except (ValueError, IndexError) as error:
        return (*(None,) * 5, *stored, *(None,) * 4, str(error) or "broken")
    packed = unpack_payload(image, scans)
    tail = (None,) * 4
    if packed is not None:
        size, payload = packed
        tail = (size, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]))
    return (image.width, image.height, thumb.tobytes(), hashlib.sha256(thumb.tobytes()).hexdigest(), mean_hash(thumb), *stored, *tail, None)


def _analyse_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in runs(batch, "media"):
            raws = part.column("media").to_pylist()
            rows = [_features(raw, got) for raw, got in zip(raws, _decoded(raws))]
            columns = [pa.array(list(c), f.type) for c, f in zip(zip(*rows), _FIELDS)]
            yield pa.RecordBatch.from_arrays([part.column("row_key"), *columns], ["row_key", *_FIELDS.names])


def analyse(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """Dimensions, thumbnail (row by row, one byte a block) and hashes of a baseline JPEG column."""
    kind = media.schema[id_col].dataType.simpleString()
    names = {"int32": "int", "int64": "long", "binary": "binary", "string": "string"}
    fields = ", ".join(f"{f.name} {names[str(f.type)]}" for f in _FIELDS)
    rows = media.select(F.col(id_col).alias("row_key"), F.col(media_col).alias("media"))
    return rows.mapInArrow(_analyse_batches, f"row_key {kind}, {fields}").withColumnRenamed("row_key", id_col)
