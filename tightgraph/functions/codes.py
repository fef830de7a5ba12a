"""Gap codes: closed-form lengths as column expressions, and varint bytes in Arrow batches.

The first item of a list is coded relative to its row: 2(x - v) if x >= v, else
2(v - x) - 1; later items are gaps of at least 1.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf


def zigzag(x: Column, v: Column) -> Column:
    return F.when(x >= v, 2 * (x - v)).otherwise(2 * (v - x) - 1)


def gap_values(vid: Column, nbrs: Column) -> Column:
    """Values to code: the zigzag first item, then gaps."""
    n = F.size(nbrs)
    gaps = F.zip_with(F.slice(nbrs, 2, n), F.slice(nbrs, 1, F.greatest(n - 1, F.lit(0))), lambda b, a: b - a)
    return F.when(n > 0, F.concat(F.array(zigzag(F.get(nbrs, 0), vid)), gaps)).otherwise(F.array().cast("array<long>"))


def floor_log2(x: Column) -> Column:
    """Exact for 63-bit values: one less than the number of binary digits."""
    return F.length(F.bin(x)) - 1


def varint_len(x: Column) -> Column:
    """Bytes of seven bits each."""
    return (F.floor(floor_log2(F.greatest(x, F.lit(1))) / 7) + 1).cast("long")


def gamma_bits(x: Column) -> Column:
    """Elias gamma of x >= 1."""
    return (2 * floor_log2(x) + 1).cast("long")


def delta_bits(x: Column) -> Column:
    """Elias delta of x >= 1."""
    low = floor_log2(x)
    return (low + 2 * floor_log2(low + 1) + 1).cast("long")


def null_suppressed_bits(x: Column) -> Column:
    """Two bits for the byte count of a 32-bit value, and its bytes without leading zeros."""
    return (2 + 8 * (F.floor(floor_log2(F.greatest(x, F.lit(1))) / 8) + 1)).cast("long")


def bitmap_bits(nbrs: Column) -> Column:
    """Two 32-bit ends and one bit for each id between them."""
    return F.when(F.size(nbrs) > 0, 64 + F.array_max(nbrs) - F.array_min(nbrs) + 1).otherwise(0).cast("long")


def rle_runs(adj: DataFrame) -> DataFrame:
    """``vid, start, len``: maximal runs of consecutive ids."""
    items = adj.select("vid", F.posexplode("nbrs").alias("pos", "item"))
    runs = items.groupBy("vid", (F.col("item") - F.col("pos")).alias("k")).agg(F.min("item").alias("start"), F.count(F.lit(1)).alias("len"))
    return runs.select("vid", "start", "len")


def delta_encode(nbrs: Column) -> Column:
    """The first item, then differences."""
    n = F.size(nbrs)
    return F.concat(F.slice(nbrs, 1, F.least(n, F.lit(1))), F.zip_with(F.slice(nbrs, 2, n), F.slice(nbrs, 1, F.greatest(n - 1, F.lit(0))), lambda b, a: b - a))


def delta_decode(gaps: Column) -> Column:
    step = lambda acc, g: F.struct((acc["s"] + g).alias("s"), F.concat(acc["out"], F.array(acc["s"] + g)).alias("out"))
    zero = F.struct(F.lit(0).cast("long").alias("s"), F.array().cast("array<long>").alias("out"))
    return F.aggregate(gaps, zero, step, lambda acc: acc["out"])


def encode_values(values: np.ndarray) -> bytes:
    """Varint bytes, low seven bits first, high bit set on all but the last byte of a value."""
    values = np.asarray(values, np.uint64)
    if not len(values):
        return b""
    sizes = np.ones(len(values), np.int64)
    rest = values >> np.uint64(7)
    while rest.any():
        sizes += rest > 0
        rest >>= np.uint64(7)
    start = np.cumsum(sizes) - sizes
    out = np.zeros(int(sizes.sum()), np.uint8)
    for k in range(int(sizes.max())):
        has = sizes > k
        part = (values[has] >> np.uint64(7 * k)) & np.uint64(127)
        out[start[has] + k] = part.astype(np.uint8) | np.where(sizes[has] > k + 1, 128, 0).astype(np.uint8)
    return out.tobytes()


def decode_values(raw: bytes) -> np.ndarray:
    data = np.frombuffer(raw, np.uint8)
    if not len(data):
        return np.zeros(0, np.int64)
    end = np.flatnonzero(data < 128)
    start = np.concatenate(([0], end[:-1] + 1))
    out = np.zeros(len(end), np.uint64)
    for k in range(int((end - start).max()) + 1):
        has = start + k <= end
        out[has] |= (data[start[has] + k].astype(np.uint64) & np.uint64(127)) << np.uint64(7 * k)
    return out.astype(np.int64)


def encode_list(vid: int, items: np.ndarray) -> bytes:
    items = np.asarray(items, np.int64)
    if not len(items):
        return b""
    first = 2 * (items[0] - vid) if items[0] >= vid else 2 * (vid - items[0]) - 1
    return encode_values(np.concatenate(([first], np.diff(items))))


def decode_list(vid: int, raw: bytes) -> np.ndarray:
    values = decode_values(raw)
    if len(values):
        values[0] = vid + values[0] // 2 if values[0] % 2 == 0 else vid - (values[0] + 1) // 2
        values = np.cumsum(values)
    return values


def _encode_series(vid: pd.Series, nbrs: pd.Series) -> pd.Series:
    return pd.Series([encode_list(v, x) for v, x in zip(vid, nbrs)])


def _decode_series(vid: pd.Series, payload: pd.Series) -> pd.Series:
    return pd.Series([decode_list(v, x) for v, x in zip(vid, payload)])


def varint_encode(vid, nbrs) -> Column:
    """Arrow function: the bytes of a list."""
    return pandas_udf(_encode_series, T.BinaryType())(vid, nbrs)


def varint_decode(vid, payload) -> Column:
    """Arrow function: the list of some bytes."""
    return pandas_udf(_decode_series, T.ArrayType(T.LongType()))(vid, payload)


def encode_rows(rows: DataFrame) -> DataFrame:
    """``vid, n, payload, bits`` of ascending lists."""
    coded = rows.select("vid", F.size("nbrs").alias("n"), varint_encode("vid", "nbrs").alias("payload"))
    return coded.select("vid", "n", "payload", (8 * F.length("payload")).cast("long").alias("bits"))


def decode_rows(coded: DataFrame) -> DataFrame:
    return coded.select("vid", varint_decode("vid", "payload").alias("nbrs"))


def huffman_lengths(counts: dict[int, int]) -> dict[int, int]:
    """Code length of each symbol; one symbol alone takes one bit."""
    import heapq

    if len(counts) <= 1:
        return {k: 1 for k in counts}
    heap = [(n, k, (k,)) for k, n in counts.items()]
    heapq.heapify(heap)
    out = dict.fromkeys(counts, 0)
    while len(heap) > 1:
        a, ka, left = heapq.heappop(heap)
        b, kb, right = heapq.heappop(heap)
        for k in (*left, *right):
            out[k] += 1
        heapq.heappush(heap, (a + b, min(ka, kb), left + right))
    return out


def huffman_bits(edges: DataFrame, item: str = "dst", symbols: int = 4096, escape_bits: int = 64) -> int:
    """Bits of all items coded by frequency; the ``symbols`` most frequent have codes, others an escape and ``escape_bits``."""
    counts = edges.groupBy(item).agg(F.count(F.lit(1)).alias("n"))
    top = counts.orderBy(F.desc("n"), item).limit(symbols).collect()
    total = edges.count()
    own = {r[item]: r["n"] for r in top}
    rare = total - sum(own.values())
    if rare:
        own[-1] = rare
    lengths = huffman_lengths(own)
    return sum(n * lengths[k] for k, n in own.items()) + rare * escape_bits
