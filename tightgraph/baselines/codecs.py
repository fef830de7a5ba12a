"""Codecs that the hybrid is compared with: byte-coded lists, reference lists, quadtree, general compressors."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf

from tightgraph.functions.codes import encode_rows
from tightgraph.hybrid import CodedLinks
from tightgraph.operators.ids import dense_ids
from tightgraph.session import cut_lineage


def byte_coded(adj: DataFrame) -> DataFrame:
    """Difference-coded lists, as the coding-only engine keeps them."""
    return encode_rows(adj)


def coded_graph(coded: DataFrame, n: int) -> CodedLinks:
    """The coding-only engine: lists stay bytes, and a pass decodes those that it reads."""
    return CodedLinks.of(n, coded.select(F.col("vid").alias("row"), F.lit(0).alias("level"), "payload"), 0)


def _gamma(x: int) -> int:
    return 2 * (x.bit_length() - 1) + 1


def reference_bits(vid: int, items: list[int], ref: list[int] | None, distance: int, min_interval: int) -> int:
    """Bits of one list: copy runs from a reference, intervals, and gaps of what is left, all gamma-coded."""
    bits, rest = _gamma(len(items) + 1), items
    if items:
        bits += _gamma(distance + 1)
    if ref is not None:
        have = set(items)
        flags = [x in have for x in ref]
        runs, last = [], True
        count = 0
        for f in flags:
            if f == last:
                count += 1
            else:
                runs.append(count)
                count, last = 1, f
        runs.append(count)
        if len(runs) > 1:
            runs = runs[:-1]
        bits += _gamma(len(runs) + 1) + sum(_gamma(r + 1) for r in runs)
        copied = {x for x, f in zip(ref, flags) if f}
        rest = [x for x in items if x not in copied]
    spans, left, k = [], [], 0
    while k < len(rest):
        j = k
        while j + 1 < len(rest) and rest[j + 1] == rest[j] + 1:
            j += 1
        if j - k + 1 >= min_interval:
            spans.append((rest[k], j - k + 1))
        else:
            left += rest[k : j + 1]
        k = j + 1
    bits += _gamma(len(spans) + 1) if items else 0
    before = vid
    for start, size in spans:
        d = start - before
        bits += _gamma((2 * d if d >= 0 else -2 * d - 1) + 1) + _gamma(size - min_interval + 1)
        before = start + size
    before = None
    for x in left:
        d = x - vid if before is None else x - before - 1
        bits += _gamma(((2 * d if d >= 0 else -2 * d - 1) if before is None else d) + 1)
        before = x
    return bits


def reference_coded(adj: DataFrame, window: int = 7, min_interval: int = 4, max_chain: int = 3, block: int = 4096) -> DataFrame:
    """``vid, ref, bits``: each list against the best of the ``window`` lists before it, chains at most ``max_chain`` long.

    Blocks of consecutive ids are coded on their own, so no list needs one from another task.
    """

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("vid")
        rows = [(int(v), [int(x) for x in nbrs]) for v, nbrs in zip(pdf["vid"], pdf["nbrs"])]
        chain, out = [], []
        for k, (vid, items) in enumerate(rows):
            best = (reference_bits(vid, items, None, 0, min_interval), 0)
            for r in range(1, min(window, k) + 1):
                if chain[k - r] < max_chain:
                    best = min(best, (reference_bits(vid, items, rows[k - r][1], r, min_interval), r))
            chain.append(chain[k - best[1]] + 1 if best[1] else 0)
            out.append((vid, best[1], best[0]))
        return pd.DataFrame(out, columns=["vid", "ref", "bits"])

    return adj.withColumn("blk", F.floor(F.col("vid") / block)).groupBy("blk").applyInPandas(work, "vid long, ref int, bits long")


def window_one_overlap(adj: DataFrame, stride: int = 4096) -> DataFrame:
    """``vid, shared``: items that a list has in common with the list before it.

    A range of ``stride`` ids is a window; the last list of the nearest range before it that has any goes ahead of its rows.
    """
    rows = adj.select(F.floor(F.col("vid") / stride).alias("part"), F.lit(True).alias("own"), "vid", "nbrs")
    last = rows.groupBy("part").agg(F.max("vid").alias("vid"), F.max_by("nbrs", "vid").alias("nbrs"))
    placed = cut_lineage(dense_ids(last.select("part"), ["part"], "place"))
    after = placed.alias("x").join(placed.alias("y"), F.col("y.place") == F.col("x.place") + 1).select(F.col("x.part").alias("part"), F.col("y.part").alias("next"))
    ahead = last.join(after, "part").select(F.col("next").alias("part"), F.lit(False).alias("own"), "vid", "nbrs")
    before = F.lag("nbrs").over(Window.partitionBy("part").orderBy("vid"))
    shared = F.when(F.col("before").isNull(), 0).otherwise(F.size(F.array_intersect("nbrs", "before"))).cast("long")
    return rows.unionByName(ahead).withColumn("before", before).where("own").select("vid", shared.alias("shared"))


def quadtree_bits(edges: DataFrame, n: int) -> DataFrame:
    """``bits``: four for each cell of the adjacency matrix that is not empty, over all levels of halving."""
    height = max(1, (max(n - 1, 1)).bit_length())
    shifts = F.explode(F.sequence(F.lit(1), F.lit(height)))
    cells = edges.select("src", "dst", shifts.alias("s")).select("s", F.expr("shiftright(src, s)").alias("r"), F.expr("shiftright(dst, s)").alias("c")).distinct()
    return cells.agg((4 * F.count(F.lit(1))).alias("bits"))


def _zlib_series(payload: pd.Series) -> pd.Series:
    return payload.map(lambda b: len(zlib.compress(bytes(b), 6)))


def zlib_len(payload):
    """Arrow function: compressed size of a binary column."""
    return pandas_udf(_zlib_series, T.LongType())(payload)


def lzw_bits(raw: bytes, max_bits: int = 16) -> int:
    """Bits that LZW with a growing code width takes."""
    table = {bytes([k]): k for k in range(256)}
    width, bits, now = 9, 0, b""
    for k in raw:
        longer = now + bytes([k])
        if longer in table:
            now = longer
            continue
        bits += width
        if len(table) < 1 << max_bits:
            table[longer] = len(table)
            width = max(width, len(table).bit_length())
        now = bytes([k])
    return bits + (width if now else 0)


def general_bytes(adj: DataFrame, method: str = "gzip", block: int = 4096) -> DataFrame:
    """``blk, bytes`` of the plain 8-byte lists of each block of ids under a general compressor."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            sizes = [len(zlib.compress(raw, 6)) if method == "gzip" else -(-lzw_bits(raw) // 8) for raw in map(bytes, pdf["raw"])]
            yield pd.DataFrame({"blk": pdf["blk"], "bytes": sizes})

    def join(pdf: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        pdf = pdf.sort_values("vid")
        return pd.DataFrame({"blk": pdf["blk"].iloc[:1], "raw": [b"".join(np.asarray(x, np.int64).tobytes() for x in pdf["nbrs"])]})

    rows = adj.withColumn("blk", F.floor(F.col("vid") / block))
    return rows.groupBy("blk").applyInPandas(join, "blk long, raw binary").mapInPandas(work, "blk long, bytes long")


