"""Functions for SQL users: Arrow scalars, a grouped aggregate, table functions and a SQL-defined measure."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from tightgraph.functions.codes import _decode_series, _encode_series, decode_list


def _bits(values: pd.Series) -> int:
    out = 0
    for v in values:
        out |= 1 << int(v)
    return out


class AdjacentPairs:
    """Neighbouring items of a list."""

    def eval(self, nbrs: list) -> Iterator[tuple[int, int]]:
        yield from zip(nbrs[:-1], nbrs[1:])


class DecodeList:
    """Items of coded bytes with their positions."""

    def eval(self, vid: int, payload: bytes) -> Iterator[tuple[int, int]]:
        yield from enumerate(decode_list(vid, bytes(payload)).tolist())


def register_all(spark: SparkSession) -> None:
    """Register everything under names that begin with ``tg_``."""

    def bitmap_or(values: pd.Series) -> int:
        return _bits(values)

    spark.udf.register("tg_varint_encode", pandas_udf(_encode_series, T.BinaryType()))
    spark.udf.register("tg_varint_decode", pandas_udf(_decode_series, T.ArrayType(T.LongType())))
    spark.udf.register("tg_bitmap_or", pandas_udf(bitmap_or, T.LongType()))
    spark.udtf.register("tg_adjacent_pairs", udtf(AdjacentPairs, returnType="a: bigint, b: bigint"))
    spark.udtf.register("tg_decode_list", udtf(DecodeList, returnType="pos: int, item: bigint"))
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION tg_log_gap(nbrs ARRAY<BIGINT>) RETURNS DOUBLE RETURN "
        "aggregate(zip_with(slice(nbrs, 2, size(nbrs)), slice(nbrs, 1, greatest(size(nbrs) - 1, 0)), (b, a) -> log2(b - a)), 0D, (acc, x) -> acc + x)"
    )
