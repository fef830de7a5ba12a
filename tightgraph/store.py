"""The compressed form on disk: lists and rules by slice, and the settings it was made with."""

from __future__ import annotations

from dataclasses import asdict

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tightgraph.functions.codes import decode_rows, encode_rows
from tightgraph.model import CompressedGraph, CompressionConfig


def save(g: CompressedGraph, path: str) -> None:
    """Write rows and rules partitioned by slice; a reader of some slices touches only their folders."""
    g.rows.write.mode("overwrite").partitionBy("slice").parquet(f"{path}/rows")
    g.rules.write.mode("overwrite").partitionBy("slice").parquet(f"{path}/rules")
    props = {"n": g.n, **{k: v for k, v in asdict(g.config).items()}}
    spark = g.rows.sparkSession
    schema = "n long, n_slices int, budget_words long, rounds int, min_freq int, filter_freq int, filter_mode string, physical string"
    spark.createDataFrame([props], schema).coalesce(1).write.mode("overwrite").json(f"{path}/props")


def load(spark: SparkSession, path: str, slices: list[int] | None = None) -> CompressedGraph:
    """Read a graph back; ``slices`` reads only those."""
    schema = "n long, n_slices int, budget_words long, rounds int, min_freq int, filter_freq int, filter_mode string, physical string"
    props = spark.read.schema(schema).json(f"{path}/props").first().asDict()
    n = props.pop("n")
    rows = spark.read.schema("vid long, nbrs array<long>, slice int").parquet(f"{path}/rows").select("slice", "vid", "nbrs")
    rules = spark.read.schema("rid long, round int, body array<long>, freq long, replaced long, slice int").parquet(f"{path}/rules").select("slice", "rid", "round", "body", "freq", "replaced")
    if slices is not None:
        rows, rules = rows.where(F.col("slice").isin(slices)), rules.where(F.col("slice").isin(slices))
    return CompressedGraph(n, rows, rules, CompressionConfig(**props))


def save_encoded(rows, path: str) -> None:
    """Write ascending lists (``vid, nbrs``) as varint bytes."""
    encode_rows(rows).write.mode("overwrite").parquet(path)


def load_encoded(spark: SparkSession, path: str):
    return decode_rows(spark.read.parquet(path))
