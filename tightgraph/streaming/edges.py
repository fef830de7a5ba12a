"""Structured Streaming over event feeds: windows, late data, dedup, joins, stateful pairs and recompression.

Sources are folders of Parquet files. Every query ends by itself (available-now trigger),
keeps its checkpoint in the shared folder and writes a Parquet sink there, so a result is
the same after a restart.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.model import CompressionConfig, to_adj
from tightgraph.session import shared_folder
from tightgraph.sources.graphs import table

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def feed(spark: SparkSession, sf_dir: str, files: int = 4, late: bool = False) -> DataFrame:
    """The events table as a stream of ``files`` files in time order, or dealt so that some come late."""
    path = f"{shared_folder(spark)}/feed-{uuid.uuid4().hex}"
    events = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    step = max((high - low).total_seconds() / files, 1.0)
    place = F.floor((F.unix_timestamp("ts") - F.lit(low.timestamp())) / step).cast("int")
    own = F.least(F.greatest(place, F.lit(0)), F.lit(files - 1))
    late_by = F.when(F.col("event_id") % 50 == 0, 2).otherwise(0) if late else F.lit(0)
    parted = events.withColumn("part", F.least(own + late_by, F.lit(files - 1)))
    for k in range(files):  # one after the other, so that file times follow event times
        parted.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all its input and give back what the sink holds."""
    spark = stream.sparkSession
    path = f"{shared_folder(spark)}/sink-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{path}/data").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/data")

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/data")

    stream.writeStream.outputMode("complete").foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/data")


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp(F.col("window.start")).alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width, step)).agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp(F.col("window.start")).alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "2 hours") -> DataFrame:
    window = F.session_window("ts", gap)
    return stream.groupBy(window, "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_timestamp(F.col("session_window.start")).alias("start"), "n")


def remember_last(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """Edges from each event type to the next of the same user; the last type is the state."""
    last = state.get[0] if state.exists else None
    pdf = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    types = ([last] if last is not None else []) + pdf["event_type"].tolist()
    if types:
        state.update((types[-1],))
    yield pd.DataFrame({"user_id": [key[0]] * max(len(types) - 1, 0), "src": types[:-1], "dst": types[1:]})


def type_steps(stream: DataFrame) -> DataFrame:
    return stream.groupBy("user_id").applyInPandasWithState(remember_last, "user_id long, src string, dst string", "last string", "append", "NoTimeout")


def recompress(stream: DataFrame, n: int, config: CompressionConfig, after: Callable[[DataFrame], None]) -> None:
    """Add each micro-batch's edges to the stored ones and compress only the slices that changed.

    Stored lists (kind 0) and rules (kind: their round) are partitioned by slice; a batch overwrites the partitions of its
    slices, so a batch that is run twice leaves the same folder.
    """
    from tightgraph.operators.kernel import compress_slices
    from tightgraph.operators.slicing import slice_by_count

    spark = stream.sparkSession
    root = f"{shared_folder(spark)}/recompress-{uuid.uuid4().hex}"
    versions = [f"{root}/edges-0"]
    spark.createDataFrame([], "src long, dst long").write.parquet(versions[0])
    rows_schema = "kind int, id long, nbrs array<long>, slice int"

    def add(batch: DataFrame, number: int) -> None:
        fresh = batch.select("src", "dst").distinct()
        path = f"{root}/edges-{number + 1}"
        spark.read.schema("src long, dst long").parquet(versions[-1]).union(fresh).distinct().write.mode("overwrite").parquet(path)
        versions.append(path)
        every = slice_by_count(to_adj(spark.read.parquet(path)), n, config.n_slices).select("slice", "vid", "nbrs")
        touched = slice_by_count(to_adj(fresh), n, config.n_slices).select("slice").distinct()
        g = compress_slices(every.join(touched, "slice", "left_semi"), n, config, config.n_slices)
        lists = g.rows.select(F.lit(0).alias("kind"), F.col("vid").alias("id"), "nbrs", "slice")
        bodies = g.rules.select(F.col("round").alias("kind"), F.col("rid").alias("id"), F.col("body").alias("nbrs"), "slice")
        lists.unionByName(bodies).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("slice").parquet(f"{root}/graph")

    stream.writeStream.foreachBatch(add).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start().awaitTermination()
    after(spark.read.schema(rows_schema).parquet(f"{root}/graph"))
