"""The end product as one computable form: rules, renumbering and byte codes together.

A coded graph keeps one row for each list, a vertex's or a rule's: ``row, level, payload``,
the list being ascending gaps in varint bytes. Nothing is decoded ahead of use: a push reads
the lists of the rows that have something to send, a pull decodes lists as they stream by.
``stages`` switches renumbering and rules off, so the same form serves the ablations and the
engine that only codes.

Defined cases: a graph without edges has no rows; an id that no edge touches is in no list
and in no result; sources that no edge touches reach only themselves.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.algos import applications as A
from tightgraph.algos.flow import Linked, expand, laid_out
from tightgraph.functions.codes import decode_values, encode_values
from tightgraph.model import CompressedGraph, CompressionConfig
from tightgraph.operators.locality import bfs_order, order_by
from tightgraph.operators.rules import compress
from tightgraph.plans.planner import small_enough
from tightgraph.session import cut_lineage

STAGES = ("rules", "order", "bytes")


def encode_lists(rows: np.ndarray, sizes: np.ndarray, items: np.ndarray) -> list[bytes]:
    """Payloads of ascending lists that stand one after the other: the first item relative to its row, then gaps."""
    if not len(items):
        return [b""] * len(rows)
    start = np.cumsum(sizes) - sizes
    full = sizes > 0
    values = np.diff(items, prepend=0)
    first = items[start[full]] - rows[full]
    values[start[full]] = np.where(first >= 0, 2 * first, -2 * first - 1)
    raw = encode_values(values)
    end = np.flatnonzero(np.frombuffer(raw, np.uint8) < 128) + 1
    upto = np.concatenate(([0], end))[np.concatenate(([0], np.cumsum(sizes)))].tolist()
    return [raw[a:b] for a, b in zip(upto, upto[1:])]


def decode_lists(rows: np.ndarray, payloads: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Sizes and items of the lists, in order."""
    raw = b"".join(payloads)
    ends = np.concatenate(([0], np.cumsum(np.frombuffer(raw, np.uint8) < 128)))
    sizes = np.diff(ends[np.concatenate(([0], np.cumsum([len(p) for p in payloads]))).astype(np.int64)])
    values = decode_values(raw)
    if len(values):
        start = (np.cumsum(sizes) - sizes)[sizes > 0]
        first = values[start]
        values[start] = rows[sizes > 0] + np.where(first % 2 == 0, first // 2, -(first + 1) // 2)
        run = np.cumsum(values)
        values = run - np.repeat(np.concatenate(([0], run[start[1:] - 1])), sizes[sizes > 0])
    return sizes, values


def _encode_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        lists = batch.column("nbrs")
        coded = encode_lists(batch.column("row").to_numpy(), np.diff(lists.offsets.to_numpy()), lists.flatten().to_numpy())
        yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("level"), pa.array(coded, pa.binary())], ["row", "level", "payload"])


def _open_batches(keep: int):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, items = decode_lists(batch.column("row").to_numpy(), batch.column("payload").to_pylist())
            take = pa.array(np.repeat(np.arange(batch.num_rows), sizes))
            names = batch.schema.names[:keep]
            yield pa.RecordBatch.from_arrays([pa.array(items), *[batch.column(c).take(take) for c in names]], ["item", *names])

    return work


def opened(coded: DataFrame, *keep: str) -> DataFrame:
    """``item`` and the columns ``keep`` for each item of the lists ``row, payload``, decoded as they are read."""
    kinds = ", ".join(f"{c} {coded.schema[c].dataType.simpleString()}" for c in keep)
    rest = [c for c in ("row", "payload") if c not in keep]
    return coded.select(*keep, *rest).mapInArrow(_open_batches(len(keep)), f"item long, {kinds}")


@dataclass
class CodedLinks(Linked):
    """Links that are byte-coded lists; ``rules`` has the ids that are rules, which renumbering may have put anywhere."""

    coded: DataFrame | None = None
    rules: DataFrame | None = None
    few_rules: bool = False

    @classmethod
    def of(cls, n: int, coded: DataFrame, rounds: int) -> CodedLinks:
        coded = cut_lineage(coded)
        rules = cut_lineage(coded.where("level > 0").select(F.col("row").alias("rid")))
        return cls(n, opened(coded, "row", "level"), rounds, coded=coded, rules=rules, few_rules=small_enough(rules))

    def lists(self, level: int) -> DataFrame:
        """``row, payload`` of one level."""
        if (level, "row") not in self._laid:
            own = self.coded.where(F.col("level") == level).select("row", "payload")
            self._laid[level, "row"] = F.broadcast(own) if level and small_enough(own) else laid_out(own, "row")
        return self._laid[level, "row"]

    def at(self, level: int, by: str = "row") -> DataFrame:
        return opened(self.lists(level), "row").select("row", "item")

    def send(self, level: int, values: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        return opened(self.lists(level).join(values, "row"), *keys, "value")

    def _known(self, column: str) -> DataFrame:
        named = self.rules.select(F.col("rid").alias(column))
        return F.broadcast(named) if self.few_rules else named

    def only_rules(self, df: DataFrame, column: str = "item") -> DataFrame:
        return df.join(self._known(column), column, "left_semi")

    def only_vertices(self, df: DataFrame, column: str = "item") -> DataFrame:
        return df.join(self._known(column), column, "left_anti")

    def bytes(self) -> DataFrame:
        """``payload``: bytes of all lists."""
        return self.coded.agg(F.coalesce(F.sum(F.length("payload")), F.lit(0)).alias("payload"))


@dataclass
class Hybrid:
    """A coded graph with the permutation that leads back to the ids it was given."""

    n: int
    links: CodedLinks
    perm: DataFrame
    stages: tuple[str, ...] = STAGES

    @classmethod
    def build(cls, adj: DataFrame, n: int, config: CompressionConfig = CompressionConfig(), stages: tuple[str, ...] = STAGES) -> Hybrid:
        """Rules, breadth-first renumbering and bytes; leave ``rules`` or ``order`` out to see what each adds."""
        if not set(stages) <= set(STAGES) or "bytes" not in stages:
            raise ValueError(f"stages are {STAGES}; a coded graph has bytes")
        plain = CompressedGraph(n, adj.select(F.lit(0).alias("slice"), "vid", "nbrs"), adj.sparkSession.createDataFrame([], "slice int, rid long, round int, body array<long>, freq long, replaced long"), config)
        g = compress(adj, n, config) if "rules" in stages else plain
        perm = cut_lineage(bfs_order(g).select(F.col("old_id").cast("long").alias("old_id"), F.col("new_id").cast("long").alias("new_id")) if "order" in stages else order_by(g, "identity").select("old_id", "new_id").withColumn("new_id", F.col("old_id")))
        named = lambda c, to: perm.select(F.col("old_id").alias(c), F.col("new_id").alias(to))
        moved = g.links().join(named("item", "to"), "item").join(named("row", "from"), "row")
        lists = moved.groupBy(F.col("from").alias("row"), "level").agg(F.array_sort(F.collect_list("to")).alias("nbrs"))
        coded = lists.mapInArrow(_encode_batches, "row long, level int, payload binary")
        rounds = g.rules.agg(F.max("round")).first()[0] or 0
        return cls(n, CodedLinks.of(n, coded, rounds), perm, tuple(stages))

    # Results in the ids that the graph was given ------------------------------------------

    def _back(self, df: DataFrame, *columns: str) -> DataFrame:
        for c in columns:
            df = df.join(self.perm.select(F.col("new_id").alias(c), F.col("old_id").alias("was")), c).drop(c).withColumnRenamed("was", c)
        return df

    def _new(self, ids: list[int]) -> dict[int, int]:
        """New ids of asked ones; an id that no edge touches keeps a negative one of its own."""
        found = {r["old_id"]: r["new_id"] for r in self.perm.where(F.col("old_id").isin(list(ids))).collect()}
        return {k: found.get(k, -1 - k) for k in ids}

    def pagerank(self, iterations: int = 10, damping: float = 0.85, dangling: str = "ignore") -> DataFrame:
        return self._back(A.pagerank(self.links, iterations, damping, dangling), "vid").select("vid", "rank")

    def components(self, variant: str = "jump") -> DataFrame:
        found = self._back(A.connected_components(self.links, variant), "vid")
        least = found.groupBy("component").agg(F.min("vid").alias("least"))
        return found.join(least, "component").select("vid", F.col("least").alias("component"))

    def _from(self, sources: list[int], run: Callable[[list[int]], DataFrame]) -> DataFrame:
        new = self._new(sources)
        lone = [k for k, v in new.items() if v < 0]
        far = self._back(run(list(new.values())), "vid")
        if not lone:
            return far
        return far.unionByName(far.sparkSession.createDataFrame([(k,) for k in lone], "vid long").withColumn("dist", F.lit(0).cast(far.schema["dist"].dataType)))

    def bfs(self, sources: list[int], max_depth: int = 10_000) -> DataFrame:
        return self._from(sources, lambda ids: A.bfs(self.links, ids, max_depth)).select("vid", "dist")

    def sssp(self, source: int, weights: DataFrame | None = None, max_rounds: int = 10_000) -> DataFrame:
        if weights is not None:
            weights = weights.join(self.perm, F.col("vid") == F.col("old_id")).select(F.col("new_id").alias("vid"), "w")
        return self._from([source], lambda ids: A.sssp(self.links, ids[0], weights, max_rounds)).select("vid", "dist")

    def betweenness(self, sources: list[int] | None = None, max_depth: int = 1000) -> DataFrame:
        named = None if sources is None else list(self._new(sources).values())
        return self._back(A.betweenness(self.links, named, max_depth), "vid").select("vid", "bc")

    def triangles(self) -> int:
        """Triangles; the lists must have been oriented before they were coded."""
        return A.triangles(self.links)

    def edges(self) -> DataFrame:
        """``src, dst`` as they were."""
        return self._back(expand(self.links), "src", "dst").select("src", "dst")

    # The stored form ----------------------------------------------------------------------

    def save(self, path: str) -> None:
        """Coded lists, permutation and settings under one folder."""
        spark = self.perm.sparkSession
        self.links.coded.write.mode("overwrite").parquet(f"{path}/lists")
        self.perm.write.mode("overwrite").parquet(f"{path}/perm")
        spark.createDataFrame([(self.n, self.links.rounds, list(self.stages))], "n long, rounds int, stages array<string>").coalesce(1).write.mode("overwrite").parquet(f"{path}/settings")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Hybrid:
        s = spark.read.parquet(f"{path}/settings").first()
        return cls(s["n"], CodedLinks.of(s["n"], spark.read.parquet(f"{path}/lists"), s["rounds"]), cut_lineage(spark.read.parquet(f"{path}/perm")), tuple(s["stages"]))
