"""Engines that the hybrid is compared with: serial rule mining and a disk grid."""

from __future__ import annotations

import heapq
import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.model import RULES, CompressedGraph, CompressionConfig
from tightgraph.operators.rules import pair_counts, replace_pairs
from tightgraph.session import cut_lineage

#: Items whose lists one task may mine serially; a place of a pair takes some hundred bytes.
SERIAL_ITEMS = 2_000_000


class SerialLists:
    """Lists as one chain of items, with the places of every pair of neighbours."""

    def __init__(self, items: list[int], sizes: list[int]):
        self.item, total = items, len(items)
        self.before, self.after = list(range(-1, total - 1)), list(range(1, total + 1))
        at = 0
        for size in sizes:
            if size:
                self.before[at] = self.after[at + size - 1] = -1
            at += size
        self.places: dict[tuple[int, int], set[int]] = {}
        for k, follower in enumerate(self.after):
            if follower >= 0:
                self.places.setdefault((items[k], items[follower]), set()).add(k)

    def replace(self, pair: tuple[int, int], rid: int) -> tuple[int, set[tuple[int, int]]]:
        """Serve one pair from the left of every list: how often, and which pairs are new."""
        item, before, after, places = self.item, self.before, self.after, self.places
        hits, fresh = 0, set()
        for k in sorted(places.pop(pair)):
            # An earlier replacement may have taken either end.
            if item[k] != pair[0] or (gone := after[k]) < 0 or item[gone] != pair[1]:
                continue
            left, right = before[k], after[gone]
            if left >= 0 and (old := places.get((item[left], pair[0]))) is not None:
                old.discard(left)
            if right >= 0 and (old := places.get((pair[1], item[right]))) is not None:
                old.discard(gone)
            item[k], item[gone], after[k] = rid, -1, right
            hits += 1
            if right >= 0:
                before[right] = k
                fresh.add(made := (rid, item[right]))
                places.setdefault(made, set()).add(k)
            if left >= 0:
                if (old := places.get((item[left], rid))) is None:
                    old = places[item[left], rid] = set()
                old.add(left)
                fresh.add((item[left], rid))
        return hits, fresh


def _serial(n: int, min_freq: int):
    """All passes over one table of lists; the queue's counts are never too low, so its head is right once it is up to date."""

    def work(table: pa.Table) -> pa.Table:
        table = table.sort_by("vid")
        nbrs = table.column("nbrs").combine_chunks()
        sizes = nbrs.value_lengths().fill_null(0).to_pylist()
        lists = SerialLists(nbrs.flatten().to_pylist(), sizes)
        queue = [(-len(at), *pair) for pair, at in lists.places.items() if len(at) >= min_freq]
        heapq.heapify(queue)
        made = []
        while queue:
            count, *pair = heapq.heappop(queue)
            pair = tuple(pair)
            now = len(lists.places.get(pair, ()))
            if now != -count:
                if now >= min_freq:
                    heapq.heappush(queue, (-now, *pair))
                continue
            rid = n + len(made)
            hits, fresh = lists.replace(pair, rid)
            made.append((rid, len(made) + 1, list(pair), now, hits))
            for new in fresh:
                if len(lists.places.get(new, ())) >= min_freq:
                    heapq.heappush(queue, (-len(lists.places[new]), *new))
        ends = np.concatenate(([0], np.cumsum(sizes)))
        items = np.array(lists.item, np.int64)
        left = np.concatenate(([0], np.cumsum(items >= 0)))[ends].astype(np.int32)
        own = pa.table({"id": table.column("vid"), "nbrs": pa.ListArray.from_arrays(pa.array(left), pa.array(items[items >= 0]))})
        rules = pa.table({c: pa.array([m[k] for m in made], t) for k, (c, t) in enumerate((("id", pa.int64()), ("round", pa.int32()), ("nbrs", pa.list_(pa.int64())), ("freq", pa.int64()), ("replaced", pa.int64())))})
        return pa.concat_tables([own, rules], promote_options="default").select(["id", "round", "nbrs", "freq", "replaced"])

    return work


def serial_rules(adj: DataFrame, n: int, min_freq: int = 4, held: int = SERIAL_ITEMS) -> CompressedGraph:
    """Most frequent pair first, one rule for each pass over all lists, ties by smallest ids,
    until no pair is left that occurs ``min_freq`` times.

    Lists of at most ``held`` items are worked on in one task, which goes straight to the places
    of the chosen pair. Larger ones are passed over as tables, one rule at a time, which is what
    the parallel rounds avoid.
    """
    if (adj.agg(F.sum(F.size("nbrs"))).first()[0] or 0) <= held:
        both = cut_lineage(adj.select("vid", "nbrs").groupBy(F.lit(0).alias("g")).applyInArrow(_serial(n, min_freq), "id long, round int, nbrs array<long>, freq long, replaced long"))
        rows = both.where("round IS NULL").select(F.lit(0).alias("slice"), F.col("id").alias("vid"), "nbrs")
        rules = both.where("round IS NOT NULL").select(F.lit(0).alias("slice"), F.col("id").alias("rid"), "round", F.col("nbrs").alias("body"), "freq", "replaced")
        return CompressedGraph(n, rows, rules, CompressionConfig(min_freq=min_freq))
    rows = cut_lineage(adj.withColumn("slice", F.lit(0)).select("slice", "vid", "nbrs"))
    made = []
    for number in itertools.count():
        best = pair_counts(rows).where(F.col("freq") >= min_freq).orderBy(F.desc("freq"), "a", "b").limit(1).collect()
        if not best:
            break
        a, b, freq = best[0]["a"], best[0]["b"], best[0]["freq"]
        rid = n + number
        rule = rows.sparkSession.createDataFrame([(0, rid, a, b)], "slice int, rid long, a long, b long")
        rows = cut_lineage(replace_pairs(rows, rule))
        hits = rows.select(F.explode("nbrs").alias("x")).where(F.col("x") == rid).count()
        made.append((0, rid, number + 1, [a, b], freq, hits))
    return CompressedGraph(n, rows, adj.sparkSession.createDataFrame(made, RULES), CompressionConfig(min_freq=min_freq))


def longest_gain(adj: DataFrame, min_freq: int, max_len: int) -> DataFrame:
    """``body, freq, gain`` of frequent runs of 2 to ``max_len`` items: freq (len - 1) - (len + 1) words."""
    runs = None
    for size in range(2, max_len + 1):
        n = F.size("nbrs")
        start = F.sequence(F.lit(1), F.greatest(n - size + 1, F.lit(1)))
        one = adj.where(n >= size).select(F.explode(F.transform(start, lambda k, s=size: F.slice("nbrs", k, s))).alias("body"))
        runs = one if runs is None else runs.unionAll(one)
    counted = runs.groupBy("body").agg(F.count(F.lit(1)).alias("freq")).where(F.col("freq") >= min_freq)
    size = F.size("body")
    return counted.withColumn("gain", F.col("freq") * (size - 1) - (size + 1))


def grid_blocks(edges: DataFrame, n: int, p: int = 8) -> DataFrame:
    """Edges with their block: chunks of equal id ranges on both ends."""
    chunk = lambda c: F.floor(F.col(c) * p / n).cast("int")
    return edges.select("src", "dst", chunk("src").alias("bi"), chunk("dst").alias("bj"))


def grid_write(edges: DataFrame, n: int, path: str, p: int = 8) -> None:
    grid_blocks(edges, n, p).repartition("bi", "bj").write.mode("overwrite").partitionBy("bi", "bj").parquet(path)


def grid_pagerank(spark: SparkSession, path: str, iterations: int = 10, damping: float = 0.85) -> DataFrame:
    """Every iteration streams the blocks from disk column by column; partial sums add up by target."""
    edges = spark.read.parquet(path)
    degree = cut_lineage(edges.groupBy(F.col("src").alias("vid")).agg(F.count(F.lit(1)).alias("degree")))
    vertices = cut_lineage(edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct().join(degree, "vid", "left"))
    count = vertices.count()
    rank = vertices.withColumn("rank", F.lit(1.0 / max(count, 1)))
    for _ in range(iterations):
        share = rank.where("degree IS NOT NULL").select(F.col("vid").alias("src"), (F.col("rank") / F.col("degree")).alias("share"))
        inflow = edges.join(share, "src").groupBy(F.col("dst").alias("vid")).agg(F.sum("share").alias("inflow"))
        rank = cut_lineage(vertices.join(inflow, "vid", "left").select("vid", "degree", ((1 - damping) / count + damping * F.coalesce("inflow", F.lit(0.0))).alias("rank")))
    return rank.select("vid", "rank")


def grid_components(spark: SparkSession, path: str, n: int, p: int = 8, max_rounds: int = 1000) -> DataFrame:
    """Smallest reachable vertex; a round reads only blocks whose chunk has a changed vertex (partition pruning)."""
    edges = spark.read.parquet(path)
    labels = cut_lineage(edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct().withColumn("component", F.col("vid")))
    active = list(range(p))
    for _ in range(max_rounds):
        touched = edges.where(F.col("bi").isin(active) | F.col("bj").isin(active))
        forth = touched.join(labels.withColumnRenamed("vid", "src"), "src").select(F.col("dst").alias("vid"), "component")
        back = touched.join(labels.withColumnRenamed("vid", "dst"), "dst").select(F.col("src").alias("vid"), "component")
        fresh = cut_lineage(labels.unionByName(forth).unionByName(back).groupBy("vid").agg(F.min("component").alias("component")))
        changed = fresh.join(labels.withColumnRenamed("component", "old"), "vid").where("component < old").select(F.floor(F.col("vid") * p / n).cast("int").alias("c")).distinct().collect()
        labels, active = fresh, [r["c"] for r in changed]
        if not active:
            return labels
    raise RuntimeError(f"labels still change after {max_rounds} rounds")
