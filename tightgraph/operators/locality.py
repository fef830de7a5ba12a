"""Renumbering for small gaps: breadth-first order over vertices and rules, and control orders."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.model import CompressedGraph
from tightgraph.operators import blocks
from tightgraph.operators.components import star_components
from tightgraph.operators.ids import dense_ids
from tightgraph.session import cut_lineage

#: Undirected links that one task may order by itself.
LOCAL_LINKS = 4_000_000
#: Ids of an order that the driver and every task may hold.
HELD_IDS = 16_000_000


def _both_ways(links: DataFrame) -> DataFrame:
    a = links.select(F.col("row").alias("u"), F.col("item").alias("v"))
    return a.unionAll(a.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct()


def _walk(table: pa.Table) -> pa.Table:
    u, v = table.column("u").to_numpy(), table.column("v").to_numpy()
    ids, packed = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = packed[: len(u)], packed[len(u) :]
    order = np.lexsort((b, a))
    b = b[order]
    start = np.searchsorted(a[order], np.arange(len(ids) + 1))
    rank, at = np.full(len(ids), -1, np.int64), 0
    for root in range(len(ids)):
        if rank[root] >= 0:
            continue
        frontier = np.array([root])
        while len(frontier):
            rank[frontier] = at + np.arange(len(frontier))
            at += len(frontier)
            near = np.concatenate([b[start[x] : start[x + 1]] for x in frontier])
            near = near[rank[near] < 0]
            _, first = np.unique(near, return_index=True)
            frontier = near[np.sort(first)]
    return pa.table({"old_id": ids, "new_id": rank})


def bfs_order(g: CompressedGraph, local: bool | None = None, max_levels: int = 10_000) -> DataFrame:
    """``old_id, new_id``: visit order from the smallest id of each component, over lists and rules.

    A level is ordered by (place of the first discovering vertex, id), as a queue would. Small
    graphs are walked in one task; of larger ones the first component over blocks of lists, and
    what it leaves, or a graph with too many ids, level by level, all components together.
    """
    if local is None:
        rows = all_rows(g)
        items, low, top = rows.agg(F.sum(F.size("nbrs")), F.min(F.least("vid", F.array_min("nbrs"))), F.max(F.greatest("vid", F.array_max("nbrs")))).first()
        if (items or 0) > LOCAL_LINKS // 2 and low >= 0 and top < blocks.MOST_IDS:
            return _first_then_rest(rows, top, max_levels)
    return _order_links(g.links(), local, max_levels)


def _first_then_rest(rows: DataFrame, top: int, max_levels: int) -> DataFrame:
    order, rest = blocks.first_component(rows, top)
    placed = blocks.order_rows(rows.sparkSession, order)
    rest = cut_lineage(rest)
    if rest.isEmpty():
        return placed
    return placed.unionByName(_order_links(rest, None, max_levels).select("old_id", (F.col("new_id") + len(order)).alias("new_id")))


def _order_links(links: DataFrame, local: bool | None, max_levels: int) -> DataFrame:
    """``old_id, new_id`` over links ``row, item``."""
    links = cut_lineage(_both_ways(links))
    if local is None:
        local = links.count() <= LOCAL_LINKS
    if local:
        return links.groupBy(F.lit(0).alias("g")).applyInArrow(_walk, "old_id long, new_id long")
    root_of = cut_lineage(star_components(links, "u", "v").withColumnRenamed("node", "vid"))
    roots = root_of.where("vid = component").select("vid")
    level = cut_lineage(dense_ids(roots, ["vid"], "rank").withColumn("level", F.lit(0)))
    seen, parts = level.select("vid"), [level]
    for depth in range(1, max_levels + 1):
        found = links.join(level.select(F.col("vid").alias("u"), "rank"), "u").groupBy(F.col("v").alias("vid")).agg(F.min("rank").alias("from"))
        fresh = cut_lineage(found.join(seen, "vid", "left_anti"))
        if fresh.isEmpty():
            break
        level = cut_lineage(dense_ids(fresh, ["from", "vid"], "rank").select("vid", "rank", F.lit(depth).alias("level")))
        parts.append(level)
        seen = cut_lineage(seen.unionByName(level.select("vid")))
    every = parts[0].select("vid", "rank", "level")
    for part in parts[1:]:
        every = every.unionByName(part)
    placed = dense_ids(every.join(root_of, "vid"), ["component", "level", "rank"], "new_id")
    return placed.select(F.col("vid").alias("old_id"), "new_id")


def order_by(g: CompressedGraph, how: str, seed: int = 7) -> DataFrame:
    """Control orders: identity, degree (high first), random."""
    links = g.links()
    ids = links.select(F.col("row").alias("old_id")).unionAll(links.select(F.col("item").alias("old_id"))).distinct()
    if how == "identity":
        return dense_ids(ids, ["old_id"], "new_id")
    if how == "degree":
        degree = _both_ways(links).groupBy(F.col("u").alias("old_id")).agg((-F.count(F.lit(1))).alias("k"))
        return dense_ids(degree, ["k", "old_id"], "new_id").select("old_id", "new_id")
    if how == "random":
        return dense_ids(ids.withColumn("k", F.xxhash64("old_id", F.lit(seed))), ["k", "old_id"], "new_id").select("old_id", "new_id")
    raise ValueError(f"unknown order {how}")


def apply_perm(rows: DataFrame, perm: DataFrame) -> DataFrame:
    """``vid, nbrs`` (vertices and rules alike) under new ids, lists sorted again; an order of moderate size goes to every task."""
    perm = cut_lineage(perm.select("old_id", "new_id"))
    count, low, top = perm.agg(F.count("old_id"), F.min("old_id"), F.max("old_id")).first()
    if 0 < count <= HELD_IDS and low >= 0 and top < blocks.MOST_IDS:
        table = perm.toArrow()
        return blocks.permuted(rows, table.column("old_id").to_numpy(), table.column("new_id").to_numpy(), top)
    items = rows.select("vid", F.explode("nbrs").alias("item"))
    moved = items.join(perm.select(F.col("old_id").alias("item"), F.col("new_id").alias("to")), "item").select("vid", "to")
    lists = moved.join(perm.select(F.col("old_id").alias("vid"), F.col("new_id").alias("from")), "vid").groupBy("from").agg(F.array_sort(F.collect_list("to")).alias("nbrs"))
    return lists.select(F.col("from").alias("vid"), "nbrs")


def all_rows(g: CompressedGraph) -> DataFrame:
    """Lists of vertices and rules as ``vid, nbrs``."""
    return g.rows.select("vid", "nbrs").unionByName(g.rules.select(F.col("rid").alias("vid"), F.col("body").alias("nbrs")))


def log_gap(rows: DataFrame, first: str = "skip") -> DataFrame:
    """``log_gap``: sum of log2 differences of sorted lists; ``first='source'`` adds that of the first item to its row."""
    if first not in ("skip", "source"):
        raise ValueError(f"unknown treatment of the first item: {first}")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            vids, sizes, items = blocks.lists_of(batch)
            row, items = blocks.sorted_lists(sizes, items)
            inside = row[1:] == row[:-1]
            row, gap = row[1:][inside], np.diff(items)[inside]
            own = np.bincount(row, np.log2(np.maximum(gap, 1)), len(vids))
            if first == "source":
                some = np.flatnonzero(sizes)
                own[some] += np.log2(np.abs(items[(np.cumsum(sizes) - sizes)[some]] - vids[some]) + 1)
            own[row[gap == 0]] = 0.0  # a repeated item has no logarithm, nor has its list
            yield pa.RecordBatch.from_arrays([pa.array([own.sum()], pa.float64())], ["bits"])

    return rows.select("vid", "nbrs").mapInArrow(work, "bits double").agg(F.coalesce(F.sum("bits"), F.lit(0.0)).alias("log_gap"))


def choose_order(g: CompressedGraph) -> tuple[str, DataFrame]:
    """Breadth-first or identity, whichever has the lower log gap."""
    best = None
    for how in ("identity", "bfs"):
        perm = cut_lineage(bfs_order(g) if how == "bfs" else order_by(g, how))
        gap = log_gap(apply_perm(all_rows(g), perm)).first()[0]
        if best is None or gap < best[0]:
            best = gap, how, perm
    return best[1], best[2]


