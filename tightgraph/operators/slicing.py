"""Budgeted slicing: contiguous vertex ranges whose worst pair table fits a memory budget."""

from __future__ import annotations

from math import ceil, comb, isqrt, sqrt

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def slice_by_vertices(adj: DataFrame, k: int) -> DataFrame:
    """Ranges of ``k`` ids; no data moves."""
    return adj.withColumn("slice", F.floor(F.col("vid") / k).cast("int"))


def slice_by_count(adj: DataFrame, n: int, slices: int) -> DataFrame:
    """``slices`` ranges of equal numbers of the ``n`` ids."""
    return slice_by_vertices(adj, max(1, ceil(n / slices)))


def largest_range(n: int, edges_per_vertex: float, budget_words: int, c_pair: float = sqrt(2), c_edge: float = 1.0) -> int:
    """Most vertices K with c_pair * sqrt(K) * n + c_edge * edges(K) within the budget, one at least."""
    low, high = 1, max(1, n)
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if c_pair * sqrt(mid) * n + c_edge * edges_per_vertex * mid <= budget_words else (low, mid - 1)
    return low


def slice_by_budget(adj: DataFrame, n: int, budget_words: int, c_pair: float = sqrt(2), c_edge: float = 1.0, stride: int | None = None) -> DataFrame:
    """Largest ranges that fit the budget, cut at multiples of ``stride`` ids.

    Degree sums of strides come to the driver (n / stride of them, 10,000 by default), which
    packs strides into slices; the slice of each stride goes back as a table joined by stride.
    """
    stride = stride or max(1, n // 10_000)
    part = F.floor(F.col("vid") / stride)
    sums = adj.groupBy(part.alias("part")).agg(F.sum(F.size("nbrs")).alias("edges")).toArrow()
    edges = dict(zip(sums.column("part").to_pylist(), sums.column("edges").to_pylist()))
    slices, number, start, held = [], 0, 0, 0
    for at in range(-(-n // stride)):
        more = edges.get(at, 0)
        wide = (at + 1 - start) * stride
        if at > start and c_pair * sqrt(wide) * n + c_edge * (held + more) > budget_words:
            number, start, held = number + 1, at, 0
        held += more
        slices.append(number)
    table = adj.sparkSession.createDataFrame(pa.table({"part": pa.array(range(len(slices)), pa.int64()), "slice": pa.array(slices, pa.int32())}))
    return adj.withColumn("part", part).join(table, "part").drop("part")


def split_hubs(adj: DataFrame, max_items: int) -> DataFrame:
    """``vid, seg, nbrs``: lists longer than ``max_items`` cut into segments."""
    n = F.size("nbrs")
    starts = F.sequence(F.lit(0), F.greatest(F.ceil(n / max_items).cast("int") - 1, F.lit(0)))
    return adj.select("vid", "nbrs", F.explode(starts).alias("seg")).select("vid", "seg", F.slice("nbrs", F.col("seg") * max_items + 1, F.lit(max_items)).alias("nbrs"))


def all_subset_words(n: int) -> int:
    """Entries that all neighbour subsets of two or more would take."""
    return sum(r * comb(n, r) for r in range(2, n + 1))


def subset_bounds(adj: DataFrame) -> DataFrame:
    """``n, lists, entries, bytes``: for each length of list, how many have it and what all subsets of one would take, as doubles."""
    by_length = adj.groupBy(F.size("nbrs").alias("n")).agg(F.count(F.lit(1)).alias("lists"))
    entries = F.col("n") * F.pow(F.lit(2.0), F.col("n") - 1) - F.col("n")
    return by_length.select("n", "lists", entries.alias("entries"), (4 * entries).alias("bytes"))


def pair_bound(n: int, k: int | None = None) -> int:
    """Most distinct consecutive pairs of ascending lists: overall, or in a slice of ``k`` lists."""
    return n * n // 2 if k is None else (isqrt(2 * k) + 1) * n


def gap_totals(rows: DataFrame) -> DataFrame:
    """``slice, vid, gaps``: how far each list reaches from its first to its last item."""
    nbrs = F.col("nbrs")
    gaps = F.zip_with(F.slice(nbrs, 2, F.size(nbrs)), F.slice(nbrs, 1, F.greatest(F.size(nbrs) - 1, F.lit(0))), lambda b, a: b - a)
    return rows.select("slice", "vid", F.aggregate(gaps, F.lit(0).cast("long"), lambda acc, x: acc + x).alias("gaps"))


def explain_slices(rows: DataFrame, n: int) -> DataFrame:
    """Per slice: lists, items, distinct pairs found and the bound on them."""
    from tightgraph.operators.rules import pair_counts

    size = rows.groupBy("slice").agg(F.count(F.lit(1)).alias("vertices"), F.sum(F.size("nbrs")).alias("items"))
    pairs = pair_counts(rows).groupBy("slice").agg(F.count(F.lit(1)).alias("pairs"))
    bound = (F.floor(F.sqrt(2.0 * F.col("vertices"))) + 1) * n
    return size.join(pairs, "slice", "left").select("slice", "vertices", "items", F.coalesce("pairs", F.lit(0)).alias("pairs"), bound.cast("long").alias("bound"))


def ranks_in_slice(rows: DataFrame) -> DataFrame:
    """Place of each vertex in its slice."""
    return rows.withColumn("place", F.row_number().over(Window.partitionBy("slice").orderBy("vid")) - 1)
