"""Ranks, components, distances, betweenness and triangles, on compressed or plain graphs alike."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.algos.flow import Linked, ascend, degrees, descend, pull, push
from tightgraph.algos.walks import dependency_sums, triangle_sum
from tightgraph.operators.components import star_components
from tightgraph.plans.planner import HELD_LINKS, small_enough
from tightgraph.session import cut_lineage

#: Sources whose walks are kept beside each other; their states are at most this many times the vertices.
SOURCE_BLOCK = 10_000
#: Values that a step of such a block may send along links, at most; they lie on disk while they are summed.
MESSAGES = 200_000_000


def pagerank(g: Linked, iterations: int = 10, damping: float = 0.85, dangling: str = "ignore", backward: Linked | None = None) -> DataFrame:
    """``vid, rank`` after a fixed number of iterations over the touched vertices.

    With ``backward``, the compressed in-lists, ranks are pulled instead of pushed: a rule's
    partial sum is computed once and shared by all lists that hold it.
    """
    if dangling not in ("ignore", "spread"):
        raise ValueError(f"unknown treatment of dangling vertices: {dangling}")
    vertices = cut_lineage(g.vertices().join(degrees(g), "vid", "left"))
    count = vertices.count()
    rank = vertices.withColumn("rank", F.lit(1.0 / max(count, 1)))
    for _ in range(iterations):
        share = rank.where("degree IS NOT NULL").select(F.col("vid").alias("row"), (F.col("rank") / F.col("degree")).alias("value"))
        if backward is None:
            inflow = push(g, share).select(F.col("item").alias("vid"), F.col("value").alias("inflow"))
        else:
            inflow = pull(backward, share.withColumnRenamed("row", "item")).select(F.col("row").alias("vid"), F.col("value").alias("inflow"))
        lost = 0.0
        if dangling == "spread":
            lost = (rank.where("degree IS NULL").agg(F.sum("rank")).first()[0] or 0.0) / count
        fresh = (1 - damping) / max(count, 1) + damping * (F.coalesce("inflow", F.lit(0.0)) + lost)
        rank = cut_lineage(vertices.join(inflow, "vid", "left").select("vid", "degree", fresh.alias("rank")))
    return rank.select("vid", "rank")


def connected_components(g: Linked, variant: str = "jump", max_rounds: int = 100) -> DataFrame:
    """``vid, component``: the smallest vertex reachable when directions are ignored.

    jump contracts stars over lists and rules as they are; minlabel sends labels along and
    against all lists until nothing changes.
    """
    if variant == "jump":
        return g.only_vertices(star_components(g.links, "row", "item"), "node").select(F.col("node").alias("vid"), "component")
    if variant != "minlabel":
        raise ValueError(f"unknown variant {variant}")
    labels = cut_lineage(g.vertices().withColumn("component", F.col("vid")))
    for _ in range(max_rounds):
        forth = push(g, labels.select(F.col("vid").alias("row"), F.col("component").alias("value")), F.min).select(F.col("item").alias("vid"), F.col("value").alias("component"))
        back = pull(g, labels.select(F.col("vid").alias("item"), F.col("component").alias("value")), F.min).select(F.col("row").alias("vid"), F.col("value").alias("component"))
        fresh = cut_lineage(labels.unionByName(forth).unionByName(back).groupBy("vid").agg(F.min("component").alias("component")))
        changed = fresh.join(labels.withColumnRenamed("component", "old"), "vid").where("component < old").limit(1).count()
        labels = fresh
        if not changed:
            return labels
    raise RuntimeError(f"labels still change after {max_rounds} rounds")


def bfs(g: Linked, sources: list[int], max_depth: int = 10_000) -> DataFrame:
    """``vid, dist``: fewest steps from any source; unreached vertices are left out."""
    spark = g.links.sparkSession
    frontier = spark.createDataFrame([(s,) for s in sorted(set(sources))], "vid long").withColumn("dist", F.lit(0))
    seen = cut_lineage(frontier)
    frontier = seen
    for depth in range(1, max_depth + 1):
        reached = push(g, frontier.select(F.col("vid").alias("row"), F.col("dist").alias("value")), F.min).select(F.col("item").alias("vid"))
        frontier = cut_lineage(reached.join(seen, "vid", "left_anti").withColumn("dist", F.lit(depth)))
        if frontier.isEmpty():
            break
        seen = cut_lineage(seen.unionByName(frontier))
    return seen


def sssp(g: Linked, source: int, weights: DataFrame | None = None, max_rounds: int = 10_000) -> DataFrame:
    """``vid, dist`` from one source; a step costs 1 or the entered vertex's ``weights (vid, w)``.

    Weights that differ by edge are refused: lists that share a rule could not hold them.
    """
    if weights is None:
        return bfs(g, [source], max_rounds).select("vid", F.col("dist").cast("double").alias("dist"))
    if set(weights.columns) != {"vid", "w"}:
        raise ValueError("weights are one per entered vertex: columns vid and w")
    spark = g.links.sparkSession
    dist = cut_lineage(spark.createDataFrame([(source, 0.0)], "vid long, dist double"))
    active = dist
    for _ in range(max_rounds):
        reached = push(g, active.select(F.col("vid").alias("row"), F.col("dist").alias("value")), F.min).select(F.col("item").alias("vid"), "value")
        offered = reached.join(weights, "vid").select("vid", (F.col("value") + F.col("w")).alias("offer"))
        active = cut_lineage(offered.join(dist, "vid", "left").where("dist IS NULL OR offer < dist").select("vid", F.col("offer").alias("dist")))
        if active.isEmpty():
            return dist
        dist = cut_lineage(dist.unionByName(active).groupBy("vid").agg(F.min("dist").alias("dist")))
    raise RuntimeError(f"distances still change after {max_rounds} rounds")


def betweenness(g: Linked, sources: list[int] | None = None, max_depth: int = 1000, block: int = SOURCE_BLOCK, held: int = HELD_LINKS) -> DataFrame:
    """``vid, bc``: dependencies of the given sources, or of all vertices.

    A graph of at most ``held`` links is held by every task, and tasks share the sources. A
    larger one is joined with the states of its sources, about ``block`` of them together, or
    as many as send ``MESSAGES`` values if that is less.
    """
    spark = g.links.sparkSession
    asked = None if sources is None else spark.createDataFrame([(s,) for s in sorted(set(sources))], "vid long")
    if small_enough(g.links, held):
        return dependency_sums(g.links, cut_lineage(g.vertices()) if asked is None else asked, max_depth)
    if asked is not None:
        return _dependencies(g, asked, max_depth)
    every = cut_lineage(g.vertices())
    blocks = max(1, math.ceil(every.count() / max(1, min(block, MESSAGES // max(g.size(), 1)))))
    parts = [cut_lineage(_dependencies(g, every.where(F.pmod(F.xxhash64("vid"), F.lit(blocks)) == b), max_depth)) for b in range(blocks)]
    return parts[0] if blocks == 1 else reduce(DataFrame.unionByName, parts).groupBy("vid").agg(F.sum("bc").alias("bc"))


def _dependencies(g: Linked, sources: DataFrame, max_depth: int) -> DataFrame:
    start = sources.select(F.col("vid").alias("s"), "vid", F.lit(1.0).alias("sigma"))
    levels = [cut_lineage(start)]
    seen = levels[0].select("s", "vid")
    for _ in range(max_depth):
        sent = levels[-1].select(F.col("vid").alias("row"), "s", F.col("sigma").alias("value"))
        reached = push(g, sent, F.sum, ("s",)).select("s", F.col("item").alias("vid"), F.col("value").alias("sigma"))
        fresh = cut_lineage(reached.join(seen, ["s", "vid"], "left_anti"))
        if fresh.isEmpty():
            break
        levels.append(fresh)
        seen = cut_lineage(seen.unionByName(fresh.select("s", "vid")))
    done = levels[-1].withColumn("delta", F.lit(0.0))
    every = done
    for level in reversed(levels[:-1]):
        owed = done.select(F.col("vid").alias("item"), "s", ((1 + F.col("delta")) / F.col("sigma")).alias("value"))
        gathered = pull(g, owed, F.sum, ("s",)).select("s", F.col("row").alias("vid"), "value")
        done = cut_lineage(level.join(gathered, ["s", "vid"], "left").withColumn("delta", F.col("sigma") * F.coalesce("value", F.lit(0.0))).drop("value"))
        every = every.unionByName(done)
    return every.where("vid <> s").groupBy("vid").agg(F.sum("delta").alias("bc"))


def symmetrize(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dst").select("src", "dst").union(edges.where("src <> dst").select(F.col("dst"), F.col("src"))).distinct()


def orient_by_degree(edges: DataFrame) -> DataFrame:
    """Each undirected edge once, from the end of lower (degree, id); lists get at most sqrt(2E) long."""
    both = symmetrize(edges)
    degree = both.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("d"))
    ranked = both.join(degree.select(F.col("v").alias("src"), F.col("d").alias("ds")), "src").join(degree.select(F.col("v").alias("dst"), F.col("d").alias("dd")), "dst")
    return ranked.where("struct(ds, src) < struct(dd, dst)").select("src", "dst")


def triangles(g: Linked, held: int = HELD_LINKS) -> int:
    """Triangles of an oriented graph (``orient_by_degree``), whose lists are never expanded.

    A graph of at most ``held`` links is held by every task, which walks from the lists' items
    to theirs. Otherwise:

    Two items i, j of one list ask how many w under i have an x under j in their own list. Lists
    with the same two items ask together; then rules are opened one level at a time, first those
    of i, then those of j, and equal questions meet again at every level. Last, w's list answers
    as it is: x lies in it where x itself or a rule above x is one of its items.
    """
    lists = g.at(0)
    if small_enough(g.links, held):
        return triangle_sum(g.links, lists.select(F.col("row").alias("vid")).distinct())
    asked = lists.withColumnRenamed("item", "j").join(lists, "row").groupBy("item", "j").agg(F.count(F.lit(1)).alias("value"))
    below_i = cut_lineage(descend(g, asked, F.sum, ("j",)))
    below_j = cut_lineage(descend(g, below_i.select(F.col("item").alias("w"), F.col("j").alias("item"), "value"), F.sum, ("w",)))
    above_x = ascend(g, below_j, F.sum, ("w",)).withColumnRenamed("w", "row")
    return int(lists.join(above_x, ["row", "item"]).agg(F.sum("value")).first()[0] or 0)
