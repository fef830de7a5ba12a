"""Values that flow through lists and rules without expanding either.

``push`` sends a value from each row to its items; what reaches a rule goes on to the items
of its body, rules of later rounds first. ``pull`` gathers from items: each rule's partial
result is computed once, rules of earlier rounds first, and reused by every list that holds
it. An uncompressed graph is the special case without rules.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tightgraph.model import CompressedGraph
from tightgraph.plans.planner import small_enough
from tightgraph.session import cut_lineage

Aggregate = Callable[[str], Column]


def laid_out(df: DataFrame, column: str) -> DataFrame:
    """``df`` kept in memory (disk, if need be), dealt by ``column`` to as many partitions as a shuffle has: joins on it leave it where it is."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), column).persist()


@dataclass
class Linked:
    """``links (row, item, level)`` of a graph, ready for repeated joins.

    Each level is dealt by row once, and by item once a pull asks for it. Levels of rules
    that are checked to be small are broadcast, so they take no exchange of their own.
    """

    n: int
    links: DataFrame
    rounds: int

    def __post_init__(self):
        self._laid: dict[tuple[int, str], DataFrame] = {}

    @classmethod
    def of_rules(cls, g: CompressedGraph) -> Linked:
        links = cut_lineage(g.links())
        return cls(g.n, links, links.agg(F.max("level")).first()[0] or 0)

    @classmethod
    def of_edges(cls, edges: DataFrame, n: int) -> Linked:
        return cls(n, cut_lineage(edges.select(F.col("src").alias("row"), F.col("dst").alias("item"), F.lit(0).alias("level"))), 0)

    def at(self, level: int, by: str = "row") -> DataFrame:
        if (level, by) not in self._laid:
            own = self.links.where(F.col("level") == level).select("row", "item")
            self._laid[level, by] = F.broadcast(own) if level and small_enough(own) else laid_out(own, by)
        return self._laid[level, by]

    def send(self, level: int, values: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        """From ``row, *keys, value`` to ``item, *keys, value``, one row for each entry of a list of that level."""
        return self.at(level).join(values, "row").select("item", *keys, "value")

    def gather(self, level: int, values: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        """From ``item, *keys, value`` to ``row, *keys, value``, likewise."""
        return self.at(level, "item").join(values, "item").select("row", *keys, "value")

    def only_rules(self, df: DataFrame, column: str = "item") -> DataFrame:
        return df.where(F.col(column) >= self.n)

    def only_vertices(self, df: DataFrame, column: str = "item") -> DataFrame:
        return df.where(F.col(column) < self.n)

    def vertices(self) -> DataFrame:
        """Vertices that an edge touches."""
        return self.links.where("level = 0").select(F.col("row").alias("vid")).unionAll(self.only_vertices(self.links.select(F.col("item").alias("vid")), "vid")).distinct()

    def size(self) -> int:
        return self.links.count()

    def close(self) -> None:
        """Give back what is kept in memory."""
        for df in self._laid.values():
            df.unpersist()
        self._laid = {}


def descend(g: Linked, values: DataFrame, how: Aggregate = F.sum, keys: tuple[str, ...] = ()) -> DataFrame:
    """From ``item, *keys, value`` to the same over vertices alone: what is held by a rule goes on to its items.

    What has reached rules is summed for each level before it goes on; vertices are summed once.
    """
    total = lambda df: df.groupBy("item", *keys).agg(how("value").alias("value"))
    parts = [total(values)]
    for level in range(g.rounds, 0, -1):
        waiting = reduce(DataFrame.unionByName, [g.only_rules(p) for p in parts])
        parts.append(g.send(level, total(waiting).withColumnRenamed("item", "row"), keys))
    reached = reduce(DataFrame.unionByName, [g.only_vertices(p) for p in parts])
    return total(reached) if g.rounds else reached


def push(g: Linked, values: DataFrame, how: Aggregate = F.sum, keys: tuple[str, ...] = ()) -> DataFrame:
    """From ``row, value`` to ``item, value``: the aggregate over the rows that hold each vertex."""
    return descend(g, g.send(0, values, keys), how, keys)


def ascend(g: Linked, values: DataFrame, how: Aggregate = F.sum, keys: tuple[str, ...] = ()) -> DataFrame:
    """``item, *keys, value`` with each rule's aggregate over its items added."""
    known = values
    for level in range(1, g.rounds + 1):
        known = known.unionByName(g.gather(level, known, keys).groupBy("row", *keys).agg(how("value").alias("value")).withColumnRenamed("row", "item"))
    return known


def pull(g: Linked, values: DataFrame, how: Aggregate = F.sum, keys: tuple[str, ...] = ()) -> DataFrame:
    """From ``item, value`` to ``row, value``: the aggregate over each vertex's items."""
    return g.gather(0, ascend(g, values, how, keys), keys).groupBy("row", *keys).agg(how("value").alias("value"))


def degrees(g: Linked) -> DataFrame:
    """``vid, degree`` of the expanded lists."""
    one = g.vertices().select(F.col("vid").alias("item"), F.lit(1).cast("long").alias("value"))
    return pull(g, one).select(F.col("row").alias("vid"), F.col("value").alias("degree"))


def neighbors(g: Linked, ids: DataFrame) -> DataFrame:
    """``vid, nbr`` for the vertices in ``ids (vid)``; only their lists and the rules in them are touched."""
    asked = ids.select(F.col("vid").alias("row"), F.col("vid").alias("of"), F.lit(1).alias("value")).distinct()
    return push(g, asked, F.max, ("of",)).select(F.col("of").alias("vid"), F.col("item").alias("nbr"))


def has_edge(g: Linked, pairs: DataFrame) -> DataFrame:
    """``src, dst, found`` for asked pairs."""
    there = neighbors(g, pairs.select(F.col("src").alias("vid"))).select(F.col("vid").alias("src"), F.col("nbr").alias("dst"), F.lit(True).alias("found"))
    return pairs.join(there, ["src", "dst"], "left").select("src", "dst", F.coalesce("found", F.lit(False)).alias("found"))


def expand(g: Linked) -> DataFrame:
    """``src, dst`` edges of the expanded graph."""
    return neighbors(g, g.at(0).select(F.col("row").alias("vid"))).select(F.col("vid").alias("src"), F.col("nbr").alias("dst"))


def transpose(g: Linked) -> Linked:
    """The reversed graph: lists and rules swap sides, so a rule is entered from its items and left to its holders.

    Levels turn round so that ``push`` on the result visits rules in a valid order.
    """
    turned = g.links.select(F.col("item").alias("row"), F.col("row").alias("item"), "level")
    of_rule = g.links.where("level > 0").select(F.col("row").alias("rid"), F.col("level").alias("own")).distinct()
    named = turned.join(of_rule, F.col("row") == F.col("rid"), "left")
    level = F.when(F.col("own").isNull(), 0).otherwise(g.rounds + 1 - F.col("own"))
    return Linked(g.n, cut_lineage(named.select("row", "item", level.cast("int").alias("level"))), g.rounds)


def work_units(g: Linked) -> int:
    """Messages of one pass over everything."""
    return g.size()
