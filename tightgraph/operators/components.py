"""Connected components of an edge table by alternating star contraction.

Every round is two joins against a minimum per node, so a node with very many
neighbours is pre-aggregated before it is shuffled and its join side can be split
by adaptive skew handling. Rounds are logarithmic in the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.session import cut_lineage


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a")
    return (
        moved.select(F.col("b").alias("a"), F.col("m").alias("b"))
        .unionAll(least.select("a", F.col("m").alias("b")))
        .where("a <> b")
        .distinct()
    )


def star_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 64) -> DataFrame:
    """Label every node that has an edge with the smallest node of its component.

    Null ends and self loops say nothing about a second node: self loops label the node
    with itself, null ends are ignored. Returns ``node, component``; isolated nodes do not
    appear in an edge table and so are the caller's to add.
    """
    pairs = edges.select(F.col(src).alias("u"), F.col(dst).alias("v")).where("u IS NOT NULL AND v IS NOT NULL")
    loops = pairs.where("u = v").select(F.col("u").alias("node"), F.col("u").alias("component"))
    forest = cut_lineage(pairs.where("u <> v").select(F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b")).distinct())
    seen = None
    for _ in range(max_rounds):
        mark = forest.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
        if tuple(mark) == seen or mark[0] == 0:
            break
        seen = tuple(mark)
        forest = cut_lineage(_small_star(_large_star(forest)))
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    labelled = forest.select(F.col("a").alias("node"), F.col("b").alias("component"))
    roots = forest.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    return labelled.unionAll(roots).unionAll(loops).groupBy("node").agg(F.min("component").alias("component"))
