"""Data model: edges, adjacency rows, list items, rules and the compressed graph."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ADJ = "vid long, nbrs array<long>"
RULES = "slice int, rid long, round int, body array<long>, freq long, replaced long"


@dataclass(frozen=True)
class CompressionConfig:
    """How a graph is cut and compressed.

    ``n_slices`` contiguous vertex ranges, or ranges that fit ``budget_words``; ``rounds`` of
    pair mining with threshold ``min_freq``; ``filter_mode`` single, cascade or none;
    ``physical`` kernel (one Arrow task for each slice), blocks (one slice over many tasks),
    relational, or auto.
    """

    n_slices: int = 1
    budget_words: int | None = None
    rounds: int = 3
    min_freq: int = 4
    filter_freq: int | None = None
    filter_mode: str = "single"
    physical: str = "auto"

    def __post_init__(self):
        if self.n_slices < 1 or self.rounds < 0 or self.min_freq < 2:
            raise ValueError("at least one slice, no negative rounds, a threshold of two or more")
        if self.filter_mode not in ("single", "cascade", "none"):
            raise ValueError(f"unknown filter mode {self.filter_mode}")

    @property
    def keep_freq(self) -> int:
        return self.min_freq if self.filter_freq is None else self.filter_freq


@dataclass
class CompressedGraph:
    """Original rows ``(slice, vid, nbrs)`` over vertices and rules, and the rules themselves.

    Items below ``n`` are vertices, the others are rules. A rule of round r only holds
    vertices and rules of earlier rounds.
    """

    n: int
    rows: DataFrame
    rules: DataFrame
    config: CompressionConfig = field(default_factory=CompressionConfig)

    def links(self) -> DataFrame:
        """``row, item, level``: every list entry; level 0 for vertices' lists, the round for rule bodies."""
        own = self.rows.select(F.col("vid").alias("row"), F.explode("nbrs").alias("item"), F.lit(0).alias("level"))
        return own.unionAll(self.rules.select(F.col("rid").alias("row"), F.explode("body").alias("item"), F.col("round").cast("int").alias("level")))


def to_adj(edges: DataFrame) -> DataFrame:
    """Ascending, duplicate-free neighbour lists; one exchange by source."""
    return edges.where("src IS NOT NULL AND dst IS NOT NULL").groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("nbrs")).withColumnRenamed("src", "vid")


def id_bound(adj: DataFrame, n: int) -> int:
    """``n``, or more where an id of ascending lists lies beyond it, so that rules get ids of their own."""
    return max(n, 1 + (adj.agg(F.greatest(F.max("vid"), F.max(F.element_at("nbrs", -1)))).first()[0] or 0))


def to_edges(adj: DataFrame) -> DataFrame:
    return adj.select(F.col("vid").alias("src"), F.explode("nbrs").alias("dst"))


def to_items(rows: DataFrame) -> DataFrame:
    """Long form ``slice, vid, pos, item`` of list rows."""
    return rows.select("slice", "vid", F.posexplode("nbrs").alias("pos", "item"))


def invalid_rows(adj: DataFrame) -> DataFrame:
    """Rows whose list is null, not ascending or holds a duplicate or a negative id."""
    nbrs = F.col("nbrs")
    rising = F.forall(F.zip_with(F.slice(nbrs, 1, F.size(nbrs) - 1), F.slice(nbrs, 2, F.size(nbrs)), lambda a, b: b > a), lambda x: x)
    return adj.where(nbrs.isNull() | (F.size(nbrs) > 1) & ~rising | F.exists(nbrs, lambda x: x < 0))


def validate_adj(adj: DataFrame) -> None:
    """Refuse lists that the pair bound does not hold for."""
    bad = invalid_rows(adj).take(1)
    if bad:
        raise ValueError(f"neighbour list of vertex {bad[0]['vid']} is not ascending and distinct")


def csr_offsets(adj: DataFrame, stride: int = 4096) -> DataFrame:
    """Offset of each list in the edge array, by sums over id ranges and a window inside each range."""
    from pyspark.sql import Window

    sized = adj.select("vid", F.size("nbrs").cast("long").alias("degree"), F.floor(F.col("vid") / stride).alias("part"))
    parts = sized.groupBy("part").agg(F.sum("degree").alias("total"))
    before = parts.alias("a").join(parts.alias("b"), F.col("b.part") < F.col("a.part"), "left").groupBy("a.part").agg(F.coalesce(F.sum("b.total"), F.lit(0)).alias("base"))
    inside = Window.partitionBy("part").orderBy("vid").rowsBetween(Window.unboundedPreceding, -1)
    return sized.join(before, "part").select("vid", (F.col("base") + F.coalesce(F.sum("degree").over(inside), F.lit(0))).alias("offset"), "degree")
