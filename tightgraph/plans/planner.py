"""Physical choices above the DataFrame API, each with the size it was made from."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.model import CompressionConfig

#: Items of one slice that a Python worker may hold; eight-byte words times a small factor.
KERNEL_ITEMS = 5_000_000
BROADCAST_ROWS = 200_000
#: Links of a graph that every Python worker may hold as lists, four bytes each, and sixteen more while all are walked at once.
HELD_LINKS = 16_000_000


def choose_physical(rows: DataFrame, n: int, config: CompressionConfig) -> str:
    """kernel if every slice fits one task, blocks if a single one does not, else relational."""
    if config.physical != "auto":
        return config.physical
    most = rows.groupBy("slice").agg(F.sum(F.size("nbrs")).alias("items")).agg(F.max("items")).first()[0] or 0
    if most <= KERNEL_ITEMS:
        return "kernel"
    whole = config.n_slices == 1 and config.budget_words is None and config.filter_mode != "cascade"
    return "blocks" if whole and n < 1 << 30 else "relational"


def small_enough(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether ``df`` has at most ``rows`` rows, found without reading further."""
    return df.limit(rows + 1).count() <= rows
