"""Dense numbers in a global order without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.session import cut_lineage

_ROW_BITS = 33


def dense_ids(df: DataFrame, keys: list[str], name: str = "id", base: int = 0, partitions: int | None = None) -> DataFrame:
    """``df`` with ``name`` = base + place of the row in the order of ``keys``.

    Rows are range-partitioned and sorted inside partitions; the driver sees one count for
    each partition and hands back one offset.
    """
    parts = (partitions,) if partitions else ()
    placed = cut_lineage(df.repartitionByRange(*parts, *keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", _ROW_BITS)
    counts = sorted(tuple(r) for r in placed.groupBy(part.alias("p")).count().collect())
    offsets, total = {}, base
    for p, n in counts:
        offsets[p] = total
        total += n
    if not offsets:
        return placed.withColumn(name, F.lit(None).cast("long")).drop("_at")
    table = F.create_map(*[x for p, o in offsets.items() for x in (F.lit(p).cast("long"), F.lit(o).cast("long"))])
    return placed.withColumn(name, F.element_at(table, part) + F.col("_at").bitwiseAND(F.lit((1 << _ROW_BITS) - 1))).drop("_at")
