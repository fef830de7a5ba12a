"""Parallel pair-rule compression in relational form.

A round counts all neighbouring pairs of all lists, keeps the frequent ones as rules and
rewrites every list as a scan from the left would. The scan needs no loop: among the
positions where a rule matches, a run of consecutive ones is served at its first, third,
fifth ... position, since a match is only blocked by the one right before it being taken.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tightgraph.model import RULES, CompressedGraph, CompressionConfig, to_items
from tightgraph.operators.ids import dense_ids
from tightgraph.operators.slicing import slice_by_budget, slice_by_count
from tightgraph.session import cut_lineage


def _pairs(nbrs: Column) -> Column:
    n = F.size(nbrs)
    return F.zip_with(F.slice(nbrs, 1, F.greatest(n - 1, F.lit(0))), F.slice(nbrs, 2, n), lambda a, b: F.struct(a.alias("a"), b.alias("b")))


def pair_counts(rows: DataFrame) -> DataFrame:
    """``slice, a, b, freq`` of neighbouring items; one exchange, summed before it."""
    return rows.select("slice", F.explode(_pairs(F.col("nbrs"))).alias("p")).groupBy("slice", F.col("p.a").alias("a"), F.col("p.b").alias("b")).agg(F.count(F.lit(1)).alias("freq"))


def frequent_pairs(counts: DataFrame, min_freq: int = 4) -> DataFrame:
    return counts.where(F.col("freq") >= min_freq)


def assign_rule_ids(pairs: DataFrame, n: int, slices: int, used: DataFrame | None = None) -> DataFrame:
    """``rid``: the l-th rule of slice s is n + s + slices * l, so no slice has to know of another.

    ``used`` has the number of rules that each slice already has.
    """
    placed = dense_ids(pairs, ["slice", "a", "b"], "at")
    first = placed.groupBy("slice").agg(F.min("at").alias("first"))
    local = placed.join(F.broadcast(first), "slice")
    if used is not None:
        local = local.join(F.broadcast(used), "slice", "left")
    had = F.coalesce(F.col("used"), F.lit(0)) if used is not None else F.lit(0)
    number = F.col("at") - F.col("first") + had
    return local.select("slice", (F.lit(n) + F.col("slice") + F.lit(slices) * number).alias("rid"), "a", "b", "freq")


def replace_pairs(rows: DataFrame, rules: DataFrame) -> DataFrame:
    """``slice, vid, nbrs`` after one scan from the left; rules need ``slice, rid, a, b``."""
    items = to_items(rows)
    order = Window.partitionBy("slice", "vid").orderBy("pos")
    paired = items.withColumn("next", F.lead("item").over(order))
    hits = paired.join(rules.select("slice", F.col("a").alias("item"), F.col("b").alias("next"), "rid"), ["slice", "item", "next"], "left")
    by_hit = Window.partitionBy("slice", "vid", F.col("rid").isNotNull()).orderBy("pos")
    island = hits.withColumn("run", F.when(F.col("rid").isNotNull(), F.col("pos") - F.row_number().over(by_hit)))
    run = Window.partitionBy("slice", "vid", "run")
    taken = island.withColumn("taken", F.col("rid").isNotNull() & ((F.col("pos") - F.min("pos").over(run)) % 2 == 0))
    kept = taken.withColumn("gone", F.coalesce(F.lag("taken").over(order), F.lit(False))).where(~F.col("gone"))
    entry = F.struct("pos", F.when(F.col("taken"), F.col("rid")).otherwise(F.col("item")).alias("item"))
    lists = kept.groupBy("slice", "vid").agg(F.array_sort(F.collect_list(entry)).alias("entries"))
    return lists.select("slice", "vid", F.transform("entries", lambda e: e["item"]).alias("nbrs"))


def slice_graph(adj: DataFrame, n: int, config: CompressionConfig) -> DataFrame:
    if config.budget_words is not None:
        return slice_by_budget(adj, n, config.budget_words).select("slice", "vid", "nbrs")
    return slice_by_count(adj, n, config.n_slices).select("slice", "vid", "nbrs")


def mine_rounds(rows: DataFrame, n: int, config: CompressionConfig, slices: int) -> tuple[DataFrame, DataFrame, list[dict]]:
    """All rounds before filtering: rewritten rows, rules, and a small report of each round."""
    spark = rows.sparkSession
    rows = cut_lineage(rows)
    rules = spark.createDataFrame([], RULES)
    report = []
    for number in range(1, config.rounds + 1):
        fresh = frequent_pairs(pair_counts(rows), config.min_freq)
        used = rules.groupBy("slice").agg(F.count(F.lit(1)).alias("used"))
        named = cut_lineage(assign_rule_ids(fresh, n, slices, used))
        count = named.count()
        report.append({"round": number, "rules": count})
        if count == 0:
            break
        rows = cut_lineage(replace_pairs(rows, named))
        hits = rows.select("slice", F.explode("nbrs").alias("rid")).where(F.col("rid") >= n).groupBy("slice", "rid").agg(F.count(F.lit(1)).alias("replaced"))
        made = named.join(hits, ["slice", "rid"], "left").select(
            "slice", "rid", F.lit(number).alias("round"), F.array("a", "b").alias("body"), "freq", F.coalesce("replaced", F.lit(0)).cast("long").alias("replaced")
        )
        rules = cut_lineage(rules.unionByName(made))
    return rows, rules, report


def _inline(rows: DataFrame, key: list[str], column: str, bodies: DataFrame) -> DataFrame:
    """Replace items that have a row in ``bodies (slice, rid, full)`` by that row's array."""
    items = rows.select(*key, F.posexplode_outer(column).alias("pos", "item"))
    full = items.join(bodies.withColumnRenamed("rid", "item"), ["slice", "item"], "left")
    entry = F.struct("pos", F.when(F.col("full").isNotNull(), F.col("full")).when(F.col("item").isNotNull(), F.array("item")).otherwise(F.array().cast("array<long>")).alias("part"))
    lists = full.groupBy(*key).agg(F.array_sort(F.collect_list(entry)).alias("parts"))
    return lists.select(*key, F.flatten(F.transform("parts", lambda e: e["part"])).alias(column))


def filter_rules(rows: DataFrame, rules: DataFrame, n: int, keep_freq: int, mode: str = "single") -> tuple[DataFrame, DataFrame]:
    """Undo rules that stand fewer than ``keep_freq`` times in vertices' lists.

    single: one count decides about all rules, and what they stood for replaces them in lists
    and in the bodies of kept rules. cascade: the last round is decided first, and what its
    undone rules give back counts for the earlier ones.
    """
    if mode == "none":
        return rows, rules
    last = rules.agg(F.max("round")).first()[0] or 0
    if mode == "cascade":
        for number in range(last, 0, -1):
            few = _rare(rows, rules.where(F.col("round") == number), n, keep_freq)
            gone = rules.join(few, ["slice", "rid"], "left_semi").select("slice", "rid", F.col("body").alias("full"))
            rows = cut_lineage(_inline(rows, ["slice", "vid"], "nbrs", gone))
            kept = rules.join(few, ["slice", "rid"], "left_anti")
            bodies = _inline(kept.select("slice", "rid", "body"), ["slice", "rid"], "body", gone)
            rules = cut_lineage(kept.drop("body").join(bodies, ["slice", "rid"]).select(*rules.columns))
        return rows, rules
    few = cut_lineage(_rare(rows, rules, n, keep_freq))
    gone = None
    for number in range(1, last + 1):
        these = rules.where(F.col("round") == number).join(few, ["slice", "rid"], "left_semi").select("slice", "rid", "body")
        grown = these.select("slice", "rid", F.col("body").alias("full")) if gone is None else _inline(these, ["slice", "rid"], "body", gone).withColumnRenamed("body", "full")
        gone = cut_lineage(grown if gone is None else gone.unionByName(grown))
    if gone is None:
        return rows, rules
    kept = rules.join(few, ["slice", "rid"], "left_anti")
    bodies = _inline(kept.select("slice", "rid", "body"), ["slice", "rid"], "body", gone)
    return _inline(rows, ["slice", "vid"], "nbrs", gone), kept.drop("body").join(bodies, ["slice", "rid"]).select(*rules.columns)


def _rare(rows: DataFrame, rules: DataFrame, n: int, keep_freq: int) -> DataFrame:
    found = rows.select("slice", F.explode("nbrs").alias("rid")).where(F.col("rid") >= n).groupBy("slice", "rid").agg(F.count(F.lit(1)).alias("n"))
    return rules.select("slice", "rid").join(found, ["slice", "rid"], "left").where(F.coalesce("n", F.lit(0)) < keep_freq).select("slice", "rid")


def decompress(g: CompressedGraph) -> DataFrame:
    """``vid, nbrs`` as they were: full bodies from the lowest rules up, then one replacement in the lists."""
    full = None
    last = g.rules.agg(F.max("round")).first()[0] or 0
    for number in range(1, last + 1):
        these = g.rules.where(F.col("round") == number).select("slice", "rid", "body")
        grown = these if full is None else _inline(these, ["slice", "rid"], "body", full)
        grown = grown.select("slice", "rid", F.col("body").alias("full"))
        full = cut_lineage(grown if full is None else full.unionByName(grown))
    rows = g.rows if full is None else _inline(g.rows, ["slice", "vid"], "nbrs", full)
    return rows.select("vid", F.array_sort("nbrs").alias("nbrs"))


def fake_rules(rules: DataFrame, min_freq: int) -> DataFrame:
    """Rules that were frequent when counted but replaced fewer times than the threshold."""
    return rules.where(F.col("replaced") < min_freq)


def round_saving(rules: DataFrame) -> DataFrame:
    """Words saved by each round: one for each replacement, less three for each rule."""
    return rules.groupBy("round").agg(F.count(F.lit(1)).alias("rules"), F.sum("freq").alias("freq"), F.sum("replaced").alias("replaced"), (F.sum("replaced") - 3 * F.count(F.lit(1))).alias("saving"))


def merge_slices(graphs: list[CompressedGraph]) -> CompressedGraph:
    """Union of graphs over the same ids; rule ids are disjoint by construction."""
    first, *others = graphs
    rows, rules = first.rows, first.rules
    for g in others:
        rows, rules = rows.unionByName(g.rows), rules.unionByName(g.rules)
    return CompressedGraph(first.n, rows, rules, first.config)


def dedup_bodies(g: CompressedGraph) -> CompressedGraph:
    """Equal bodies of different slices become one rule, rounds in order so that later bodies can meet.

    The result is one slice: its rules are looked up whatever the slice of a list.
    """
    key = F.lit(0).alias("slice")
    rows = g.rows.select(key, "vid", "nbrs")
    rules = cut_lineage(g.rules.drop("slice").select(key, *[c for c in g.rules.columns if c != "slice"]))
    last = rules.agg(F.max("round")).first()[0] or 0
    for number in range(1, last + 1):
        level = rules.where(F.col("round") == number)
        same = level.groupBy("body").agg(F.min("rid").alias("to"))
        rename = cut_lineage(level.join(same, "body").where("rid <> to").select("slice", "rid", F.array("to").alias("full")))
        rows = cut_lineage(_inline(rows, ["slice", "vid"], "nbrs", rename))
        later = _inline(rules.select("slice", "rid", "body"), ["slice", "rid"], "body", rename)
        rules = cut_lineage(rules.drop("body").join(later, ["slice", "rid"]).join(rename.select("slice", "rid"), ["slice", "rid"], "left_anti").select(*g.rules.columns))
    return CompressedGraph(g.n, rows, rules, g.config)


def compress(adj: DataFrame, n: int, config: CompressionConfig = CompressionConfig()) -> CompressedGraph:
    """Slice, mine, filter and merge. ``physical`` picks the plan; both give the same rules and lists."""
    from tightgraph.operators.blocks import TooMany, compress_blocks
    from tightgraph.operators.kernel import compress_slices
    from tightgraph.plans.planner import choose_physical

    rows = slice_graph(adj, n, config)
    slices = (rows.agg(F.max("slice")).first()[0] or 0) + 1 if config.budget_words is not None else config.n_slices
    physical = choose_physical(rows, n, config)
    if physical == "kernel":
        return compress_slices(rows, n, config, slices)
    if physical == "blocks":
        try:
            return compress_blocks(rows, n, config)
        except TooMany:
            pass
    rows, rules, _ = mine_rounds(rows, n, config, slices)
    rows, rules = filter_rules(rows, rules, n, config.keep_freq, config.filter_mode)
    return CompressedGraph(n, cut_lineage(rows), cut_lineage(rules), config)
