"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks.

Sources take weights in turn and share the size of everything; a target stops at
``max_epochs`` times its source, and what is over goes to the others by weight. The words
are handed out as equal blocks, each to the source with the highest quotient
target / (2 * blocks so far + 1), which is the same as rounding target / divisor for the one
divisor that gives the right total, so no block is ever listed. A block is ``block_tokens`` words,
or the smallest source's size if that is less, so that every source can take one. Inside a
source its words are handed on in the same way, one by one, to shards of some thousand rows
(at most ``MAX_SHARDS`` of them, larger then), so a small shard loses no remainder. A shard lays
its rows out in an order drawn by seed, id and text, and its words are what that order gives
from the front, going round again if it has to: a draw of whole documents but for the last.

Defined cases: a null text has size 0 and is never taken; null is a source of its own, last
in order; rows that repeat are sized and taken one by one; an empty table gives no rows.
Rows that are alike in id and text share a shard.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tightgraph.llm.representatives import fitted, free_names
from tightgraph.session import cut_lineage

SEED = 20
WEIGHTS = (5.0, 2.0, 1.0)
MAX_EPOCHS = 3
BLOCK_TOKENS = 16
SHARD_ROWS = 4096
#: Shards of a source: one task apportions them.
MAX_SHARDS = 100_000
#: The table of sources is handled on the driver; more sources than this are refused.
MAX_SOURCES = 1_000_000
_SPACE = "[\\x20\\x09-\\x0D]+"


def word_count(text: Column) -> Column:
    """Words between runs of space and the ASCII controls 9 to 13; 0 for null."""
    return F.coalesce(F.size(F.filter(F.split(text, _SPACE), lambda w: w != "")), F.lit(0)).cast("long")


def reshared_targets(sizes: np.ndarray, weights: np.ndarray, max_epochs: float) -> np.ndarray:
    """Shares of the total by weight, none above its cap, the excess reshared by weight."""
    cap, out, open_ = max_epochs * sizes, np.zeros(len(sizes)), np.ones(len(sizes), bool)
    rest = float(sizes.sum())
    while open_.any():
        share = rest * weights / weights[open_].sum()
        over = open_ & (share > cap)
        if not over.any():
            out[open_] = share[open_]
            break
        out[over] = cap[over]
        rest -= float(cap[over].sum())
        open_ &= ~over
    return out


def sainte_lague(votes: np.ndarray, seats: int, most: np.ndarray) -> np.ndarray:
    """Seats by highest quotients votes / (2k + 1), at most ``most`` for each; ties go to the earlier.

    A start below the answer comes from rounding by a divisor; the few seats that are left
    are handed out one by one from a heap.
    """
    votes, most = np.asarray(votes, float), np.asarray(most, np.int64)
    seats = int(min(seats, most[votes > 0].sum())) if len(votes) else 0
    given = np.zeros(len(votes), np.int64)
    low, high = 0.0, max(float(votes.sum()), 1.0) * 4
    for _ in range(200):
        middle = (low + high) / 2
        if middle in (low, high):
            break
        if np.minimum(np.floor(votes / middle + 0.5), most).sum() > seats:
            low = middle
        else:
            high = middle
    given = np.minimum(np.floor(votes / high + 0.5), most).astype(np.int64)
    queue = [(-votes[k] / (2 * given[k] + 1), k) for k in range(len(votes)) if given[k] < most[k] and votes[k] > 0]
    heapq.heapify(queue)
    for _ in range(seats - int(given.sum())):
        _, k = heapq.heappop(queue)
        given[k] += 1
        if given[k] < most[k]:
            heapq.heappush(queue, (-votes[k] / (2 * given[k] + 1), k))
    return given


def _shard_quotas(key: tuple, shards: pd.DataFrame) -> pd.DataFrame:
    shards = shards.sort_values("shard")
    size = shards["shard_size"].to_numpy()
    quota = sainte_lague(size, int(shards["words"].iloc[0]), shards["max_words"].to_numpy())
    return pd.DataFrame({"rank": shards["rank"], "shard": shards["shard"], "shard_size": size, "quota": quota})


def source_plan(sized: DataFrame, weights: tuple[float, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS, block_tokens: int = BLOCK_TOKENS, shard_rows: int = SHARD_ROWS) -> pd.DataFrame:
    """One row for each source: rank, size, target, words in whole blocks and number of shards."""
    rows = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    rows.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode()))
    plan = pd.DataFrame({"source": pd.Series([r["source"] for r in rows], dtype=object), "source_size": np.array([r["source_size"] for r in rows], np.int64), "n": np.array([r["n"] for r in rows], np.int64)})
    plan["rank"] = np.arange(len(plan))
    share = np.array([weights[k % len(weights)] for k in range(len(plan))], float)
    plan["target"] = reshared_targets(plan["source_size"].to_numpy(float), share, max_epochs)
    total = int(plan["source_size"].sum())
    block = min([block_tokens, *plan["source_size"][plan["source_size"] > 0]])
    plan["words"] = block * sainte_lague(plan["target"].to_numpy(), total // block, max_epochs * plan["source_size"].to_numpy() // block)
    plan["shards"] = np.clip(-(-plan["n"] // shard_rows), 1, MAX_SHARDS) if len(plan) else plan["n"]
    return plan


def select_blocks(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[float, ...] = WEIGHTS,
    max_epochs: int = MAX_EPOCHS, block_tokens: int = BLOCK_TOKENS, shard_rows: int = SHARD_ROWS, seed: int = SEED,
) -> DataFrame:
    """One row for each input row: ``doc_id, text_hash, size, source_size, target, taken``."""
    sized = cut_lineage(
        docs.select(
            F.col(id_col).alias("doc_id"),
            F.col(source_col).cast("string").alias("source"),
            word_count(F.col(text_col).cast("string")).alias("size"),
            F.xxhash64(F.col(text_col).cast("string")).alias("text_hash"),
            F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.md5(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))).alias("turn"),
        )
    )
    plan = source_plan(sized, weights, max_epochs, block_tokens, shard_rows)
    spark = docs.sparkSession
    listed = spark.createDataFrame(
        [tuple(r) for r in plan[["source", "rank", "source_size", "target", "words", "shards"]].astype(object).itertuples(index=False)],
        "source string, rank long, source_size long, target double, words long, shards long",
    ).withColumnRenamed("source", "of")
    placed = sized.join(F.broadcast(listed), F.col("source").eqNullSafe(F.col("of"))).select(
        "doc_id", "text_hash", "size", "source_size", "target", "words", "rank", "turn",
        F.pmod(F.conv(F.substring("turn", 1, 8), 16, 10).cast("long"), F.col("shards")).alias("shard"),
    )
    shards = placed.groupBy("rank", "shard").agg(F.sum("size").alias("shard_size"), F.first("words").alias("words")).select(
        "rank", "shard", "shard_size", "words", (max_epochs * F.col("shard_size")).alias("max_words")
    )
    quotas = shards.groupBy("rank").applyInPandas(_shard_quotas, "rank long, shard long, shard_size long, quota long")
    order = Window.partitionBy("rank", "shard").orderBy("turn", "doc_id", "text_hash").rowsBetween(Window.unboundedPreceding, -1)
    laid = placed.join(quotas, ["rank", "shard"]).withColumn("before", F.coalesce(F.sum("size").over(order), F.lit(0)))
    epochs = F.when(F.col("shard_size") > 0, F.floor(F.col("quota") / F.col("shard_size"))).otherwise(0)
    rest = F.col("quota") - F.col("epochs") * F.col("shard_size")
    part = F.least(F.greatest(rest - F.col("before"), F.lit(0)), F.col("size"))
    return laid.withColumn("epochs", epochs).select(
        "doc_id", "text_hash", "size", "source_size", "target", (F.col("epochs") * F.col("size") + part).cast("long").alias("taken")
    )


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The rows that the mix takes, whole: as often as its epochs, once more if half of it or more is in the last one.

    A row of size 0 has nothing to take and goes. Repeated rows stand for themselves.
    """
    chosen = select_blocks(docs, id_col, text_col, source_col, **options)
    number, key, unknown, times, rows = free_names(docs, "mix_id", "mix_key", "mix_null", "mix_times", "mix_rows")
    plain = lambda c: (F.coalesce(c.cast("string"), F.lit("")).alias(number), c.isNull().alias(unknown))
    on = [number, unknown, key]
    taken = F.floor(F.col("taken") / F.col("size") + 0.5).cast("long")
    copies = cut_lineage(
        chosen.where("size > 0")
        .select(*plain(F.col("doc_id")), F.col("text_hash").alias(key), taken.alias(times))
        .groupBy(*on)
        .agg(F.sum(times).alias(times), F.count(F.lit(1)).alias(rows))
        .where(F.col(times) > 0)
    )
    texts = docs.select("*", *plain(F.col(id_col)), F.xxhash64(F.col(text_col).cast("string")).alias(key))
    one, many = copies.where(F.col(rows) == 1), copies.where(F.col(rows) > 1)
    found = fitted(texts, one, on)
    if not many.isEmpty():
        # Rows alike in every column are counted, and what their group takes is dealt along them: none is lost to rounding.
        more, before = free_names(texts, "mix_more", "mix_before")
        alike = fitted(texts, many, on).groupBy(*docs.columns, *on, times, rows).agg(F.count(F.lit(1)).alias(more))
        order = Window.partitionBy(*on).orderBy(*docs.columns).rowsBetween(Window.unboundedPreceding, -1)
        placed = alike.withColumn(before, F.coalesce(F.sum(more).over(order), F.lit(0)))
        upto = lambda c: F.floor(F.col(times) * c / F.col(rows)).cast("long")
        share = upto(F.col(before) + F.col(more)) - upto(F.col(before))
        found = found.unionByName(placed.withColumn(times, share).where(F.col(times) > 0).select(*found.columns))
    copy = free_names(texts, "mix_copy")[0]
    return found.withColumn(copy, F.explode(F.sequence(F.lit(1).cast("long"), F.col(times)))).select(*docs.columns)
