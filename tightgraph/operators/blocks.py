"""Rules and breadth-first order of one slice whose lists no task can hold.

Lists lie in blocks of arrays. Counts of pairs leave a block as sorted arrays dealt to buckets,
so that no row stands for a pair; the frequent pairs, some millions at most, go to every task as
one sorted array whose places are the rule numbers. Rules, lists and order are those of the
relational forms, value for value.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.model import RULES, CompressedGraph, CompressionConfig
from tightgraph.operators.kernel import SliceState, open_bodies, opened
from tightgraph.session import cut_lineage

#: Items of a block; a task holds one at a time.
BLOCK_ITEMS = 1 << 21
#: Keys that a bucket is meant to get.
BUCKET_KEYS = 1 << 20
#: Rules of a graph, and ids of an order, that the driver and every task may hold.
MOST_RULES = 16_000_000
MOST_IDS = 48_000_000
#: Ids lie in 31 bits, so that a pair is one number.
ID_BITS = 31

_BLOCK = "vids binary, sizes binary, items binary"
_DEALT = "kind int, bucket int, keys binary, vals binary"
_PAIRS, _RULES = 0, 1
_FAR = np.iinfo(np.int32).max

Block = tuple[np.ndarray, np.ndarray, np.ndarray]


class TooMany(Exception):
    """More rules than tasks may hold."""


def lists_of(batch: pa.RecordBatch) -> Block:
    """``vids, sizes, items`` of rows ``vid, nbrs``."""
    nbrs = batch.column("nbrs")
    return batch.column("vid").to_numpy(), nbrs.value_lengths().fill_null(0).to_numpy(zero_copy_only=False), nbrs.flatten().to_numpy(zero_copy_only=False)


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys and how often each occurs; numpy's own way hashes and is slower on many of them."""
    keys = np.sort(keys)
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
    return keys[first], np.diff(first, append=len(keys))


def sorted_lists(sizes: np.ndarray, items: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The list of each item, and the items, ascending in each list."""
    row = np.repeat(np.arange(len(sizes)), sizes)
    if ((row[1:] == row[:-1]) & (items[1:] < items[:-1])).any():
        if items.min() >= 0 and items.max() < 1 << ID_BITS:
            items = np.sort(row << ID_BITS | items) & ((1 << ID_BITS) - 1)
        else:
            items = items[np.lexsort((items, row))]
    return row, items


def list_batch(vids: np.ndarray, sizes: np.ndarray, items: np.ndarray) -> pa.RecordBatch:
    ends = np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(items.astype(np.int64, copy=False)))
    return pa.RecordBatch.from_arrays([pa.array(vids.astype(np.int64, copy=False)), lists], ["vid", "nbrs"])


def _binary(*columns) -> list[pa.Array]:
    return [pa.array([np.ascontiguousarray(c).tobytes()], pa.binary()) for c in columns]


def _packed(vids: np.ndarray, sizes: np.ndarray, items: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(_binary(vids.astype(np.int64), sizes.astype(np.int32), items.astype(np.int32)), ["vids", "sizes", "items"])


def _blocks_in(batches: Iterator[pa.RecordBatch]) -> Iterator[Block]:
    for batch in batches:
        for v, s, i in zip(*(batch.column(c) for c in ("vids", "sizes", "items"))):
            yield np.frombuffer(v.as_buffer(), np.int64), np.frombuffer(s.as_buffer(), np.int32), np.frombuffer(i.as_buffer(), np.int32)


def to_blocks(rows: DataFrame) -> DataFrame:
    """``vid, nbrs`` as blocks of about ``BLOCK_ITEMS`` items."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wait, held = [], 0
        for batch in batches:
            wait.append(lists_of(batch))
            held += len(wait[-1][2])
            if held >= BLOCK_ITEMS:
                yield _packed(*map(np.concatenate, zip(*wait)))
                wait, held = [], 0
        if wait:
            yield _packed(*map(np.concatenate, zip(*wait)))

    return rows.select("vid", "nbrs").mapInArrow(work, _BLOCK)


def _buckets(keys: int) -> int:
    return max(1, min(30_000, -(-keys // BUCKET_KEYS)))


def _deal(kind: int, keys: np.ndarray, vals: np.ndarray, buckets: int) -> Iterator[pa.RecordBatch]:
    """One row for each bucket that gets keys; ``keys`` are sorted and stay so."""
    to = ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(buckets)).astype(np.int16)
    order = np.argsort(to, kind="stable")
    keys, vals, to = keys[order].astype(np.int64), vals[order].astype(np.int64), to[order]
    cuts = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1]))) if len(to) else []
    for a, b in zip(cuts, [*cuts[1:], len(to)]):
        yield pa.RecordBatch.from_arrays([pa.array([kind], pa.int32()), pa.array([int(to[a])], pa.int32()), *_binary(keys[a:b], vals[a:b])], ["kind", "bucket", "keys", "vals"])


def _joined(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    parts = [np.frombuffer(x.as_buffer(), np.int64) for x in column]
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def _merged(dealt: DataFrame, how: np.ufunc, least: int | None = None) -> DataFrame:
    """Keys of a bucket once each, values by ``how``; pairs below ``least`` are left out."""

    def work(table: pa.Table) -> pa.Table:
        keys, vals = _joined(table.column("keys")), _joined(table.column("vals"))
        order = np.argsort(keys, kind="stable")
        keys, vals = keys[order], vals[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        keys, vals = keys[first], how.reduceat(vals, first)
        if least is not None and table.column("kind")[0].as_py() == _PAIRS:
            keys, vals = keys[vals >= least], vals[vals >= least]
        return pa.table([table.column("kind").combine_chunks()[:1], table.column("bucket").combine_chunks()[:1], *_binary(keys, vals)], ["kind", "bucket", "keys", "vals"])

    return dealt.groupBy("kind", "bucket").applyInArrow(work, _DEALT)


def _brought(merged: DataFrame, most: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Sorted keys and their values by kind."""
    merged = cut_lineage(merged)
    if (merged.agg(F.sum(F.length("keys"))).first()[0] or 0) > 8 * most:
        raise TooMany
    out = {}
    for kind in (_PAIRS, _RULES):
        table = merged.where(F.col("kind") == kind).select("keys", "vals").toArrow()
        keys, vals = _joined(table.column("keys")), _joined(table.column("vals"))
        del table
        pa.default_memory_pool().release_unused()
        order = np.argsort(keys)
        keys = keys[order]
        out[kind] = keys, vals[order]
    return out


def _count(blocks: DataFrame, n: int, items: int, pairs: bool, least: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Frequent pairs, and how often each rule (less ``n``) stands in a list."""
    buckets = _buckets(items)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, sizes, items in _blocks_in(batches):
            if pairs and len(items):
                row = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
                at = np.flatnonzero(row[1:] == row[:-1])
                yield from _deal(_PAIRS, *distinct(items[at].astype(np.int64) << ID_BITS | items[at + 1]), buckets)
            rules = items[items >= n] - n
            if len(rules):
                yield from _deal(_RULES, *distinct(rules), buckets)

    return _brought(_merged(blocks.mapInArrow(work, _DEALT), np.add, least), MOST_RULES)


def _rewrite(blocks: DataFrame, keys: np.ndarray, first: int) -> DataFrame:
    """Lists after one scan from the left; the rule of ``keys[k]`` is ``first + k``."""
    held = blocks.sparkSession.sparkContext.broadcast(keys)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = held.value
        rid = first + np.arange(len(keys))
        for vids, sizes, items in _blocks_in(batches):
            state = SliceState(vids, items, sizes)
            at, a, b = state.pairs()
            pair = a.astype(np.int64) << ID_BITS | b
            number = np.minimum(np.searchsorted(keys, pair), len(keys) - 1)
            state.rewrite(at, np.where(keys[number] == pair, number, -1), rid)
            yield _packed(vids, state.sizes(), state.items)

    out = cut_lineage(blocks.mapInArrow(work, _BLOCK))
    held.destroy()
    return out


def _generated(spark, rows: int, make: Callable[[int, int], pa.RecordBatch], schema: str, each: int = 1 << 18) -> DataFrame:
    """Rows ``[low, high)`` as ``make`` gives them."""
    parts = max(1, -(-rows // each))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in batch.column("id").to_pylist():
                if part * each < rows:
                    yield make(part * each, min(rows, (part + 1) * each))

    return spark.range(0, parts, 1, min(parts, 256)).mapInArrow(work, schema)


def compress_blocks(rows: DataFrame, n: int, config: CompressionConfig) -> CompressedGraph:
    """Compress one slice over blocks; raises ``TooMany`` where the rules do not fit a task."""
    if config.n_slices != 1 or config.budget_words is not None or config.filter_mode == "cascade":
        raise ValueError("blocks are for one slice, filtered once or not at all")
    spark = rows.sparkSession
    blocks = cut_lineage(to_blocks(rows))
    none = np.zeros(0, np.int64)
    rounds, a, b, freq, replaced, counts = [none], [none], [none], [none], [none], none
    made = 0
    for number in range(1, config.rounds + 2):
        items = blocks.agg(F.sum(F.length("items"))).first()[0] or 0
        found = _count(blocks, n, items // 4, number <= config.rounds, config.min_freq)
        counts = np.zeros(made, np.int64)
        counts[found[_RULES][0]] = found[_RULES][1]
        if number > 1:
            replaced.append(counts[made - len(a[-1]) :])
        keys, often = found[_PAIRS]
        if not len(keys):
            break
        if n + made + len(keys) >= 1 << ID_BITS or made + len(keys) > MOST_RULES:
            raise TooMany
        blocks = _rewrite(blocks, keys, n + made)
        for part, values in ((rounds, np.full(len(keys), number)), (a, keys >> ID_BITS), (b, keys & ((1 << ID_BITS) - 1)), (freq, often)):
            part.append(values)
        made += len(keys)
    rounds, a, b, freq, replaced = map(np.concatenate, (rounds, a, b, freq, replaced))
    few = counts < config.keep_freq if config.filter_mode == "single" else np.zeros(made, bool)
    start, size, full = open_bodies(rounds, np.column_stack([a, b]), few, lambda x: np.where(x >= n, x - n, -1))
    opening = spark.sparkContext.broadcast((few, start, size, full))

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for vids, sizes, items in _blocks_in(batches):
            items, sizes = opened(items.astype(np.int64), sizes, np.where(items >= n, items - n, -1), *opening.value)
            for k in range(0, len(vids), 1 << 14):
                low = int(sizes[:k].sum())
                some = sizes[k : k + (1 << 14)]
                yield list_batch(vids[k : k + (1 << 14)], some, items[low : low + int(some.sum())])

    kept = np.flatnonzero(~few)
    columns = spark.sparkContext.broadcast((kept, rounds[kept], freq[kept], replaced[kept]))

    def rule_rows(low: int, high: int) -> pa.RecordBatch:
        _, start, size, full = opening.value
        kept, rounds, freq, replaced = (c[low:high] for c in columns.value)
        ends = np.concatenate(([0], np.cumsum(size[kept])))
        at = np.arange(ends[-1]) + np.repeat(start[kept] - ends[:-1], size[kept])
        bodies = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(full[at]))
        return pa.RecordBatch.from_arrays(
            [pa.array(np.zeros(len(kept), np.int32)), pa.array(n + kept), pa.array(rounds.astype(np.int32)), bodies, pa.array(freq), pa.array(replaced)],
            ["slice", "rid", "round", "body", "freq", "replaced"],
        )

    out = cut_lineage(blocks.mapInArrow(lists, "vid long, nbrs array<long>")).select(F.lit(0).alias("slice"), "vid", "nbrs")
    return CompressedGraph(n, out, cut_lineage(_generated(spark, len(kept), rule_rows, RULES)), config)


def _step(blocks: DataFrame, state: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids that the last level reaches for the first time, each with the least place of one that reaches it."""
    held = blocks.sparkSession.sparkContext.broadcast(state)
    buckets = _buckets(len(state))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = held.value
        for vids, sizes, items in _blocks_in(batches):
            vids, sizes = vids[sizes > 0], sizes[sizes > 0]
            if not len(vids):
                continue
            own, there = state[vids], state[items]
            to = np.repeat(own, sizes)
            forth = (to >= 0) & (there == -2)
            back = np.minimum.reduceat(np.where(there >= 0, there, _FAR), np.cumsum(sizes) - sizes)
            new = (own == -2) & (back < _FAR)
            both = np.sort(np.concatenate((items[forth].astype(np.int64) << ID_BITS | to[forth], vids[new] << ID_BITS | back[new])))
            keys = both >> ID_BITS
            least = np.concatenate(([True], keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, bool)
            yield from _deal(_RULES, keys[least], both[least] & ((1 << ID_BITS) - 1), buckets)

    found = _brought(_merged(blocks.mapInArrow(work, _DEALT), np.minimum), MOST_IDS)[_RULES]
    held.destroy()
    return found


def first_component(rows: DataFrame, top: int) -> tuple[np.ndarray, DataFrame]:
    """Visit order from the smallest id over ``vid, nbrs`` with ids up to ``top``, and the links ``row, item`` that it does not reach."""
    blocks = cut_lineage(to_blocks(rows))
    state = np.full(top + 1, -2, np.int32)
    root = rows.where(F.size("nbrs") > 0).agg(F.min(F.least("vid", F.array_min("nbrs")))).first()[0]
    order = [np.zeros(0, np.int64)]
    fresh = np.array([] if root is None else [root], np.int64)
    while len(fresh):
        state[state >= 0] = -1
        state[fresh] = np.arange(len(fresh))
        order.append(fresh)
        ids, origin = _step(blocks, state)
        fresh = ids[np.lexsort((ids, origin))]
    held = blocks.sparkSession.sparkContext.broadcast(state == -2)

    def rest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for vids, sizes, items in _blocks_in(batches):
            row = np.repeat(vids, sizes)
            left = held.value[row]
            yield pa.RecordBatch.from_arrays([pa.array(row[left]), pa.array(items[left].astype(np.int64))], ["row", "item"])

    return np.concatenate(order), blocks.mapInArrow(rest, "row long, item long")


def order_rows(spark, order: np.ndarray) -> DataFrame:
    """``old_id, new_id`` of an order of ids."""
    held = spark.sparkContext.broadcast(order)
    names = ["old_id", "new_id"]
    return _generated(spark, len(order), lambda low, high: pa.RecordBatch.from_arrays([pa.array(held.value[low:high]), pa.array(np.arange(low, high))], names), "old_id long, new_id long")


def permuted(rows: DataFrame, old: np.ndarray, new: np.ndarray, top: int) -> DataFrame:
    """``vid, nbrs`` under new ids, lists sorted again; ids without a new one go, and so do lists that are then empty."""
    to = np.full(top + 1, -1, np.int64 if len(new) and new.max() >= 1 << ID_BITS else np.int32)
    to[old] = new
    held = rows.sparkSession.sparkContext.broadcast(to)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        to = held.value
        of = lambda ids: np.where((ids >= 0) & (ids < len(to)), to[np.clip(ids, 0, len(to) - 1)], -1)
        for batch in batches:
            vids, sizes, items = lists_of(batch)
            vids, items, row = of(vids), of(items), np.repeat(np.arange(len(vids)), sizes)
            good = (items >= 0) & (vids[row] >= 0)
            sizes = np.bincount(row[good], minlength=len(vids))
            yield list_batch(vids[sizes > 0], sizes[sizes > 0], sorted_lists(sizes, items[good].astype(np.int64))[1])

    return rows.select("vid", "nbrs").mapInArrow(work, "vid long, nbrs array<long>")
