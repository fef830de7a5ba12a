"""All rounds and the filter of one slice inside one Arrow task.

The slice bound makes sure that a slice's lists and pair table fit the task, so the only
exchange is the one that brings a slice together. Rule ids and lists are those of the
relational form, value for value.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.model import CompressedGraph, CompressionConfig
from tightgraph.session import cut_lineage

_OUT = "kind int, slice int, id long, round int, nbrs array<long>, freq long, replaced long"


class SliceState:
    """Lists of a slice as one item array with row starts."""

    def __init__(self, vids: np.ndarray, items: np.ndarray, sizes: np.ndarray):
        self.vids, self.items = vids, items
        self.row = np.repeat(np.arange(len(vids)), sizes)

    def pairs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        at = np.flatnonzero(self.row[1:] == self.row[:-1])
        return at, self.items[at], self.items[at + 1]

    def mine(self, min_freq: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Positions with their rule number (-1: none), and first item, second item and count of each rule in order."""
        at, a, b = self.pairs()
        if not len(at):
            return at, at, *(np.zeros(0, np.int64),) * 3
        width = max(int(a.max()), int(b.max())) + 1
        if width < 1 << 31 and min(int(a.min()), int(b.min())) >= 0:
            # One number for each pair keeps the order of pairs and is much quicker to sort.
            packed, inverse, count = np.unique(a * width + b, return_inverse=True, return_counts=True)
            distinct = np.stack([packed // width, packed % width], axis=1)
        else:
            distinct, inverse, count = np.unique(np.stack([a, b], axis=1), axis=0, return_inverse=True, return_counts=True)
        often = count >= min_freq
        number = np.where(often, np.cumsum(often) - 1, -1)
        return at, number[inverse.ravel()], distinct[often, 0], distinct[often, 1], count[often]

    def rewrite(self, at: np.ndarray, number: np.ndarray, rid: np.ndarray) -> None:
        """Serve matches from the left: in a run of consecutive matches every second one, beginning with the first."""
        at, number = at[number >= 0], number[number >= 0]
        if not len(at):
            return
        start = np.concatenate(([True], (at[1:] != at[:-1] + 1) | (self.row[at[1:]] != self.row[at[:-1]])))
        first = at[np.maximum.accumulate(np.where(start, np.arange(len(at)), 0))]
        taken = (at - first) % 2 == 0
        self.items = self.items.copy()
        self.items[at[taken]] = rid[number[taken]]
        keep = np.ones(len(self.items), bool)
        keep[at[taken] + 1] = False
        self.items, self.row = self.items[keep], self.row[keep]

    def sizes(self) -> np.ndarray:
        return np.bincount(self.row, minlength=len(self.vids))

    def lists(self) -> list[np.ndarray]:
        return _split(self.items, self.sizes())


def _split(items: np.ndarray, sizes: np.ndarray) -> list[np.ndarray]:
    return np.split(items, np.cumsum(sizes)[:-1]) if len(sizes) else []


@dataclass
class Mined:
    """Lists and rules of a slice as flat arrays; before any rule is undone they are numbered in a row and their bodies are pairs."""

    items: np.ndarray
    sizes: np.ndarray
    rid: np.ndarray
    round: np.ndarray
    bodies: np.ndarray
    body_sizes: np.ndarray
    freq: np.ndarray
    replaced: np.ndarray

    def lists(self) -> list[np.ndarray]:
        return _split(self.items, self.sizes)

    def rules(self) -> list[list]:
        bodies = map(tuple, map(np.ndarray.tolist, _split(self.bodies, self.body_sizes)))
        return [list(r) for r in zip(self.rid.tolist(), self.round.tolist(), bodies, self.freq.tolist(), self.replaced.tolist())]


def mine_slice(slice_id: int, vids: np.ndarray, items: np.ndarray, sizes: np.ndarray, n: int, slices: int, config: CompressionConfig) -> Mined:
    """All rounds of one slice, before any rule is undone."""
    state = SliceState(vids, items, sizes)
    none = np.zeros(0, np.int64)
    parts: list[tuple[np.ndarray, ...]] = [(none,) * 6]
    made = 0
    for number in range(1, config.rounds + 1):
        at, match, a, b, freq = state.mine(config.min_freq)
        if not len(a):
            break
        rid = n + slice_id + slices * (made + np.arange(len(a)))
        state.rewrite(at, match, rid)
        hits = np.bincount((state.items[state.items >= n] - n - slice_id) // slices, minlength=made + len(a))[made:]
        parts.append((rid, np.full(len(a), number), a, b, freq, hits))
        made += len(a)
    rid, rounds, a, b, freq, hits = (np.concatenate(c) for c in zip(*parts))
    return Mined(state.items, state.sizes(), rid, rounds, np.column_stack([a, b]).ravel(), np.full(made, 2), freq, hits)


def opened(items: np.ndarray, sizes: np.ndarray, rule: np.ndarray, few: np.ndarray, start: np.ndarray, size: np.ndarray, full: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lists in which the rules marked in ``few`` stand open; ``rule`` has the number of each item that is one, else -1."""
    gone = (rule >= 0) & few[rule] if len(few) else np.zeros(len(items), bool)
    if not gone.any():
        return items, sizes
    long = np.ones(len(items), np.int64)
    long[gone] = size[rule[gone]]
    ends = np.cumsum(long)
    out, inner = np.repeat(items, long), np.repeat(gone, long)
    within = np.arange(len(out)) - np.repeat(ends - long, long)
    out[inner] = full[np.repeat(start[rule[gone]], long[gone]) + within[inner]]
    closing = np.concatenate(([0], ends))[np.concatenate(([0], np.cumsum(sizes)))]
    return out, np.diff(closing)


def open_bodies(rounds: np.ndarray, pairs: np.ndarray, few: np.ndarray, of: Callable[[np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and sizes of all rules' bodies in one array, with the rules marked in ``few`` open; ``of`` numbers items as rules, else -1."""
    start, size, full = np.zeros(len(pairs), np.int64), np.zeros(len(pairs), np.int64), np.zeros(0, np.int64)
    for number in np.unique(rounds):
        these = np.flatnonzero(rounds == number)
        items = pairs[these].ravel()
        bodies, size[these] = opened(items, np.full(len(these), 2), of(items), few, start, size, full)
        start[these] = len(full) + np.cumsum(size[these]) - size[these]
        full = np.concatenate((full, bodies))
    return start, size, full


def _without_rare(m: Mined, n: int, slice_id: int, slices: int, keep_freq: int) -> Mined:
    """One count decides; what undone rules stood for takes their place in lists and in bodies."""
    of = lambda items: np.where(items >= n, (items - n - slice_id) // slices, -1)
    rule = of(m.items)
    few = np.bincount(rule[rule >= 0], minlength=len(m.rid)) < keep_freq
    start, size, full = open_bodies(m.round, m.bodies.reshape(-1, 2), few, of)
    items, sizes = opened(m.items, m.sizes, rule, few, start, size, full)
    kept = ~few
    return Mined(items, sizes, m.rid[kept], m.round[kept], full[np.repeat(kept, size)], size[kept], m.freq[kept], m.replaced[kept])


def compress_slice(slice_id: int, vids: np.ndarray, items: np.ndarray, sizes: np.ndarray, n: int, slices: int, config: CompressionConfig) -> Mined:
    """Rows and rules of one slice."""
    m = mine_slice(slice_id, vids, items, sizes, n, slices, config)
    if config.filter_mode == "none" or not len(m.rid):
        return m
    if config.filter_mode == "single":
        return _without_rare(m, n, slice_id, slices, config.keep_freq)
    lists, rules = _cascade(m, n, slice_id, slices, config)
    flat = lambda parts: np.concatenate([np.asarray(p, np.int64) for p in parts]) if parts else np.zeros(0, np.int64)
    column = lambda k: np.array([r[k] for r in rules], np.int64)
    return Mined(flat(lists), np.array([len(x) for x in lists], np.int64), column(0), column(1), flat([r[2] for r in rules]), np.array([len(r[2]) for r in rules], np.int64), column(3), column(4))


def compress_one(slice_id: int, vids: np.ndarray, items: np.ndarray, sizes: np.ndarray, n: int, slices: int, config: CompressionConfig):
    """Rows and rules of one slice: lists, and (rid, round, body, freq, replaced)."""
    m = compress_slice(slice_id, vids, items, sizes, n, slices, config)
    return m.lists(), m.rules()


def _cascade(m: Mined, n: int, slice_id: int, slices: int, config: CompressionConfig) -> tuple[list[np.ndarray], list[list]]:
    """Undo rare rules of the last round first, so that what they give back counts for earlier ones."""
    lists, rules = m.lists(), m.rules()
    for number in range(max(r[1] for r in rules), 0, -1):
        flat = np.concatenate(lists) if lists else m.items
        count = np.bincount((flat[flat >= n] - n - slice_id) // slices) if len(flat) else np.zeros(0, int)
        of = lambda rid: (rid - n - slice_id) // slices
        few = {r[0] for r in rules if r[1] == number and (of(r[0]) >= len(count) or count[of(r[0])] < config.keep_freq)}
        lists, rules = _undo(lists, rules, few, n)
    return lists, rules


def _undo(lists: list[np.ndarray], rules: list[list], few: set[int], n: int):
    full: dict[int, tuple[int, ...]] = {}

    def inline(body) -> tuple[int, ...]:
        return tuple(x for item in body for x in full.get(int(item), (int(item),)))

    for rule in sorted(rules, key=lambda r: r[1]):
        rule[2] = inline(rule[2])
        if rule[0] in few:
            full[rule[0]] = rule[2]
    out = []
    for items in lists:
        if len(items) and (items >= n).any():
            items = np.array(inline(items.tolist()), np.int64)
        out.append(items)
    return out, [r for r in rules if r[0] not in few]


def _kernel(n: int, slices: int, config: CompressionConfig):
    def work(table: pa.Table) -> pa.Table:
        table = table.sort_by("vid")
        slice_id = table.column("slice")[0].as_py()
        nbrs = table.column("nbrs").combine_chunks()
        vids = table.column("vid").to_numpy()
        sizes = nbrs.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
        m = compress_slice(slice_id, vids, nbrs.flatten().to_numpy(zero_copy_only=False).astype(np.int64), sizes, n, slices, config)
        rows, made = len(vids), len(m.rid)
        ends = np.concatenate(([0], np.cumsum(np.concatenate((m.sizes, m.body_sizes))))).astype(np.int32)
        only_rules = lambda values: pa.concat_arrays([pa.nulls(rows, pa.int64()), pa.array(values, pa.int64())])
        return pa.table(
            {
                "kind": pa.array(np.repeat([0, 1], [rows, made]), pa.int32()),
                "slice": pa.array(np.full(rows + made, slice_id), pa.int32()),
                "id": pa.array(np.concatenate((vids, m.rid)), pa.int64()),
                "round": pa.array(np.concatenate((np.zeros(rows, np.int64), m.round)), pa.int32()),
                "nbrs": pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate((m.items, m.bodies)))),
                "freq": only_rules(m.freq),
                "replaced": only_rules(m.replaced),
            }
        )

    return work


def compress_slices(rows: DataFrame, n: int, config: CompressionConfig, slices: int) -> CompressedGraph:
    """Compress every slice in its own task and split the result into rows and rules."""
    both = cut_lineage(rows.groupBy("slice").applyInArrow(_kernel(n, slices, config), _OUT))
    lists = both.where("kind = 0").select("slice", F.col("id").alias("vid"), "nbrs")
    rules = both.where("kind = 1").select("slice", F.col("id").alias("rid"), "round", F.col("nbrs").alias("body"), "freq", "replaced")
    return CompressedGraph(n, lists, rules, config)
