"""Walks from many sources at once over a graph that one task can hold: rules stay unopened, sources are dealt to tasks."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Values of links and sources that are gathered at once.
GATHERED = 1 << 22
#: Most sources whose states lie beside each other.
MOST = 64


class Level:
    """Links of one level, sorted by the end that receives."""

    def __init__(self, sender: np.ndarray, into: np.ndarray, is_sorted: bool = False):
        if not is_sorted:
            order = np.argsort(into, kind="stable")
            sender, into = sender[order], into[order]
        self.sender = sender
        self.first = np.flatnonzero(np.concatenate(([True], into[1:] != into[:-1]))) if len(into) else np.zeros(0, np.int64)
        self.receiver = into[self.first]

    def carry(self, source: np.ndarray, target: np.ndarray) -> None:
        """Add to each receiver in ``target`` what its senders hold in ``source``, for every row of both."""
        if len(self.first):
            target[:, self.receiver] += np.add.reduceat(np.take(source, self.sender, axis=1, mode="clip"), self.first, axis=1)


class Held:
    """All links of a graph as lists over dense numbers of its vertices and rules: ``item[start[k]:start[k + 1]]`` is list k.

    What sends along all links at once goes level by level; the links are laid out for that when they are first asked for.
    """

    def __init__(self, ids: np.ndarray, level: np.ndarray, start: np.ndarray, item: np.ndarray):
        self.ids, self.level, self.start, self.item = ids, level, start, item
        self.vertex, self.links = level == 0, len(item)
        self._part: tuple[Held, np.ndarray] | None = None

    @classmethod
    def of(cls, ids: np.ndarray, row: np.ndarray, item: np.ndarray, level: np.ndarray) -> Held:
        """``row`` and ``item`` are places in the ascending ``ids``."""
        of_row = np.zeros(len(ids), np.int16)
        of_row[row] = level
        return cls(ids, of_row, np.concatenate(([0], np.cumsum(np.bincount(row, minlength=len(ids))))), item[np.argsort(row, kind="stable")])

    @cached_property
    def _laid(self) -> tuple[list[Level], list[Level]]:
        row = np.repeat(np.arange(len(self.ids), dtype=np.int32), np.diff(self.start))
        own = self.level[row]
        ends = [(row, self.item)] if not own.any() else [(row[own == k], self.item[own == k]) for k in range(int(own.max()) + 1)]
        return [Level(a, b) for a, b in ends], [Level(b, a, True) for a, b in ends]

    @property
    def forth(self) -> list[Level]:
        return self._laid[0]

    @property
    def back(self) -> list[Level]:
        return self._laid[1]

    @cached_property
    def _stamp(self) -> np.ndarray:
        return np.zeros(len(self.ids), np.int64)

    def distinct(self, places: np.ndarray) -> np.ndarray:
        """Each of ``places`` once, without sorting."""
        turn = np.arange(len(places))
        self._stamp[places] = turn
        return places[self._stamp[places] == turn]

    def lists(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sizes and items of the lists of ``places``, one after the other."""
        size = self.start[places + 1] - self.start[places]
        return size, self.item[np.arange(size.sum()) + np.repeat(self.start[places] - np.cumsum(size) + size, size)]

    def around(self, sources: np.ndarray, max_depth: int) -> tuple[Held, np.ndarray]:
        """What ``sources`` reach in ``max_depth`` steps, as a graph of its own, and the places of its ids in this one."""
        near = np.zeros(len(self.ids), bool)
        near[sources] = True
        fresh = self.distinct(sources)
        for _ in range(max_depth):
            met, opened = [], fresh
            while len(opened):
                items = self.lists(opened)[1]
                items = self.distinct(items[~near[items]])
                near[items] = True
                met.append(items[self.vertex[items]])
                opened = items[~self.vertex[items]]
            fresh = np.concatenate(met) if met else fresh[:0]
            if not len(fresh):
                break
        places = np.flatnonzero(near)
        if len(places) == len(near):
            return self, places
        # Neighbouring sources often reach the same.
        if self._part is None or not np.array_equal(self._part[1], places):
            size, item = self.lists(places)
            keep = near[item]
            number = (np.cumsum(near) - 1).astype(np.int32)
            kept = np.bincount(np.repeat(np.arange(len(places)), size)[keep], minlength=len(places))
            self._part = Held(self.ids[places], self.level[places], np.concatenate(([0], np.cumsum(kept))), number[item[keep]]), places
        return self._part

    def push(self, values: np.ndarray) -> np.ndarray:
        """What vertices and rules receive from the lists that hold them, rules of later rounds first."""
        got = np.zeros_like(values)
        self.forth[0].carry(values, got)
        for level in self.forth[:0:-1]:
            level.carry(got, got)
        return got

    def pull(self, values: np.ndarray) -> np.ndarray:
        """What lists gather from their items; ``values`` is filled in for rules, those of earlier rounds first."""
        for level in self.back[1:]:
            level.carry(values, values)
        got = np.zeros_like(values)
        self.back[0].carry(values, got)
        return got

    def dependencies(self, sources: np.ndarray, max_depth: int) -> tuple[np.ndarray, np.ndarray]:
        """Sum of the dependencies of all vertices on ``sources`` (dense numbers), and which vertices another one reached."""
        own = (np.arange(len(sources)), sources)
        sigma = np.zeros((len(sources), len(self.ids)))
        depth = np.full(sigma.shape, -1, np.int32)
        sigma[own], depth[own] = 1.0, 0
        front, last = sigma.copy(), 0
        for step in range(1, max_depth + 1):
            front = self.push(front)
            front[(depth >= 0) | ~self.vertex] = 0.0
            fresh = front > 0
            if not fresh.any():
                break
            depth[fresh], last = step, step
            sigma += front
        delta = np.zeros_like(sigma)
        for step in range(last, 0, -1):
            there = depth == step
            owed = np.zeros_like(sigma)
            owed[there] = (1 + delta[there]) / sigma[there]
            gathered = self.pull(owed)
            here = depth == step - 1
            delta[here] = sigma[here] * gathered[here]
        delta[own], depth[own] = 0.0, -1
        return delta.sum(axis=0), (depth >= 0).any(axis=0)

    def triangles(self, sources: np.ndarray) -> int:
        """Over the lists of ``sources``: how many items of their items are items of theirs.

        Only lists of a list's items are read, and rules in them, each once for a source.
        """
        value, total = np.zeros(len(self.ids), np.int64), 0
        for source in sources:
            under, opened = [], np.array([source])
            while len(opened):
                items = self.distinct(self.lists(opened)[1])
                under.append(items[self.vertex[items]])
                opened = items[~self.vertex[items]]
            below = np.concatenate(under)
            if not len(below):
                continue
            items = self.lists(below)[1]
            rules = self.distinct(items[~self.vertex[items]])
            needed, more = rules, rules
            while len(more):
                more = self.lists(more)[1]
                more = self.distinct(more[~self.vertex[more]])
                needed, known = self.distinct(np.concatenate((needed, more))), len(needed)
                more = more[:0] if len(needed) == known else more
            value[below] = 1
            of_rule = self.level[needed]
            for k in range(1, int(of_rule.max(initial=0)) + 1):
                if len(these := needed[of_rule == k]):
                    size, bodies = self.lists(these)
                    value[these] = np.add.reduceat(value[bodies], np.cumsum(size) - size)
            total += int(value[items].sum())
            value[below], value[needed] = 0, 0
        return total


def _gathered(links: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``links`` as the arrays of a ``Held``; ids travel as lists and are numbered piece by piece, so the driver holds little more than the arrays."""
    most = links.agg(F.greatest(F.max("row"), F.max("item"))).first()[0] or 0
    items = F.collect_list(F.col("item").cast("int") if most < 1 << 31 else F.col("item"))
    table = links.groupBy("row", "level").agg(items.alias("items")).orderBy("row").toArrow()
    pieces = [chunk.flatten() for chunk in table.column("items").chunks]
    row, level = (table.column(c).to_numpy() for c in ("row", "level"))
    size = np.concatenate([chunk.value_lengths().to_numpy() for chunk in table.column("items").chunks]) if pieces else np.zeros(0, np.int64)
    del table
    ids = np.unique(np.concatenate([row, *(np.unique(piece.to_numpy()) for piece in pieces)]))
    item, at = np.empty(int(size.sum()), np.int32), 0
    pieces.reverse()
    while pieces:
        piece = pieces.pop().to_numpy()
        item[at : at + len(piece)] = np.searchsorted(ids, piece)
        at += len(piece)
    pa.default_memory_pool().release_unused()
    own = np.searchsorted(ids, row)
    sizes, levels = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int16)
    sizes[own], levels[own] = size, level
    return ids, levels, np.concatenate(([0], np.cumsum(sizes))), item


def _shared(links: DataFrame, sources: DataFrame, each: Callable[[Held, np.ndarray], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """What ``each`` gives for ranges of ``sources (vid)``; the links ``row, item, level`` are sent to every executor once."""
    spark = links.sparkSession
    held = spark.sparkContext.broadcast(_gathered(links.select("row", "item", "level")))
    tasks = max(1, min(-(-sources.count() // MOST), 4 * spark.sparkContext.defaultParallelism))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = [b.column("vid").to_numpy() for b in batches if b.num_rows]
        if not asked or not len(held.value[0]):
            return
        g, wanted = Held(*held.value), np.sort(np.concatenate(asked))
        at = np.minimum(np.searchsorted(g.ids, wanted), len(g.ids) - 1)
        yield from each(g, at[(g.ids[at] == wanted) & g.vertex[at]])

    return sources.select("vid").repartitionByRange(tasks, "vid").mapInArrow(work, schema)


def _groups(g: Held, sources: np.ndarray) -> Iterator[np.ndarray]:
    """As many of ``sources`` as may lie beside each other on ``g``."""
    width = max(1, min(MOST, GATHERED // max(g.links, 1)))
    return (sources[k : k + width] for k in range(0, len(sources), width))


def dependency_sums(links: DataFrame, sources: DataFrame, max_depth: int) -> DataFrame:
    """``vid, bc`` summed over ``sources (vid)``; sources of neighbouring ids walk over what they reach, not the whole graph."""

    def each(g: Held, sources: np.ndarray) -> Iterator[pa.RecordBatch]:
        total, reached = np.zeros(len(g.ids)), np.zeros(len(g.ids), bool)
        for k in range(0, len(sources), MOST):
            part, places = g.around(sources[k : k + MOST], max_depth)
            for group in _groups(part, np.searchsorted(places, sources[k : k + MOST])):
                owed, some = part.dependencies(group, max_depth)
                total[places] += owed
                reached[places] |= some
        yield pa.RecordBatch.from_arrays([pa.array(g.ids[reached]), pa.array(total[reached])], ["vid", "bc"])

    return _shared(links, sources, each, "vid long, bc double").groupBy("vid").sum("bc").toDF("vid", "bc")


def triangle_sum(links: DataFrame, sources: DataFrame) -> int:
    """Triangles of an oriented graph, list by list of ``sources (vid)``."""

    def each(g: Held, sources: np.ndarray) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array([g.triangles(sources)], pa.int64())], ["value"])

    return int(_shared(links, sources, each, "value long").groupBy().sum("value").first()[0] or 0)
