"""Sizes, ratios and work, each as a one-row or long-form DataFrame or a plain number."""

from __future__ import annotations

import threading
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tightgraph.model import CompressedGraph
from tightgraph.operators.blocks import lists_of, sorted_lists
from tightgraph.operators.locality import all_rows, apply_perm, bfs_order

BLOCK_ROWS = 64
#: Least values that take one more byte of seven bits.
VARINT_STEPS = 1 << 7 * np.arange(1, 9)


def raw_bytes(n: int, edges: int) -> int:
    """Eight bytes for each offset and each edge."""
    return 8 * (n + edges)


def csr_words(rows: DataFrame) -> DataFrame:
    """``words``: items plus one for each list, rules counted as lists."""
    return rows.agg((F.coalesce(F.sum(F.size("nbrs")), F.lit(0)) + F.count(F.lit(1))).alias("words"))


def varint_payload(rows: DataFrame) -> DataFrame:
    """``payload, lists``: bytes of sorted lists under gap and varint coding, and the number of lists."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            vids, sizes, items = lists_of(batch)
            row, items = sorted_lists(sizes, items)
            start = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1]))) if len(row) else row
            code, step = np.diff(items, prepend=0), items[start] - vids[row[start]]
            code[start] = np.where(step >= 0, 2 * step, -2 * step - 1)
            length = np.searchsorted(VARINT_STEPS, code, side="right") + 1
            yield pa.RecordBatch.from_arrays([pa.array([int(length.sum())], pa.int64()), pa.array([len(vids)], pa.int64())], ["payload", "lists"])

    return rows.select("vid", "nbrs").mapInArrow(work, "payload long, lists long").agg(F.coalesce(F.sum("payload"), F.lit(0)).alias("payload"), F.coalesce(F.sum("lists"), F.lit(0)).alias("lists"))


def compressed_bytes(rows: DataFrame) -> int:
    """Payload, an eight-byte offset for each block of 64 lists and one more, and two bytes for each list."""
    payload, lists = varint_payload(rows).first()
    return int(payload) + 8 * (-(-(lists + 1) // BLOCK_ROWS)) + 2 * lists


def compression_ratio(n: int, edges: int, size: int) -> float:
    return raw_bytes(n, edges) / size if size else float("nan")


def bits_per_edge(size: int, edges: int) -> float:
    return 8 * size / edges if edges else float("nan")


def rule_stats(g: CompressedGraph) -> DataFrame:
    """``round, kept, longest``: rules that are left and their longest bodies."""
    return g.rules.groupBy("round").agg(F.count(F.lit(1)).alias("kept"), F.max(F.size("body")).alias("longest"))


def sizes_by_method(adj: DataFrame, n: int, g: CompressedGraph) -> DataFrame:
    """Long form ``method, bytes``: raw, coding only, rules only (plain words), rules + coding, and all with renumbering."""
    edges = adj.agg(F.sum(F.size("nbrs"))).first()[0] or 0
    rows = all_rows(g)
    out = [
        ("raw", raw_bytes(n, edges)),
        ("coding", compressed_bytes(adj)),
        ("rules", 8 * int(csr_words(rows).first()[0] or 0)),
        ("rules_coding", compressed_bytes(rows)),
        ("hybrid", compressed_bytes(apply_perm(rows, bfs_order(g)))),
    ]
    return adj.sparkSession.createDataFrame(out, "method string, bytes long")


def modelled_peak(pairs_by_round: list[DataFrame]) -> DataFrame:
    """``slice, words``: most items + 3 x distinct pairs + 3 x rules of any round; inputs have ``slice, items, pairs, rules``."""
    every = pairs_by_round[0]
    for more in pairs_by_round[1:]:
        every = every.unionByName(more)
    return every.groupBy("slice").agg(F.max(F.col("items") + 3 * F.col("pairs") + 3 * F.col("rules")).alias("words"))


def mean_over(values: dict[str, float], graphs: list[str]) -> float:
    """Mean over a stated common set of graphs."""
    missing = [g for g in graphs if g not in values]
    if missing:
        raise KeyError(f"no value for {missing}")
    return sum(values[g] for g in graphs) / len(graphs)


def speedup(ours: float, theirs: float) -> float:
    return theirs / ours


def timed(action) -> tuple[float, object]:
    start = time.perf_counter()
    result = action()
    return time.perf_counter() - start, result


class PeakMemory:
    """Peak bytes while a block runs: used JVM heap of the driver's process and resident memory of its Python workers.

    In local mode that is all there is; on a cluster the executors' metrics of the event log say more.
    """

    def __init__(self, spark, every: float = 0.05):
        self.spark, self.every, self.heap, self.python = spark, every, 0, 0

    def __enter__(self) -> PeakMemory:
        runtime = self.spark._jvm.java.lang.Runtime.getRuntime()
        self.spark._jvm.java.lang.System.gc()
        self.start = int(runtime.totalMemory() - runtime.freeMemory())
        java = int(self.spark._jvm.java.lang.ProcessHandle.current().pid())
        self._stop = threading.Event()

        def watch() -> None:
            while not self._stop.wait(self.every):
                self.heap = max(self.heap, int(runtime.totalMemory() - runtime.freeMemory()))
                self.python = max(self.python, sum(_resident(p) for p in _below(java)))

        self._thread = threading.Thread(target=watch, daemon=True)
        self._thread.start()
        return self

    def __exit__(self, *_) -> None:
        self._stop.set()
        self._thread.join()

    @property
    def grown(self) -> int:
        """Heap above what was in use at the start, and Python."""
        return max(self.heap - self.start, 0) + self.python


def _below(pid: int) -> list[int]:
    """Processes that descend from ``pid``."""
    out, wait = [], [pid]
    while wait:
        try:
            with open(f"/proc/{(top := wait.pop())}/task/{top}/children") as file:
                kids = [int(k) for k in file.read().split()]
        except OSError:
            kids = []
        out += kids
        wait += kids
    return out


def _resident(pid: int) -> int:
    try:
        with open(f"/proc/{pid}/statm") as file:
            return int(file.read().split()[1]) * 4096
    except OSError:
        return 0
