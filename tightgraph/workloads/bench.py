"""Measured runs: compression by round and threshold, applications by form, and slices side by side.

Seconds and bytes depend on the machine, so these have no SQL; what they compute is checked
by the queries of the same names in ``graph``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tightgraph import measures as M
from tightgraph.algos.flow import Linked
from tightgraph.baselines import codecs, engines
from tightgraph.functions.codes import encode_rows
from tightgraph.hybrid import Hybrid
from tightgraph.model import CompressionConfig, to_edges
from tightgraph.operators.kernel import compress_slices
from tightgraph.operators.rules import slice_graph
from tightgraph.session import cut_lineage
from tightgraph.workloads.graph import _adj, _apply

SLICES = 10
GRAPHS = ("part_supp", "cust_supp", "page_link")
SPEED = "graph string, method string, threshold int, rounds int, seconds double, peak_bytes long"


def _timed(spark: SparkSession, action) -> tuple[float, int, object]:
    with M.PeakMemory(spark) as peak:
        seconds, result = M.timed(action)
    return round(seconds, 3), peak.grown, result


def bench_compress(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds and peak memory of 0 to 3 rounds at thresholds 4 and 5, of the coded end product and of byte coding; one-pair-a-pass rules on the smallest graph.

    Rounds run inside one task for each slice, so a round's own time is the difference of two rows.
    """
    out = []
    for graph in GRAPHS:
        adj, n = _adj(spark, sf_dir, graph)
        for threshold in (4, 5):
            for rounds in range(4):
                config = CompressionConfig(n_slices=SLICES, rounds=rounds, min_freq=threshold)
                run = lambda c=config: cut_lineage(compress_slices(slice_graph(adj, n, c), n, c, SLICES).rows)  # noqa: E731, B023
                out.append((graph, "rules", threshold, rounds, *_timed(spark, run)[:2]))
        out.append((graph, "hybrid", 4, 3, *_timed(spark, lambda: Hybrid.build(adj, n, CompressionConfig(n_slices=SLICES)))[:2]))  # noqa: B023
        out.append((graph, "byte_coded", 0, 0, *_timed(spark, lambda: cut_lineage(encode_rows(adj)))[:2]))  # noqa: B023
    return spark.createDataFrame(out, SPEED)


def bench_serial(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The serial baseline to its end against three rounds, on the page graph, which it can finish."""
    adj, n = _adj(spark, sf_dir, "page_link")
    config = CompressionConfig(n_slices=1)
    serial, serial_peak, g = _timed(spark, lambda: engines.serial_rules(adj, n))
    ours, our_peak, _ = _timed(spark, lambda: cut_lineage(compress_slices(slice_graph(adj, n, config), n, config, 1).rows))
    rows = [("serial", g.rules.count(), serial, serial_peak, 1.0), ("rounds", 3, ours, our_peak, round(M.speedup(ours, serial), 3))]
    return spark.createDataFrame(rows, "method string, passes long, seconds double, peak_bytes long, speedup double")


def _forms(adj: DataFrame, n: int):
    config = CompressionConfig(n_slices=SLICES)
    yield "raw", lambda: Linked.of_edges(to_edges(adj), n)
    yield "byte_coded", lambda: codecs.coded_graph(codecs.byte_coded(adj), n)
    yield "hybrid", lambda: Hybrid.build(adj, n, config)
    yield "rules", lambda: Hybrid.build(adj, n, config, ("rules", "bytes"))


def bench_apps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds, edges a second and peak memory of each application on each form, building left out."""
    out = []
    for app, graph, sym, args in (("pr", "cust_supp", False, (4,)), ("cc", "page_link", False, ()), ("sssp", "page_link", True, (0,)), ("bc", "user_next", False, ([0, 1, 2, 3, 4],))):
        adj, n = _adj(spark, sf_dir, graph, sym)
        edges = to_edges(adj).count()
        for name, build in _forms(adj, n):
            g = build()
            links = g.links if isinstance(g, Hybrid) else g
            links.vertices().count(), [links.send(k, spark.createDataFrame([], "row long, value double"), ()).count() for k in range(links.rounds + 1)]  # lay the links out
            run = lambda: _apply(g, app, *args) if app == "tri" else _apply(g, app, *args).count()  # noqa: E731, B023
            seconds, peak, _ = _timed(spark, run)
            out.append((app, graph, name, seconds, round(edges / seconds, 1), peak))
            links.close()
    return spark.createDataFrame(out, "app string, graph string, form string, seconds double, edges_per_second double, peak_bytes long")


def bench_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of three rounds by the number of slices, which bounds how many cores work at once."""
    adj, n = _adj(spark, sf_dir, "part_supp")
    out = []
    for slices in (1, 2, 4, 8, 16):
        config = CompressionConfig(n_slices=slices)
        seconds, peak, _ = _timed(spark, lambda: cut_lineage(compress_slices(slice_graph(adj, n, config), n, config, slices).rows))  # noqa: B023
        out.append((slices, seconds, peak))
    return spark.createDataFrame(out, "slices int, seconds double, peak_bytes long")


QUERIES = {f.__name__: f for f in (bench_compress, bench_serial, bench_apps, bench_threads)}
