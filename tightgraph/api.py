"""One object for users: build, compress, store, compute."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph import measures, store
from tightgraph.algos import applications
from tightgraph.algos.flow import Linked, degrees, has_edge, neighbors
from tightgraph.model import CompressedGraph, CompressionConfig, to_adj, to_edges, validate_adj
from tightgraph.operators import locality, rules
from tightgraph.session import cut_lineage
from tightgraph.sources.graphs import BUILDERS


class Graph:
    """A directed graph over ids 0 .. n - 1, plain or compressed; every method answers for the original edges."""

    def __init__(self, n: int, adj: DataFrame | None = None, compressed: CompressedGraph | None = None):
        self.n, self._adj, self.compressed = n, adj, compressed
        self._linked: Linked | None = None

    @classmethod
    def from_edges(cls, edges: DataFrame, n: int | None = None) -> Graph:
        """From ``src, dst``; ``n`` defaults to one more than the largest id."""
        if n is None:
            n = (edges.agg(F.max(F.greatest("src", "dst"))).first()[0] or -1) + 1
        adj = cut_lineage(to_adj(edges))
        validate_adj(adj)
        return cls(int(n), adj)

    @classmethod
    def from_table(cls, spark: SparkSession, sf_dir: str, name: str) -> Graph:
        edges, n = BUILDERS[name](spark, sf_dir)
        return cls.from_edges(edges, n)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Graph:
        g = store.load(spark, path)
        return cls(g.n, compressed=g)

    def compress(self, config: CompressionConfig = CompressionConfig()) -> Graph:
        return Graph(self.n, compressed=rules.compress(self.adj, self.n, config))

    def save(self, path: str) -> None:
        store.save(self.compressed or self.compress(CompressionConfig(rounds=0)).compressed, path)

    @property
    def adj(self) -> DataFrame:
        if self._adj is None:
            self._adj = cut_lineage(rules.decompress(self.compressed))
        return self._adj

    @property
    def edges(self) -> DataFrame:
        return to_edges(self.adj)

    @property
    def linked(self) -> Linked:
        if self._linked is None:
            self._linked = Linked.of_rules(self.compressed) if self.compressed else Linked.of_edges(to_edges(self._adj), self.n)
        return self._linked

    def pagerank(self, **options) -> DataFrame:
        return applications.pagerank(self.linked, **options)

    def connected_components(self, **options) -> DataFrame:
        return applications.connected_components(self.linked, **options)

    def bfs(self, sources: list[int]) -> DataFrame:
        return applications.bfs(self.linked, sources)

    def sssp(self, source: int, weights: DataFrame | None = None) -> DataFrame:
        return applications.sssp(self.linked, source, weights)

    def betweenness(self, sources: list[int] | None = None) -> DataFrame:
        return applications.betweenness(self.linked, sources)

    def triangles(self) -> int:
        """Of the graph without directions; lists are oriented and compressed anew for it."""
        oriented = applications.orient_by_degree(self.edges)
        return applications.triangles(Linked.of_rules(rules.compress(cut_lineage(to_adj(oriented)), self.n)))

    def degrees(self) -> DataFrame:
        return degrees(self.linked)

    def neighbors(self, ids: DataFrame) -> DataFrame:
        return neighbors(self.linked, ids)

    def has_edge(self, pairs: DataFrame) -> DataFrame:
        return has_edge(self.linked, pairs)

    def renumbered(self, how: str = "bfs") -> DataFrame:
        """``vid, nbrs`` of lists and rules under new ids; ``auto`` takes what gives the lower log gap."""
        g = self.compressed or self.compress(CompressionConfig(rounds=0)).compressed
        perm = locality.choose_order(g)[1] if how == "auto" else locality.bfs_order(g) if how == "bfs" else locality.order_by(g, how)
        return locality.apply_perm(locality.all_rows(g), perm)

    def stats(self) -> dict[str, float]:
        """Edges, words and bytes, plain and as held."""
        edges = self.adj.agg(F.sum(F.size("nbrs"))).first()[0] or 0
        rows = locality.all_rows(self.compressed) if self.compressed else self.adj
        size = measures.compressed_bytes(rows)
        return {"edges": edges, "raw_bytes": measures.raw_bytes(self.n, edges), "words": measures.csr_words(rows).first()[0], "bytes": size, "ratio": measures.compression_ratio(self.n, edges, size)}
