"""The experiment workloads on graphs built from the tables, with SQL on the raw edges as their yardstick."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph import measures as M
from tightgraph.algos import applications as A
from tightgraph.algos.flow import Linked, degrees, has_edge
from tightgraph.baselines import codecs, engines
from tightgraph.functions import codes
from tightgraph.hybrid import Hybrid
from tightgraph.model import CompressedGraph, CompressionConfig, csr_offsets, id_bound, to_adj, to_edges
from tightgraph.operators import locality, rules, slicing
from tightgraph.session import cut_lineage, shared_folder
from tightgraph.sources.graphs import BUILDERS, LISTS
from tightgraph.sources.graphs import SQL as GRAPH_SQL

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
ITERATIONS = 4
DAMPING = 0.85


def register(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLE_SQL[name] = " ".join(sql.split())


def _adj(spark: SparkSession, sf_dir: str, graph: str, sym: bool = False, orient: bool = False) -> tuple[DataFrame, int]:
    if graph in LISTS and not sym and not orient and (found := LISTS[graph](spark, sf_dir)) is not None:
        return cut_lineage(found[0]), found[1]
    edges, n = BUILDERS[graph](spark, sf_dir)
    edges = A.symmetrize(edges) if sym else A.orient_by_degree(edges) if orient else edges
    return cut_lineage(to_adj(edges)), n


def _sql(graph: str, sym: bool = False) -> str:
    """CTEs ``e (src, dst)`` and ``p (n)``."""
    edges, n = GRAPH_SQL[graph]
    if sym:
        return f"e0 AS MATERIALIZED ({edges}), e AS MATERIALIZED (SELECT src, dst FROM e0 WHERE src <> dst UNION SELECT dst, src FROM e0 WHERE src <> dst), p AS (SELECT {n} AS n)"
    return f"e AS MATERIALIZED ({edges}), p AS (SELECT {n} AS n)"


def _rounds_sql(graph: str, rounds: int, min_freq: int, slices: int = 1) -> str:
    """CTEs ``it<r>`` (items), ``cnt<r>`` (pairs), ``ru<r>`` (rules) and ``rules`` of a chain of rounds."""
    out = [
        _sql(graph),
        f"it0 AS MATERIALIZED (SELECT floor(src / ceil(n / {slices}.0))::INT AS slice, src AS vid, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS pos, dst AS item FROM e, p)",
        "used0 AS (SELECT 0 AS slice, 0 AS used WHERE false)",
    ]
    for r in range(1, rounds + 1):
        out += [
            f"pr{r} AS MATERIALIZED (SELECT *, lead(item) OVER (PARTITION BY vid ORDER BY pos) AS nxt FROM it{r - 1})",
            f"cnt{r} AS MATERIALIZED (SELECT slice, item AS a, nxt AS b, count(*) AS freq FROM pr{r} WHERE nxt IS NOT NULL GROUP BY ALL)",
            f"ru{r} AS MATERIALIZED (SELECT c.slice, a, b, freq, n + c.slice + {slices} * (coalesce(used, 0) + row_number() OVER (PARTITION BY c.slice ORDER BY a, b) - 1) AS rid "
            f"FROM (SELECT * FROM cnt{r} WHERE freq >= {min_freq}) c CROSS JOIN p LEFT JOIN used{r - 1} u ON u.slice = c.slice)",
            f"hit{r} AS (SELECT q.*, rid FROM pr{r} q LEFT JOIN ru{r} u ON u.slice = q.slice AND a = item AND b = nxt)",
            f"isl{r} AS (SELECT *, CASE WHEN rid IS NOT NULL THEN pos - row_number() OVER (PARTITION BY vid, rid IS NOT NULL ORDER BY pos) END AS run FROM hit{r})",
            f"tk{r} AS MATERIALIZED (SELECT *, rid IS NOT NULL AND (pos - min(pos) OVER (PARTITION BY vid, run)) % 2 = 0 AS taken FROM isl{r})",
            f"it{r} AS MATERIALIZED (SELECT slice, vid, row_number() OVER (PARTITION BY vid ORDER BY pos) - 1 AS pos, CASE WHEN taken THEN rid ELSE item END AS item "
            f"FROM (SELECT *, lag(taken) OVER (PARTITION BY vid ORDER BY pos) AS prev FROM tk{r}) WHERE NOT coalesce(prev, false))",
            f"rep{r} AS MATERIALIZED (SELECT u.*, {r} AS round, coalesce(k, 0) AS replaced FROM ru{r} u LEFT JOIN (SELECT rid AS hid, count(*) AS k FROM tk{r} WHERE taken GROUP BY rid) ON hid = rid)",
            f"used{r} AS MATERIALIZED (SELECT slice, count(*) AS used FROM ({' UNION ALL '.join(f'SELECT slice FROM ru{k}' for k in range(1, r + 1))}) GROUP BY slice)",
        ]
    out.append(f"rules AS MATERIALIZED ({' UNION ALL '.join(f'SELECT slice, rid, round, a, b, freq, replaced FROM rep{k}' for k in range(1, rounds + 1))})")
    return ", ".join(out)


def _filter_sql(rounds: int, keep_freq: int) -> str:
    """CTEs after a chain: ``len (rid, size)`` of what an undone rule stands for, ``kept (rid, round, size)``."""
    out = [
        f"occ AS (SELECT item AS rid, count(*) AS k FROM it{rounds}, p WHERE item >= n GROUP BY item)",
        f"few AS MATERIALIZED (SELECT rules.* FROM rules LEFT JOIN occ USING (rid) WHERE coalesce(k, 0) < {keep_freq})",
        "len0 AS (SELECT 0 AS rid, 0 AS size WHERE false)",
    ]
    for r in range(1, rounds + 1):
        size = f"coalesce(x.size, 1) + coalesce(y.size, 1) FROM {{}} f LEFT JOIN len{r - 1} x ON x.rid = a LEFT JOIN len{r - 1} y ON y.rid = b WHERE round = {r}"
        out.append(f"len{r} AS MATERIALIZED (SELECT * FROM len{r - 1} UNION ALL SELECT f.rid, {size.format('few')})")
    out.append(
        f"kept AS MATERIALIZED (SELECT f.rid, round, coalesce(x.size, 1) + coalesce(y.size, 1) AS size FROM rules f LEFT JOIN len{rounds} x ON x.rid = a LEFT JOIN len{rounds} y ON y.rid = b "
        "WHERE f.rid NOT IN (SELECT rid FROM few))"
    )
    return ", ".join(out)


# Builders -------------------------------------------------------------------------------


def _stats(graph: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges, _ = BUILDERS[graph](spark, sf_dir)
        edges = cut_lineage(edges)
        touched = edges.select(F.col("src").alias("v")).union(edges.select("dst")).distinct().agg(F.count(F.lit(1)).alias("v"))
        per = edges.groupBy("src").agg(F.count(F.lit(1)).alias("d")).agg(F.sum("d").alias("e"), F.count(F.lit(1)).alias("sources"), F.max("d").alias("max_degree"))
        return touched.crossJoin(per)

    return run


for _g in BUILDERS:
    register(
        f"gr_{_g}_stats", _stats(_g),
        f"WITH {_sql(_g)} SELECT (SELECT count(*) FROM (SELECT src FROM e UNION SELECT dst FROM e)) AS v, sum(d)::BIGINT AS e, count(*) AS sources, max(d) AS max_degree FROM (SELECT count(*) AS d FROM e GROUP BY src)",
    )


# Slicing and bounds ---------------------------------------------------------------------


def w_raw_bytes(spark, sf_dir):
    out = []
    for graph in ("part_supp", "order_supp", "user_next"):
        edges, n = BUILDERS[graph](spark, sf_dir)
        out.append((graph, M.raw_bytes(n, edges.count())))
    return spark.createDataFrame(out, "graph string, bytes long")


register("w_raw_bytes", w_raw_bytes, " UNION ALL ".join(f"SELECT '{g}' AS graph, 8 * ({GRAPH_SQL[g][1]} + (SELECT count(*) FROM ({GRAPH_SQL[g][0]}))) AS bytes" for g in ("part_supp", "order_supp", "user_next")))

#: Graphs whose lists and slices are held against the bounds.
_BOUNDED = ("page_link", "user_next")


def w_subset_bound(spark, sf_dir):
    """What all neighbour subsets of the lists of each length would take."""
    parts = [slicing.subset_bounds(_adj(spark, sf_dir, graph)[0]).select(F.lit(graph).alias("graph"), "*") for graph in _BOUNDED]
    return parts[0].unionByName(parts[1])


register(
    "w_subset_bound", w_subset_bound,
    " UNION ALL ".join(
        f"SELECT '{g}' AS graph, d::INT AS n, count(*) AS lists, d * pow(2, d - 1) - d AS entries, 4 * (d * pow(2, d - 1) - d) AS bytes FROM (SELECT count(*) AS d FROM ({GRAPH_SQL[g][0]}) GROUP BY src) GROUP BY d" for g in _BOUNDED
    ),
)


def w_pair_bound(spark, sf_dir):
    """Bounds on distinct pairs, overall and in slices of ``k`` ids, with the most that a slice has."""
    parts = []
    for graph in _BOUNDED:
        adj, n = _adj(spark, sf_dir, graph)
        for k in (10, 20, 100):
            pairs = slicing.explain_slices(slicing.slice_by_vertices(adj, k), n)
            most = pairs.agg(F.count(F.lit(1)).alias("slices"), F.max("pairs").alias("most"))
            parts.append(most.select(F.lit(graph).alias("graph"), F.lit(k).alias("k"), F.lit(slicing.pair_bound(n)).cast("long").alias("overall"), F.lit(slicing.pair_bound(n, k)).cast("long").alias("in_slice"), "slices", "most"))
    return reduce(DataFrame.unionByName, parts)


register(
    "w_pair_bound", w_pair_bound,
    " UNION ALL ".join(
        f"(WITH {_sql(g)}, q AS (SELECT src // {k} AS slice, dst AS a, lead(dst) OVER (PARTITION BY src ORDER BY dst) AS b FROM e), c AS (SELECT slice, count(DISTINCT (a, b)) FILTER (WHERE b IS NOT NULL) AS pairs FROM q GROUP BY slice) "
        f"SELECT '{g}' AS graph, {k} AS k, (n * n // 2)::BIGINT AS overall, ((floor(sqrt(2 * {k}))::BIGINT + 1) * n)::BIGINT AS in_slice, (SELECT count(*) FROM c) AS slices, (SELECT max(pairs) FROM c) AS most FROM p)"
        for g in _BOUNDED for k in (10, 20, 100)
    ),
)


def _sliced(graph: str, slices: int):
    def run(spark, sf_dir):
        adj, n = _adj(spark, sf_dir, graph)
        return slicing.slice_by_count(adj, n, slices).select("slice", "vid", "nbrs"), n

    return run


def w_gap_totals(spark, sf_dir):
    rows, _ = _sliced("part_supp", 10)(spark, sf_dir)
    return slicing.gap_totals(rows).groupBy("slice").agg(F.sum("gaps").alias("gaps"), F.max("gaps").alias("most"))


register(
    "w_gap_totals", w_gap_totals,
    f"WITH {_sql('part_supp')} SELECT slice, sum(g)::BIGINT AS gaps, max(g) AS most FROM (SELECT floor(src / ceil(n / 10.0))::INT AS slice, src, max(dst) - min(dst) AS g FROM e, p GROUP BY ALL) GROUP BY slice",
)


def w_slice_plan(spark, sf_dir):
    rows, n = _sliced("part_supp", 10)(spark, sf_dir)
    return slicing.explain_slices(rows, n)


register(
    "w_slice_plan", w_slice_plan,
    f"WITH {_rounds_sql('part_supp', 1, 4, 10)} SELECT slice, vertices, items, coalesce(pairs, 0) AS pairs, (floor(sqrt(2.0 * vertices))::BIGINT + 1) * n AS bound "
    "FROM (SELECT slice, count(DISTINCT vid) AS vertices, count(*) AS items FROM it0 GROUP BY slice) LEFT JOIN (SELECT slice, count(*) AS pairs FROM cnt1 GROUP BY slice) USING (slice), p",
)


def w_budget_slices(spark, sf_dir):
    """Slices that a budget gives, each within it."""
    adj, n = _adj(spark, sf_dir, "part_supp")
    rows = slicing.slice_by_budget(adj, n, 60_000, stride=1).groupBy("slice").agg(F.count(F.lit(1)).alias("vertices"), F.sum(F.size("nbrs")).alias("items"))
    return rows.withColumn("need", F.ceil(math.sqrt(2) * F.sqrt(F.col("vertices").cast("double")) * n + F.col("items")))


register("w_budget_slices", w_budget_slices)


def w_csr_offsets(spark, sf_dir):
    adj, _ = _adj(spark, sf_dir, "cust_supp")
    return csr_offsets(adj)


register("w_csr_offsets", w_csr_offsets, f"WITH {_sql('cust_supp')} SELECT src AS vid, (sum(d) OVER (ORDER BY src) - d)::BIGINT AS \"offset\", d AS degree FROM (SELECT src, count(*) AS d FROM e GROUP BY src)")


def w_hub_segments(spark, sf_dir):
    adj, _ = _adj(spark, sf_dir, "label")
    return slicing.split_hubs(adj, 50).select("vid", "seg", F.size("nbrs").alias("items"))


register("w_hub_segments", w_hub_segments, f"WITH {_sql('label')} SELECT src AS vid, ((k - 1) // 50)::INT AS seg, count(*)::INT AS items FROM (SELECT src, row_number() OVER (PARTITION BY src ORDER BY dst) AS k FROM e) GROUP BY ALL")

# Rule mining ----------------------------------------------------------------------------


def _pairs_of(graph: str, min_freq: int | None):
    def run(spark, sf_dir):
        rows, _ = _sliced(graph, 1)(spark, sf_dir)
        found = rules.pair_counts(rows)
        return (found if min_freq is None else rules.frequent_pairs(found, min_freq)).select("a", "b", "freq")

    return run


for _g in ("part_supp", "cust_supp", "page_link", "doc_word"):
    register(f"w_pairs_r1_{_g}", _pairs_of(_g, None), f"WITH {_rounds_sql(_g, 1, 4)} SELECT a, b, freq FROM cnt1")
for _d in (4, 5, 6):
    register(f"w_frequent_r1_d{_d}", _pairs_of("cust_supp", _d), f"WITH {_rounds_sql('cust_supp', 1, _d)} SELECT a, b, freq FROM ru1")


def w_replace_r1(spark, sf_dir):
    """One relational round: rules by dense ids, then the island form of a scan from the left."""
    rows, n = _sliced("part_supp", 1)(spark, sf_dir)
    named = rules.assign_rule_ids(rules.frequent_pairs(rules.pair_counts(rows), 4), n, 1)
    return rules.replace_pairs(rows, cut_lineage(named)).select("vid", F.posexplode("nbrs").alias("pos", "item"))


register("w_replace_r1", w_replace_r1, f"WITH {_rounds_sql('part_supp', 1, 4)} SELECT vid, pos::INT AS pos, item FROM it1")


def _compressed(graph: str, config: CompressionConfig = CompressionConfig(), sym: bool = False, orient: bool = False):
    def run(spark, sf_dir) -> tuple[CompressedGraph, DataFrame, int]:
        adj, n = _adj(spark, sf_dir, graph, sym, orient)
        return rules.compress(adj, n, config), adj, n

    return run


def _rule_rows(graph: str, config: CompressionConfig):
    def run(spark, sf_dir):
        g, _, _ = _compressed(graph, config)(spark, sf_dir)
        return g.rules.select("slice", "rid", "round", F.get("body", 0).alias("a"), F.get("body", 1).alias("b"), "freq", "replaced")

    return run


_OPEN = CompressionConfig(filter_mode="none")
register("w_rounds_3_part_supp", _rule_rows("part_supp", CompressionConfig(filter_mode="none", physical="relational")), f"WITH {_rounds_sql('part_supp', 3, 4)} SELECT * FROM rules")
register("w_rounds_3_supp_supp", _rule_rows("supp_supp", _OPEN), f"WITH {_rounds_sql('supp_supp', 3, 4)} SELECT * FROM rules")
register("w_rounds_3_cust_supp", _rule_rows("cust_supp", _OPEN), f"WITH {_rounds_sql('cust_supp', 3, 4)} SELECT * FROM rules")
register("w_rounds_3_sliced", _rule_rows("part_supp", CompressionConfig(n_slices=10, filter_mode="none")), f"WITH {_rounds_sql('part_supp', 3, 4, 10)} SELECT * FROM rules")
register("w_no_rules_order_part", _rule_rows("order_part", _OPEN), f"WITH {_rounds_sql('order_part', 1, 4)} SELECT * FROM rules")


def _savings(graph: str, min_freq: int):
    def run(spark, sf_dir):
        g, _, _ = _compressed(graph, CompressionConfig(min_freq=min_freq, filter_mode="none"))(spark, sf_dir)
        return rules.round_saving(g.rules)

    return run


_SAVING = "SELECT round, count(*) AS rules, sum(freq)::BIGINT AS freq, sum(replaced)::BIGINT AS replaced, (sum(replaced) - 3 * count(*))::BIGINT AS saving FROM rules GROUP BY round"
register("w_round_saving", _savings("cust_supp", 4), f"WITH {_rounds_sql('cust_supp', 3, 4)} {_SAVING}")
register("w_stable_d6", _savings("page_link", 6), f"WITH {_rounds_sql('page_link', 3, 6)} {_SAVING}")
register("w_growing_d4", _savings("page_link", 4), f"WITH {_rounds_sql('page_link', 3, 4)} {_SAVING}")


def w_fake_rules(spark, sf_dir):
    g, _, _ = _compressed("part_supp", _OPEN)(spark, sf_dir)
    return rules.fake_rules(g.rules, 4).select("rid", "round", "freq", "replaced")


register("w_fake_rules", w_fake_rules, f"WITH {_rounds_sql('part_supp', 3, 4)} SELECT rid, round, freq, replaced FROM rules WHERE replaced < 4")


def _kept(graph: str):
    def run(spark, sf_dir):
        g, _, _ = _compressed(graph)(spark, sf_dir)
        return g.rules.select("rid", "round", F.size("body").alias("size"))

    return run


for _g in ("part_supp", "page_link"):
    register(f"w_filter_rules_{_g}", _kept(_g), f"WITH {_rounds_sql(_g, 3, 4)}, {_filter_sql(3, 4)} SELECT rid, round, size::INT AS size FROM kept")


def w_filter_cascade(spark, sf_dir):
    g, _, _ = _compressed("cust_supp", CompressionConfig(filter_mode="cascade"))(spark, sf_dir)
    return M.rule_stats(g)


register("w_filter_cascade", w_filter_cascade)


def _roundtrip(graph: str, config: CompressionConfig):
    def run(spark, sf_dir):
        g, _, _ = _compressed(graph, config)(spark, sf_dir)
        return to_edges(rules.decompress(g))

    return run


for _g, _c in (
    ("part_supp", CompressionConfig()), ("page_link", CompressionConfig(n_slices=4)), ("order_part", CompressionConfig()), ("hierarchy", CompressionConfig(filter_mode="cascade")),
    ("user_next", CompressionConfig(filter_mode="none")), ("label", CompressionConfig(budget_words=30_000)), ("vec_knn", CompressionConfig(min_freq=2)), ("bench_doc", CompressionConfig()),
):
    register(f"w_roundtrip_{_g}", _roundtrip(_g, _c), f"WITH {_sql(_g)} SELECT src, dst FROM e")


def _peak(graph: str, slices: int, rounds: int = 3):
    def run(spark, sf_dir):
        rows, n = _sliced(graph, slices)(spark, sf_dir)
        parts = []
        for r in range(rounds):
            config = CompressionConfig(n_slices=slices, rounds=r, filter_mode="none")
            from tightgraph.operators.kernel import compress_slices

            state = compress_slices(rows, n, config, slices).rows
            counts = rules.pair_counts(state)
            items = state.groupBy("slice").agg(F.sum(F.size("nbrs")).alias("items"))
            pairs = counts.groupBy("slice").agg(F.count(F.lit(1)).alias("pairs"), F.count(F.when(F.col("freq") >= 4, 1)).alias("rules"))
            parts.append(items.join(pairs, "slice", "left").select("slice", "items", F.coalesce("pairs", F.lit(0)).alias("pairs"), F.coalesce("rules", F.lit(0)).alias("rules")))
        return M.modelled_peak(parts)

    return run


def _peak_sql(graph: str, slices: int, rounds: int = 3) -> str:
    parts = [
        f"SELECT slice, items + 3 * coalesce(pairs, 0) + 3 * coalesce(rules, 0) AS words FROM (SELECT slice, count(*) AS items FROM it{r} GROUP BY slice) "
        f"LEFT JOIN (SELECT slice, count(*) AS pairs, count(*) FILTER (WHERE freq >= 4) AS rules FROM cnt{r + 1} GROUP BY slice) USING (slice)"
        for r in range(rounds)
    ]
    return f"WITH {_rounds_sql(graph, rounds, 4, slices)} SELECT slice, max(words) AS words FROM ({' UNION ALL '.join(parts)}) GROUP BY slice"


for _s in (1, 10, 20, 100):
    register(f"w_modelled_peak_{_s}", _peak("part_supp", _s), _peak_sql("part_supp", _s))

# Sizes and codes ------------------------------------------------------------------------


def _words(graph: str):
    def run(spark, sf_dir):
        g, adj, n = _compressed(graph)(spark, sf_dir)
        raw = M.csr_words(adj).withColumn("method", F.lit("raw"))
        return raw.unionByName(M.csr_words(locality.all_rows(g)).withColumn("method", F.lit("rules")))

    return run


for _g in ("part_supp", "supp_supp", "user_next", "page_link"):
    register(
        f"w_words_{_g}", _words(_g),
        f"WITH {_rounds_sql(_g, 3, 4)}, {_filter_sql(3, 4)} SELECT 'raw' AS method, count(*) + count(DISTINCT src) AS words FROM e UNION ALL "
        "SELECT 'rules', (SELECT sum(coalesce(size, 1)) FROM it3 LEFT JOIN len3 ON rid = item)::BIGINT + (SELECT count(DISTINCT vid) FROM it3) + coalesce((SELECT sum(size + 1) FROM kept), 0)::BIGINT",
    )

_GAPS = "g AS (SELECT src, CASE WHEN k = 1 THEN CASE WHEN dst >= src THEN 2 * (dst - src) ELSE 2 * (src - dst) - 1 END ELSE dst - prev END AS x, k FROM (SELECT src, dst, lag(dst) OVER w AS prev, row_number() OVER w AS k FROM e WINDOW w AS (PARTITION BY src ORDER BY dst)))"
_BITLEN = "length(ltrim(bin({}), '0'))"


def w_ratio_raw_coding(spark, sf_dir):
    out = []
    for graph in ("part_supp", "user_next", "page_link"):
        adj, n = _adj(spark, sf_dir, graph)
        edges = adj.agg(F.sum(F.size("nbrs"))).first()[0]
        size = M.compressed_bytes(adj)
        out.append((graph, edges, size, round(M.compression_ratio(n, edges, size), 6), round(M.bits_per_edge(size, edges), 6)))
    return spark.createDataFrame(out, "graph string, edges long, bytes long, ratio double, bits_per_edge double")


register(
    "w_ratio_coding", w_ratio_raw_coding,
    " UNION ALL ".join(
        f"(WITH {_sql(g)}, {_GAPS}, s AS (SELECT sum(CASE WHEN x < 128 THEN 1 WHEN x < 16384 THEN 2 WHEN x < 2097152 THEN 3 WHEN x < 268435456 THEN 4 ELSE 5 END) AS payload, count(*) AS edges, count(DISTINCT src) AS lists FROM g), "
        "b AS (SELECT payload::BIGINT + 8 * ((lists + 1 + 63) // 64) + 2 * lists AS bytes, edges FROM s) "
        f"SELECT '{g}' AS graph, edges, bytes, round(8.0 * (n + edges) / bytes, 6)::DOUBLE AS ratio, round(8.0 * bytes / edges, 6)::DOUBLE AS bits_per_edge FROM b, p)"
        for g in ("part_supp", "user_next", "page_link")
    ),
)


def _sizes(graph: str):
    def run(spark, sf_dir):
        g, adj, n = _compressed(graph)(spark, sf_dir)
        return M.sizes_by_method(adj, n, g)

    return run


for _g in ("part_supp", "page_link", "doc_word"):
    register(f"w_ratio_methods_{_g}", _sizes(_g))


def w_codes(spark, sf_dir):
    adj, _ = _adj(spark, sf_dir, "part_supp")
    x = adj.select(F.explode(codes.gap_values(F.col("vid"), F.col("nbrs"))).alias("x"))
    return x.agg(
        (8 * F.sum(codes.varint_len(F.col("x")))).alias("varint"), F.sum(codes.gamma_bits(F.col("x") + 1)).alias("gamma"),
        F.sum(codes.delta_bits(F.col("x") + 1)).alias("delta"), F.sum(codes.null_suppressed_bits(F.col("x"))).alias("null_suppressed"),
    )


register(
    "w_codes", w_codes,
    f"WITH {_sql('part_supp')}, {_GAPS}, l AS (SELECT x, length(ltrim(bin(x + 1), '0')) - 1 AS d, length(ltrim(bin(greatest(x, 1)), '0')) AS m FROM g) "
    "SELECT (8 * sum((m + 6) // 7))::BIGINT AS varint, sum(2 * d + 1)::BIGINT AS gamma, sum(d + 2 * (length(ltrim(bin(d + 1), '0')) - 1) + 1)::BIGINT AS delta, sum(2 + 8 * ((m + 7) // 8))::BIGINT AS null_suppressed FROM l",
)


def w_varint_bytes(spark, sf_dir):
    """Real bytes: length and exact decoding of each list."""
    adj, _ = _adj(spark, sf_dir, "cust_supp")
    coded = codes.encode_rows(adj)
    back = codes.decode_rows(coded)
    return coded.select("vid", "bits").join(back.join(adj.withColumnRenamed("nbrs", "was"), "vid").select("vid", (F.col("nbrs") == F.col("was")).alias("exact")), "vid")


register("w_varint_bytes", w_varint_bytes, f"WITH {_sql('cust_supp')}, {_GAPS} SELECT src AS vid, (8 * sum(CASE WHEN x < 128 THEN 1 WHEN x < 16384 THEN 2 ELSE 3 END))::BIGINT AS bits, true AS exact FROM g GROUP BY src")


def w_rle_bitmap(spark, sf_dir):
    adj, _ = _adj(spark, sf_dir, "supp_supp")
    runs = codes.rle_runs(adj).groupBy("vid").agg(F.count(F.lit(1)).alias("runs"), F.max("len").alias("longest"))
    return runs.join(adj.select("vid", codes.bitmap_bits(F.col("nbrs")).alias("bitmap")), "vid")


register(
    "w_rle_bitmap", w_rle_bitmap,
    f"WITH {_sql('supp_supp')}, r AS (SELECT src, dst, dst - row_number() OVER (PARTITION BY src ORDER BY dst) AS k FROM e), q AS (SELECT src, k, count(*) AS len FROM r GROUP BY ALL) "
    "SELECT src AS vid, count(*) AS runs, max(len) AS longest, any_value(b) AS bitmap FROM q JOIN (SELECT src, 64 + max(dst) - min(dst) + 1 AS b FROM e GROUP BY src) USING (src) GROUP BY src",
)


def w_huffman(spark, sf_dir):
    edges, _ = BUILDERS["user_next"](spark, sf_dir)
    return spark.createDataFrame([("user_next", codes.huffman_bits(cut_lineage(edges)))], "graph string, bits long")


register("w_huffman", w_huffman)


def _log_gaps(graph: str):
    def run(spark, sf_dir):
        g, adj, n = _compressed(graph)(spark, sf_dir)
        rows = locality.all_rows(g)
        after = locality.apply_perm(rows, locality.bfs_order(g))
        parts = [("raw", adj), ("rules", rows), ("rules_bfs", after)]
        out = [(name, round(locality.log_gap(x).first()[0], 4)) for name, x in parts]
        return spark.createDataFrame(out, "form string, log_gap double")

    return run


register(
    "w_loggap_before",
    lambda spark, sf_dir: spark.createDataFrame(
        [(g, round(locality.log_gap(_adj(spark, sf_dir, g)[0]).first()[0], 4)) for g in ("part_supp", "page_link", "doc_word")], "graph string, log_gap double"
    ),
    " UNION ALL ".join(f"SELECT '{g}' AS graph, round(sum(log2(d)), 4) AS log_gap FROM (SELECT dst - lag(dst) OVER (PARTITION BY src ORDER BY dst) AS d FROM ({GRAPH_SQL[g][0]})) WHERE d IS NOT NULL" for g in ("part_supp", "page_link", "doc_word")),
)
for _g in ("page_link", "doc_word", "part_supp"):
    register(f"w_loggap_after_{_g}", _log_gaps(_g))


def w_bfs_order(spark, sf_dir):
    adj, n = _adj(spark, sf_dir, "hierarchy")
    empty = CompressedGraph(n, adj.withColumn("slice", F.lit(0)), spark.createDataFrame([], "slice int, rid long, round int, body array<long>, freq long, replaced long"))
    return locality.bfs_order(empty).select(F.col("old_id").cast("long").alias("old_id"), F.col("new_id").cast("long").alias("new_id"))


# A tree in breadth-first order: regions, nations, suppliers and customers, orders, each by the place of the parent, then id; one region after the other.
register(
    "w_bfs_order", w_bfs_order,
    f"WITH {_sql('hierarchy')}, l0 AS (SELECT DISTINCT src AS v, src AS root FROM e WHERE src NOT IN (SELECT dst FROM e)), r0 AS (SELECT v, root, 0 AS lvl, row_number() OVER (ORDER BY v) AS rk FROM l0), "
    + ", ".join(f"r{k} AS MATERIALIZED (SELECT dst AS v, root, {k} AS lvl, row_number() OVER (ORDER BY rk, dst) AS rk FROM e JOIN r{k - 1} ON src = v)" for k in (1, 2, 3))
    + " SELECT v AS old_id, row_number() OVER (ORDER BY root, lvl, rk) - 1 AS new_id FROM (SELECT * FROM r0 UNION ALL SELECT * FROM r1 UNION ALL SELECT * FROM r2 UNION ALL SELECT * FROM r3)",
)



def _roundtrip_coded(graph: str, stages: tuple[str, ...]):
    """Edges after coding, saving, loading and decoding."""

    def run(spark, sf_dir):
        adj, n = _adj(spark, sf_dir, graph)
        path = f"{shared_folder(spark)}/coded-{uuid.uuid4().hex}"
        Hybrid.build(adj, n, stages=stages).save(path)
        return Hybrid.load(spark, path).edges()

    return run


for _g, _s in (("part_supp", ("rules", "order", "bytes")), ("page_link", ("rules", "order", "bytes")), ("cust_supp", ("rules", "bytes")), ("user_next", ("order", "bytes"))):
    register(f"w_roundtrip_coded_{_g}", _roundtrip_coded(_g, _s), f"WITH {_sql(_g)} SELECT src, dst FROM e")


def w_ablation(spark, sf_dir):
    """Payload bytes of the coded form with and without rules and renumbering."""
    out = []
    for graph in ("page_link", "part_supp", "user_next"):
        adj, n = _adj(spark, sf_dir, graph)
        for stages in (("bytes",), ("order", "bytes"), ("rules", "bytes"), ("rules", "order", "bytes")):
            out.append((graph, "+".join(stages), int(Hybrid.build(adj, n, stages=stages).links.bytes().first()[0])))
    return spark.createDataFrame(out, "graph string, stages string, payload long")


register("w_ablation", w_ablation)

# Applications ---------------------------------------------------------------------------

_FORMS = ("hybrid", "compressed", "rules", "coded", "raw")


#: Slices of the applications' graphs, as the published runs recommend; each is one task.
_SLICES = 10


def _form(form: str, graph: str, sym: bool = False, orient: bool = False, slices: int = _SLICES):
    """The graph under one method: the coded end product, filtered rules, unfiltered rules, coded lists, or plain edges."""

    def run(spark, sf_dir) -> Linked | Hybrid:
        adj, n = _adj(spark, sf_dir, graph, sym, orient)
        n = id_bound(adj, n)
        if form == "hybrid":
            return Hybrid.build(adj, n, CompressionConfig(n_slices=slices))
        if form == "raw":
            return Linked.of_edges(to_edges(adj), n)
        if form == "coded":
            return codecs.coded_graph(codecs.byte_coded(adj), n)
        return Linked.of_rules(rules.compress(adj, n, CompressionConfig(n_slices=slices, filter_mode="single" if form == "compressed" else "none")))

    return run


def _apply(g: Linked | Hybrid, app: str, *args):
    """One application on any form; the coded end product answers in the ids of its input."""
    if isinstance(g, Hybrid):
        return {"pr": g.pagerank, "cc": g.components, "bfs": g.bfs, "sssp": g.sssp, "bc": g.betweenness, "tri": g.triangles}[app](*args)
    return {"pr": A.pagerank, "cc": A.connected_components, "bfs": A.bfs, "sssp": A.sssp, "bc": A.betweenness, "tri": A.triangles}[app](g, *args)


def _pr_sql(graph: str, spread: bool = False) -> str:
    out = [
        _sql(graph),
        "v AS MATERIALIZED (SELECT src AS vid FROM e UNION SELECT dst FROM e), c AS (SELECT count(*)::DOUBLE AS k FROM v), d AS MATERIALIZED (SELECT src AS vid, count(*) AS deg FROM e GROUP BY src)",
        "r0 AS (SELECT vid, 1 / k AS rank FROM v, c)",
    ]
    for i in range(1, ITERATIONS + 1):
        lost = f" + coalesce((SELECT sum(rank) FROM r{i - 1} WHERE vid NOT IN (SELECT vid FROM d)), 0) / k" if spread else ""
        out.append(
            f"r{i} AS MATERIALIZED (SELECT v.vid, {1 - DAMPING} / k + {DAMPING} * (coalesce(m, 0){lost}) AS rank FROM v CROSS JOIN c LEFT JOIN "
            f"(SELECT dst, sum(rank / deg) AS m FROM e JOIN r{i - 1} r ON r.vid = src JOIN d ON d.vid = src GROUP BY dst) ON dst = v.vid)"
        )
    return f"WITH {', '.join(out)} SELECT vid, round(1e6 * rank, 4) AS rank FROM r{ITERATIONS}"


def _rank(ranks: DataFrame) -> DataFrame:
    return ranks.select("vid", F.round(1e6 * F.col("rank"), 4).alias("rank"))


for _f in _FORMS:
    register(f"w_pr_{_f}", lambda s, d, f=_f: _rank(_apply(_form(f, "cust_supp")(s, d), "pr", ITERATIONS, DAMPING)), _pr_sql("cust_supp"))
register("w_pr_spread", lambda s, d: _rank(A.pagerank(_form("compressed", "page_link")(s, d), ITERATIONS, DAMPING, "spread")), _pr_sql("page_link", True))


def w_pr_pull(spark, sf_dir):
    edges, n = BUILDERS["cust_supp"](spark, sf_dir)
    edges = cut_lineage(edges)
    forth = Linked.of_edges(edges, n)
    back = rules.compress(cut_lineage(to_adj(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))), n)
    return _rank(A.pagerank(forth, ITERATIONS, DAMPING, backward=Linked.of_rules(back)))


register("w_pr_pull", w_pr_pull, _pr_sql("cust_supp"))


def _grid(graph: str):
    def run(spark, sf_dir):
        edges, n = BUILDERS[graph](spark, sf_dir)
        path = f"{shared_folder(spark)}/grid-{graph}-{spark.sparkContext.applicationId}"
        engines.grid_write(edges, n, path)
        return path, n

    return run


register("w_pr_grid", lambda s, d: _rank(engines.grid_pagerank(s, _grid("cust_supp")(s, d)[0], ITERATIONS, DAMPING)), _pr_sql("cust_supp"))

_CC = "WITH RECURSIVE {}, r(vid, c) AS (SELECT src, src FROM e UNION SELECT e.dst, r.c FROM r JOIN e ON r.vid = e.src) SELECT vid, min(c) AS component FROM r GROUP BY vid"
for _f in _FORMS:
    register(f"w_cc_{_f}", lambda s, d, f=_f: _apply(_form(f, "page_link")(s, d), "cc"), _CC.format(_sql("page_link", True)))
register("w_cc_minlabel", lambda s, d: A.connected_components(_form("compressed", "page_link")(s, d), "minlabel"), _CC.format(_sql("page_link", True)))
register("w_cc_grid", lambda s, d: engines.grid_components(s, *_grid("page_link")(s, d)), _CC.format(_sql("page_link", True)))

#: Steps that ``_BFS`` walks; the applications themselves have no such bound.
_STEPS = 8
_BFS = "WITH RECURSIVE {}, r(vid, dist) AS (SELECT 0::BIGINT, 0 UNION SELECT e.dst, r.dist + 1 FROM r JOIN e ON r.vid = e.src WHERE r.dist < 8) SELECT vid, min(dist)::{} AS dist FROM r GROUP BY vid"
for _f in _FORMS:
    register(f"w_bfs_{_f}", lambda s, d, f=_f: _apply(_form(f, "user_next", sym=True)(s, d), "bfs", [0], _STEPS), _BFS.format(_sql("user_next", True), "INT"))
    register(f"w_sssp_{_f}", lambda s, d, f=_f: _apply(_form(f, "page_link", sym=True)(s, d), "sssp", 0, None, _STEPS), _BFS.format(_sql("page_link", True), "DOUBLE"))


def w_sssp_weighted(spark, sf_dir):
    g = _form("compressed", "user_next")(spark, sf_dir)
    return A.sssp(g, 0, g.vertices().select("vid", (1 + F.col("vid") % 7).cast("double").alias("w")))


register(
    "w_sssp_weighted", w_sssp_weighted,
    f"WITH {_sql('user_next')}, d0 AS (SELECT 0::BIGINT AS vid, 0.0::DOUBLE AS dist), "
    + ", ".join(f"d{k} AS MATERIALIZED (SELECT vid, min(dist) AS dist FROM (SELECT * FROM d{k - 1} UNION ALL SELECT dst, dist + 1 + dst % 7 FROM e JOIN d{k - 1} ON vid = src) GROUP BY vid)" for k in range(1, 13))
    + " SELECT vid, dist FROM d12",
)


#: Steps that ``_bc_sql`` walks; ``betweenness`` has a bound of its own, far beyond.
_DEPTH = 4


def _bc_sql(graph: str, depth: int = _DEPTH) -> str:
    out = [_sql(graph), "l0 AS (SELECT vid AS s, vid, 1.0::DOUBLE AS sigma FROM (SELECT src AS vid FROM e UNION SELECT dst FROM e))"]
    for k in range(1, depth + 1):
        seen = " AND ".join(f"NOT EXISTS (SELECT 1 FROM l{j} q WHERE q.s = m.s AND q.vid = m.vid)" for j in range(k))
        out.append(f"l{k} AS MATERIALIZED (SELECT * FROM (SELECT s, dst AS vid, sum(sigma) AS sigma FROM l{k - 1} JOIN e ON src = vid GROUP BY ALL) m WHERE {seen})")
    out.append(f"b{depth} AS (SELECT *, 0.0 AS delta FROM l{depth})")
    for k in range(depth - 1, -1, -1):
        out.append(f"b{k} AS MATERIALIZED (SELECT l.s, l.vid, l.sigma, l.sigma * coalesce(sum((1 + b.delta) / b.sigma), 0) AS delta FROM l{k} l LEFT JOIN e ON e.src = l.vid LEFT JOIN b{k + 1} b ON b.s = l.s AND b.vid = e.dst GROUP BY l.s, l.vid, l.sigma)")
    every = " UNION ALL ".join(f"SELECT * FROM b{k}" for k in range(depth + 1))
    return f"WITH {', '.join(out)} SELECT vid, round(sum(delta), 6) AS bc FROM ({every}) WHERE vid <> s GROUP BY vid"


for _f in _FORMS:
    register(f"w_bc_{_f}", lambda s, d, f=_f: _apply(_form(f, "user_next")(s, d), "bc", None, _DEPTH).select("vid", F.round("bc", 6).alias("bc")), _bc_sql("user_next"))

_TRI = "WITH {}, d AS (SELECT src AS v, count(*) AS k FROM e GROUP BY src), o AS MATERIALIZED (SELECT src, dst FROM e JOIN d a ON a.v = src JOIN d b ON b.v = dst WHERE (a.k, src) < (b.k, dst)) SELECT count(*) AS triangles FROM o x JOIN o y ON x.dst = y.src JOIN o z ON z.src = x.src AND z.dst = y.dst"
for _f in _FORMS:
    register(f"w_tri_{_f}", lambda s, d, f=_f: s.createDataFrame([(_apply(_form(f, "user_next", orient=True)(s, d), "tri"),)], "triangles long"), _TRI.format(_sql("user_next", True)))
register("w_tri_supp_supp", lambda s, d: s.createDataFrame([(A.triangles(_form("compressed", "supp_supp", orient=True)(s, d)),)], "triangles long"), _TRI.format(_sql("supp_supp", True)))

register("w_degrees", lambda s, d: degrees(_form("compressed", "cust_supp")(s, d)), f"WITH {_sql('cust_supp')} SELECT src AS vid, count(*) AS degree FROM e GROUP BY src")


def w_has_edge(spark, sf_dir):
    """Whether each edge also runs the other way."""
    edges, _ = BUILDERS["user_next"](spark, sf_dir)
    return has_edge(_form("compressed", "user_next")(spark, sf_dir), edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


register("w_has_edge", w_has_edge, f"WITH {_sql('user_next')} SELECT a.dst AS src, a.src AS dst, b.src IS NOT NULL AS found FROM e a LEFT JOIN e b ON b.src = a.dst AND b.dst = a.src")

# Baselines ------------------------------------------------------------------------------

register("w_grid_blocks", lambda s, d: engines.grid_blocks(*BUILDERS["part_supp"](s, d)).groupBy("bi", "bj").agg(F.count(F.lit(1)).alias("edges")), f"WITH {_sql('part_supp')} SELECT (src * 8 // n)::INT AS bi, (dst * 8 // n)::INT AS bj, count(*) AS edges FROM e, p GROUP BY ALL")


def _quad(graph: str):
    def run(spark, sf_dir):
        edges, n = BUILDERS[graph](spark, sf_dir)
        return codecs.quadtree_bits(edges, n)

    return run


for _g in ("supp_supp", "page_link"):
    register(f"w_quadtree_{_g}", _quad(_g), f"WITH {_sql(_g)} SELECT 4 * count(*) AS bits FROM (SELECT DISTINCT s, src >> s::INT AS r, dst >> s::INT AS c FROM e, p, range(1, 41) t(s) WHERE s <= length(ltrim(bin(n - 1), '0')))")

register("w_window_overlap", lambda s, d: codecs.window_one_overlap(_adj(s, d, "part_supp")[0]), f"WITH {_sql('part_supp')}, l AS (SELECT src, list(dst) AS x FROM e GROUP BY src) SELECT src AS vid, coalesce(len(list_intersect(x, lag(x) OVER (ORDER BY src))), 0) AS shared FROM l")


def w_bpe_webcodec(spark, sf_dir):
    out = []
    for graph in ("page_link", "part_supp"):
        adj, _ = _adj(spark, sf_dir, graph)
        bits = codecs.reference_coded(adj).agg(F.sum("bits")).first()[0]
        out.append((graph, int(bits), round(bits / adj.agg(F.sum(F.size("nbrs"))).first()[0], 6)))
    return spark.createDataFrame(out, "graph string, bits long, bits_per_edge double")


register("w_bpe_webcodec", w_bpe_webcodec)
register("w_general_gzip", lambda s, d: codecs.general_bytes(_adj(s, d, "page_link")[0], "gzip").agg(F.sum("bytes").alias("bytes")))
register("w_general_lzw", lambda s, d: codecs.general_bytes(_adj(s, d, "page_link")[0], "lzw").agg(F.sum("bytes").alias("bytes")))
register("w_sequence_gain", lambda s, d: engines.longest_gain(_adj(s, d, "page_link")[0], 4, 4).where("gain > 0"))


def w_serial_vs_progressive(spark, sf_dir):
    """Words left and passes taken: one rule for each pass against all frequent pairs in a round."""
    adj, n = _adj(spark, sf_dir, "supp_supp")
    serial = engines.serial_rules(adj, n)
    rounds = rules.compress(adj, n)
    out = []
    for name, g, passes in (("serial", serial, serial.rules.count()), ("progressive", rounds, 3)):
        out.append((name, passes, int(M.csr_words(locality.all_rows(g)).first()[0])))
    return spark.createDataFrame(out, "method string, passes long, words long")


register("w_serial_vs_progressive", w_serial_vs_progressive)


def w_work_units(spark, sf_dir):
    out = []
    for graph in ("user_next", "page_link", "supp_supp"):
        out.append((graph, _form("raw", graph)(spark, sf_dir).size(), _form("compressed", graph, slices=1)(spark, sf_dir).size()))
    return spark.createDataFrame(out, "graph string, raw long, compressed long")


register(
    "w_work_units", w_work_units,
    " UNION ALL ".join(
        f"(WITH {_rounds_sql(g, 3, 4)}, {_filter_sql(3, 4)} SELECT '{g}' AS graph, (SELECT count(*) FROM e) AS raw, (SELECT sum(coalesce(size, 1)) FROM it3 LEFT JOIN len3 ON rid = item)::BIGINT + coalesce((SELECT sum(size) FROM kept), 0)::BIGINT AS compressed)"
        for g in ("user_next", "page_link", "supp_supp")
    ),
)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Compress the part-supplier graph and give back its edges from the rules."""
    return _roundtrip("part_supp", CompressionConfig())(spark, sf_dir)
