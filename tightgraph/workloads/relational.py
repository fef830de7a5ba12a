"""The surrounding operators, each as one query on the tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tightgraph.functions.sqlfns import register_all
from tightgraph.operators.joins import asof_join, common_keys, interval_join
from tightgraph.session import shared_folder
from tightgraph.sources.formats import register_sources, write_adjacency_text
from tightgraph.sources.graphs import BUILDERS
from tightgraph.sources.graphs import SQL as GRAPH_SQL
from tightgraph.sources.graphs import table as T

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def op(sql: str | None = None):
    def keep(run):
        QUERIES[run.__name__] = run
        if sql is not None:
            ORACLE_SQL[run.__name__] = " ".join(sql.split())
        return run

    return keep


# Scans, projection, filter --------------------------------------------------------------


@op(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def op_scan_all(s, d):
    out = None
    for t in TABLES:
        one = T(s, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@op("SELECT l_partkey AS src, 1000000 + l_suppkey AS dst, l_linenumber AS line FROM lineitem")
def op_project_offset(s, d):
    return T(s, d, "lineitem").select(F.col("l_partkey").alias("src"), (F.lit(1_000_000).cast("long") + F.col("l_suppkey")).alias("dst"), F.col("l_linenumber").alias("line"))


@op("SELECT p_partkey, p_size FROM part WHERE p_partkey BETWEEN 100 AND 299 AND p_size IN (1, 5, 10, 20, 40)")
def op_filter_range(s, d):
    return T(s, d, "part").where(F.col("p_partkey").between(100, 299) & F.col("p_size").isin(1, 5, 10, 20, 40)).select("p_partkey", "p_size")


@op("SELECT page_id, url FROM pages WHERE url LIKE '%/en/%' AND url NOT LIKE '%#%'")
def op_filter_like(s, d):
    return T(s, d, "pages").where("url LIKE '%/en/%' AND url NOT LIKE '%#%'").select("page_id", "url")


# Joins ----------------------------------------------------------------------------------
_OL = "FROM orders JOIN lineitem ON o_orderkey = l_orderkey"


def _orders_lines(s, d, hint: str, how: str = "inner"):
    lines = T(s, d, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    return T(s, d, "orders").select("o_orderkey", "o_custkey").join(lines.hint(hint), F.col("o_orderkey") == F.col("l_orderkey"), how)


@op(f"SELECT o_custkey, count(*) AS n, sum(l_quantity) AS qty {_OL} GROUP BY o_custkey")
def op_join_inner_hash(s, d):
    return _orders_lines(s, d, "shuffle_hash").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))


@op(f"SELECT l_suppkey, count(DISTINCT o_custkey) AS customers {_OL} GROUP BY l_suppkey")
def op_join_smj(s, d):
    return _orders_lines(s, d, "merge").groupBy("l_suppkey").agg(F.countDistinct("o_custkey").alias("customers"))


@op("SELECT n_name, count(*) AS customers FROM nation JOIN customer ON n_nationkey = c_nationkey GROUP BY n_name")
def op_join_broadcast(s, d):
    nation = F.broadcast(T(s, d, "nation"))
    return T(s, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("customers"))


@op("SELECT o_orderkey, count(l_orderkey) AS lines FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def op_join_left(s, d):
    return _orders_lines(s, d, "merge", "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("lines"))


@op("SELECT d.doc_id, d.source, l.quality FROM labels l RIGHT JOIN documents d ON l.doc_id = d.doc_id")
def op_join_right(s, d):
    labels = T(s, d, "labels").select(F.col("doc_id").alias("k"), "quality")
    return labels.join(T(s, d, "documents").select("doc_id", "source"), F.col("k") == F.col("doc_id"), "right").select("doc_id", "source", "quality")


@op("SELECT coalesce(l.doc_id, d.doc_id) AS doc_id, source, quality FROM labels l FULL JOIN documents d ON l.doc_id = d.doc_id")
def op_join_full(s, d):
    labels = T(s, d, "labels").select(F.col("doc_id").alias("k"), "quality")
    return labels.join(T(s, d, "documents").select("doc_id", "source"), F.col("k") == F.col("doc_id"), "full").select(F.coalesce("k", "doc_id").alias("doc_id"), "source", "quality")


@op("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity >= 45)")
def op_join_semi(s, d):
    big = T(s, d, "lineitem").where("l_quantity >= 45").select("l_orderkey")
    return T(s, d, "orders").join(big, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@op("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def op_join_anti(s, d):
    return T(s, d, "documents").join(T(s, d, "labels").select("doc_id"), "doc_id", "left_anti").select("doc_id")


@op("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def op_join_theta(s, d):
    x = T(s, d, "supplier").select(F.col("s_suppkey").alias("a"), F.col("s_nationkey").alias("k"), F.col("s_acctbal").alias("x"))
    y = T(s, d, "supplier").select(F.col("s_suppkey").alias("b"), F.col("s_nationkey").alias("k"), F.col("s_acctbal").alias("y"))
    return x.join(y, "k").where("x < y").select("a", "b")


@op("SELECT r_name, c_mktsegment FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment FROM customer)")
def op_join_cross(s, d):
    return T(s, d, "region").select("r_name").crossJoin(F.broadcast(T(s, d, "customer").select("c_mktsegment").distinct()))


@op("SELECT s_suppkey, band FROM supplier JOIN (VALUES (0, -1000.0, 0.0), (1, 0.0, 4000.0), (2, 4000.0, 10000.0)) t(band, lo, hi) ON s_acctbal >= lo AND s_acctbal < hi")
def op_join_range(s, d):
    bands = s.createDataFrame([(0, -1000.0, 0.0), (1, 0.0, 4000.0), (2, 4000.0, 10000.0)], "band int, lo double, hi double")
    return T(s, d, "supplier").join(F.broadcast(bands), (F.col("s_acctbal") >= F.col("lo")) & (F.col("s_acctbal") < F.col("hi"))).select("s_suppkey", "band")


@op("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def op_join_interval(s, d):
    e = T(s, d, "events").select("event_id", "user_id", "ts")
    return interval_join(e, e, "user_id", "ts", 3600).select(F.col("left_event_id").alias("a"), F.col("right_event_id").alias("b"))


@op("SELECT p.event_id AS purchase, e.event_id AS error FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') e ON p.user_id = e.user_id AND p.ts >= e.ts")
def op_join_asof(s, d):
    e = T(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    return asof_join(e.where("event_type = 'purchase'"), e.where("event_type = 'error'"), "user_id", "ts", "event_id").select(F.col("event_id").alias("purchase"), F.col("match_event_id").alias("error"))


@op("SELECT s_suppkey, l_partkey, n FROM supplier, LATERAL (SELECT l_partkey, count(*) AS n FROM lineitem WHERE l_suppkey = s_suppkey GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 3)")
def op_join_lateral(s, d):
    counts = T(s, d, "lineitem").groupBy("l_suppkey", "l_partkey").agg(F.count(F.lit(1)).alias("n"))
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("n")).alias("m"), "l_partkey", "n"))), 1, 3)
    top = counts.groupBy("l_suppkey").agg(best.alias("best"))
    return T(s, d, "supplier").join(top, F.col("s_suppkey") == F.col("l_suppkey")).select("s_suppkey", F.inline("best")).select("s_suppkey", "l_partkey", "n")


@op("WITH e AS (SELECT DISTINCT l_partkey AS p, l_suppkey AS s FROM lineitem) SELECT a.p AS a, b.p AS b, count(*) AS common FROM e a JOIN e b ON a.s = b.s AND a.p < b.p GROUP BY ALL")
def op_join_self_triangle(s, d):
    lines = T(s, d, "lineitem")
    return common_keys(lines, "l_partkey", "l_suppkey", lines.count())


# Aggregation ----------------------------------------------------------------------------


@op("SELECT l_suppkey, count(*) AS n, sum(l_quantity) AS qty, min(l_extendedprice) AS low, max(l_extendedprice) AS high, round(avg(l_extendedprice), 4) AS mean FROM lineitem GROUP BY l_suppkey")
def op_agg_basic(s, d):
    x = F.col("l_extendedprice")
    return T(s, d, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"), F.min(x).alias("low"), F.max(x).alias("high"), F.round(F.avg(x), 4).alias("mean"))


@op("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT (l_partkey, l_suppkey)) AS pairs FROM lineitem")
def op_agg_distinct(s, d):
    return T(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey", "l_suppkey").alias("pairs"))


@op("SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM events GROUP BY user_id")
def op_agg_filter(s, d):
    return T(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "view").alias("views"), F.count_if(F.col("event_type") == "purchase").alias("purchases"))


@op("SELECT l_partkey, l_suppkey, count(*) AS n FROM lineitem GROUP BY ALL HAVING count(*) >= 3")
def op_agg_having(s, d):
    return T(s, d, "lineitem").groupBy("l_partkey", "l_suppkey").agg(F.count(F.lit(1)).alias("n")).where("n >= 3")


@op()
def op_agg_approx(s, d):
    return T(s, d, "events").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("hll"))


_CUBE = "FROM customer JOIN orders ON c_custkey = o_custkey"


def _customers_orders(s, d):
    return T(s, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment").join(T(s, d, "orders").select("o_custkey", "o_orderstatus"), F.col("c_custkey") == F.col("o_custkey"))


@op(f"SELECT c_nationkey, c_mktsegment, count(*) AS n {_CUBE} GROUP BY ROLLUP (c_nationkey, c_mktsegment)")
def op_agg_rollup(s, d):
    return _customers_orders(s, d).rollup("c_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@op(f"SELECT c_mktsegment, o_orderstatus, count(*) AS n {_CUBE} GROUP BY CUBE (c_mktsegment, o_orderstatus)")
def op_agg_cube(s, d):
    return _customers_orders(s, d).cube("c_mktsegment", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


@op(f"SELECT c_nationkey, o_orderstatus, count(*) AS n {_CUBE} GROUP BY GROUPING SETS ((c_nationkey), (o_orderstatus), ())")
def op_agg_gsets(s, d):
    df = _customers_orders(s, d)
    return df.groupingSets([[F.col("c_nationkey")], [F.col("o_orderstatus")], []], "c_nationkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{x}') AS {x}" for x in ("click", "error", "view")) + " FROM events GROUP BY user_id")
def op_agg_pivot(s, d):
    return T(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "error", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@op("SELECT l_partkey AS vid, array_to_string(list_sort(list(DISTINCT l_suppkey)), ',') AS nbrs FROM lineitem GROUP BY l_partkey")
def op_agg_collect(s, d):
    return T(s, d, "lineitem").groupBy(F.col("l_partkey").alias("vid")).agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_set("l_suppkey")), lambda x: x.cast("string"))).alias("nbrs"))


@op("SELECT l_suppkey, arg_max(l_orderkey, (l_extendedprice, l_orderkey, l_linenumber)) AS heaviest FROM lineitem GROUP BY l_suppkey")
def op_agg_maxby(s, d):
    return T(s, d, "lineitem").groupBy("l_suppkey").agg(F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey", "l_linenumber")).alias("heaviest"))


@op("SELECT degree, count(*) AS vertices FROM (SELECT count(DISTINCT l_suppkey) AS degree FROM lineitem GROUP BY l_partkey) GROUP BY degree")
def op_agg_hist(s, d):
    per = T(s, d, "lineitem").select("l_partkey", "l_suppkey").distinct().groupBy("l_partkey").agg(F.count(F.lit(1)).alias("degree"))
    return per.groupBy("degree").agg(F.count(F.lit(1)).alias("vertices"))


# Windows --------------------------------------------------------------------------------


def _events(s, d):
    return T(s, d, "events").select("event_id", "user_id", "ts", "value")


def _user_order():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@op("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_win_lag(s, d):
    w = _user_order()
    return _events(s, d).select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@op("SELECT s_suppkey, (rank() OVER w)::INT AS r, (dense_rank() OVER w)::INT AS dr, (row_number() OVER (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000), s_suppkey))::INT AS rn, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000))")
def op_win_rank(s, d):
    k = F.floor(F.col("s_acctbal") / 1000)
    w = Window.partitionBy("s_nationkey").orderBy(k)
    rn = Window.partitionBy("s_nationkey").orderBy(k, "s_suppkey")
    return T(s, d, "supplier").select("s_suppkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(rn).alias("rn"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@op("SELECT c_custkey, (ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey))::INT AS quarter FROM customer")
def op_win_ntile(s, d):
    return T(s, d, "customer").select("c_custkey", F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_custkey")).alias("quarter"))


@op("SELECT event_id, count(*) OVER w AS so_far, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS last3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def op_win_rows(s, d):
    w = _user_order()
    return _events(s, d).select("event_id", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.sum("event_id").over(w.rowsBetween(-2, 0)).alias("last3"))


@op("SELECT l_orderkey, l_linenumber, count(*) OVER (PARTITION BY l_suppkey ORDER BY epoch(l_shipdate)::BIGINT RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS week FROM lineitem")
def op_win_range(s, d):
    w = Window.partitionBy("l_suppkey").orderBy(F.unix_timestamp("l_shipdate")).rangeBetween(-604800, 0)
    return T(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.count(F.lit(1)).over(w).alias("week"))


@op("SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def op_win_first_last(s, d):
    w = _user_order().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _events(s, d).select("event_id", F.first("event_id").over(w).alias("first"), F.last("event_id").over(w).alias("last"), F.nth_value("event_id", 2).over(w).alias("second"))


# Sorting and limits ---------------------------------------------------------------------
_DEG = "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey"


def _degree(s, d):
    return T(s, d, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"))


@op(f"{_DEG} ORDER BY n DESC, l_suppkey LIMIT 10")
def op_sort_limit(s, d):
    return _degree(s, d).orderBy(F.desc("n"), "l_suppkey").limit(10)


@op("SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def op_topk_group(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return T(s, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey")


@op(f"{_DEG} ORDER BY n DESC, l_suppkey LIMIT 5 OFFSET 5")
def op_offset(s, d):
    return _degree(s, d).orderBy(F.desc("n"), "l_suppkey").offset(5).limit(5)


# Set operations -------------------------------------------------------------------------


def _suppliers_of(s, d, part: int):
    return T(s, d, "lineitem").where(F.col("l_partkey") == part).select("l_suppkey")


_P = "SELECT l_suppkey FROM lineitem WHERE l_partkey = "


@op(f"{_P}1 UNION {_P}2")
def op_set_union(s, d):
    return _suppliers_of(s, d, 1).union(_suppliers_of(s, d, 2)).distinct()


@op(f"{_P}1 INTERSECT {_P}2")
def op_set_intersect(s, d):
    return _suppliers_of(s, d, 1).intersect(_suppliers_of(s, d, 2))


@op(f"{_P}1 EXCEPT {_P}2")
def op_set_except(s, d):
    return _suppliers_of(s, d, 1).subtract(_suppliers_of(s, d, 2))


@op(f"{_P}1 EXCEPT ALL {_P}2")
def op_set_except_all(s, d):
    return _suppliers_of(s, d, 1).exceptAll(_suppliers_of(s, d, 2))


# Scalar families ------------------------------------------------------------------------


@op("SELECT page_id, lower(substr(url, 1, 12)) AS head, length(url)::INT AS n, replace(url, 'example', 'host') AS swapped, levenshtein(substr(url, 1, 20), 'https://example.com/')::INT AS distance FROM pages")
def op_str(s, d):
    return T(s, d, "pages").select("page_id", F.lower(F.substring("url", 1, 12)).alias("head"), F.length("url").alias("n"), F.replace("url", F.lit("example"), F.lit("host")).alias("swapped"), F.levenshtein(F.substring("url", 1, 20), F.lit("https://example.com/")).alias("distance"))


@op("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first FROM orders")
def op_date(s, d):
    o = F.col("o_orderdate")
    return T(s, d, "orders").select("o_orderkey", F.year(o).cast("long").alias("y"), F.month(o).cast("long").alias("m"), F.datediff(o, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("first"))


@op("SELECT p_partkey, round(sqrt(p_retailprice), 6) AS root, floor(log2(p_size))::BIGINT AS bits, pow(p_size, 2) AS square, greatest(p_size, 25) AS big, least(p_size, 25) AS small FROM part")
def op_math(s, d):
    return T(s, d, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 6).alias("root"), F.floor(F.log2("p_size")).alias("bits"), F.pow("p_size", F.lit(2)).alias("square"), F.greatest("p_size", F.lit(25)).alias("big"), F.least("p_size", F.lit(25)).alias("small"))


@op("SELECT l_orderkey, l_linenumber, l_partkey >> 3 AS r, (l_partkey & 7) << 2 AS l, bit_count(l_partkey)::INT AS ones, xor(l_partkey, l_suppkey) AS x FROM lineitem")
def op_bits(s, d):
    p = F.col("l_partkey")
    return T(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.shiftright(p, 3).alias("r"), F.shiftleft(p.bitwiseAND(F.lit(7).cast("long")), 2).alias("l"), F.bit_count(p).alias("ones"), p.bitwiseXOR(F.col("l_suppkey")).alias("x"))


_ADJ = "(SELECT l_partkey AS vid, list_sort(list(DISTINCT l_suppkey)) AS nbrs FROM lineitem GROUP BY l_partkey)"


def _adjacency(s, d):
    return T(s, d, "lineitem").groupBy(F.col("l_partkey").alias("vid")).agg(F.array_sort(F.collect_set("l_suppkey")).alias("nbrs"))


@op(f"SELECT vid, len(list_filter(nbrs, lambda x: x % 2 = 0)) AS even, list_sum(list_transform(nbrs, lambda x: x * x))::BIGINT AS squares, len(list_filter(nbrs, lambda x: x > 90)) > 0 AS high FROM {_ADJ}")
def op_array_hof(s, d):
    return _adjacency(s, d).select("vid", F.size(F.filter("nbrs", lambda x: x % 2 == 0)).cast("long").alias("even"), F.aggregate(F.transform("nbrs", lambda x: x * x), F.lit(0).cast("long"), lambda a, x: a + x).alias("squares"), F.exists("nbrs", lambda x: x > 90).alias("high"))


@op(f"SELECT a.vid, len(list_intersect(a.nbrs, b.nbrs)) AS common, len(list_distinct(list_concat(a.nbrs, b.nbrs))) AS either, list_has_any(a.nbrs, [1, 2, 3]) AS few FROM {_ADJ} a JOIN {_ADJ} b ON b.vid = a.vid + 1")
def op_array_set(s, d):
    a = _adjacency(s, d)
    b = a.select((F.col("vid") - 1).alias("vid"), F.col("nbrs").alias("more"))
    few = F.array(*[F.lit(k).cast("long") for k in (1, 2, 3)])
    return a.join(b, "vid").select("vid", F.size(F.array_intersect("nbrs", "more")).cast("long").alias("common"), F.size(F.array_union("nbrs", "more")).cast("long").alias("either"), F.arrays_overlap("nbrs", few).alias("few"))


@op("SELECT user_id, map_extract_value(m, 'view') AS views, cardinality(m)::INT AS kinds FROM (SELECT user_id, map_from_entries(list((event_type, n))) AS m FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id)")
def op_map(s, d):
    counts = T(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.element_at("m", "view").alias("views"), F.size("m").alias("kinds"))


@op("SELECT n_nationkey AS k, n_name AS name, r_name AS region FROM nation JOIN region ON n_regionkey = r_regionkey")
def op_struct(s, d):
    n = T(s, d, "nation").join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return n.select(F.struct(F.col("n_nationkey").alias("k"), F.struct(F.col("n_name").alias("name"), F.col("r_name").alias("region")).alias("at")).alias("o")).select("o.k", "o.at.name", "o.at.region")


@op("SELECT event_id, (props::JSON ->> '$.k')::INT AS k FROM events")
def op_json(s, d):
    return T(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@op(f"WITH e AS ({GRAPH_SQL['page_link'][0]}) SELECT src AS page_id, count(*) AS links FROM e GROUP BY src")
def op_html_links(s, d):
    links = T(s, d, "pages").select("page_id", F.explode(F.array_distinct(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)"))))
    return links.groupBy("page_id").agg(F.count(F.lit(1)).alias("links"))


@op("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^([a-z]+):', 1) AS scheme FROM pages")
def op_url(s, d):
    return T(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"))


@op(f"SELECT vid, unnest(nbrs) AS nbr FROM {_ADJ}")
def op_explode(s, d):
    return _adjacency(s, d).select("vid", F.explode("nbrs").alias("nbr"))


@op("SELECT l_partkey AS vid, (row_number() OVER (PARTITION BY l_partkey ORDER BY l_suppkey) - 1)::INT AS pos, l_suppkey AS nbr FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)")
def op_posexplode(s, d):
    return _adjacency(s, d).select("vid", F.posexplode("nbrs").alias("pos", "nbr"))


@op("SELECT doc_id, name, v::BIGINT AS v FROM (UNPIVOT labels ON quality, toxic INTO NAME name VALUE v)")
def op_unpivot(s, d):
    labels = T(s, d, "labels").select("doc_id", F.col("quality").cast("long").alias("quality"), F.col("toxic").cast("long").alias("toxic"))
    return labels.unpivot("doc_id", ["quality", "toxic"], "name", "v").where("v IS NOT NULL")


_HIER = GRAPH_SQL["hierarchy"][0]


@op(f"WITH RECURSIVE e AS MATERIALIZED ({_HIER}), r(vid, depth) AS (SELECT 0::BIGINT, 0 UNION ALL SELECT e.dst, r.depth + 1 FROM r JOIN e ON e.src = r.vid WHERE r.depth < 2) SELECT vid, depth FROM r")
def op_recursive(s, d):
    BUILDERS["hierarchy"](s, d)[0].createOrReplaceTempView("tg_hierarchy")
    return s.sql("WITH RECURSIVE r(vid, depth) AS (SELECT 0L, 0 UNION ALL SELECT e.dst, r.depth + 1 FROM r JOIN tg_hierarchy e ON e.src = r.vid WHERE r.depth < 2) SELECT vid, depth FROM r")


@op("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def op_subquery(s, d):
    for t in ("orders", "customer", "lineitem"):
        T(s, d, t).createOrReplaceTempView(f"tg_{t}")
    return s.sql(
        "SELECT o_orderkey FROM tg_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM tg_orders i WHERE i.o_custkey = o.o_custkey) "
        "AND o_custkey IN (SELECT c_custkey FROM tg_customer WHERE c_acctbal > 0) AND EXISTS (SELECT 1 FROM tg_lineitem WHERE l_orderkey = o_orderkey)"
    )


@op()
def op_sample(s, d):
    return T(s, d, "documents").select("doc_id", "source").sample(0.2, seed=3)


@op("SELECT lang, source, count(DISTINCT text) AS texts FROM documents GROUP BY ALL")
def op_dedup(s, d):
    return T(s, d, "documents").select("lang", "source", "text").dropDuplicates().groupBy("lang", "source").agg(F.count(F.lit(1)).alias("texts"))


@op("SELECT doc_id, coalesce(quality, -1)::INT AS quality, nullif(source, 'src0') AS source, source IS NOT DISTINCT FROM 'src0' AS hot FROM documents LEFT JOIN labels USING (doc_id)")
def op_null(s, d):
    docs = T(s, d, "documents").select("doc_id", "source").join(T(s, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return docs.select("doc_id", F.coalesce("quality", F.lit(-1)).cast("int").alias("quality"), F.nullif("source", F.lit("src0")).alias("source"), F.col("source").eqNullSafe("src0").alias("hot"))


# User-defined functions and the SQL surface ---------------------------------------------


@op(f"SELECT vid, len(nbrs) AS n FROM {_ADJ}")
def op_udf_arrow(s, d):
    """Encode and decode each list by Arrow functions called from SQL; the decoded length must be the list's."""
    register_all(s)
    _adjacency(s, d).createOrReplaceTempView("tg_adj")
    return s.sql("SELECT vid, size(tg_varint_decode(vid, tg_varint_encode(vid, nbrs))) AS n FROM tg_adj").withColumn("n", F.col("n").cast("long"))


@op("SELECT l_suppkey, bit_or(1::BIGINT << (l_partkey % 60)::INT) AS bits FROM lineitem GROUP BY l_suppkey")
def op_udaf(s, d):
    register_all(s)
    T(s, d, "lineitem").createOrReplaceTempView("tg_lines")
    return s.sql("SELECT l_suppkey, tg_bitmap_or(l_partkey % 60) AS bits FROM tg_lines GROUP BY l_suppkey")


@op(f"SELECT vid, nbrs[k] AS a, nbrs[k + 1] AS b FROM (SELECT vid, nbrs, unnest(range(1, len(nbrs))) AS k FROM {_ADJ})")
def op_udtf(s, d):
    register_all(s)
    _adjacency(s, d).createOrReplaceTempView("tg_adj_lists")
    return s.sql("SELECT vid, a, b FROM tg_adj_lists, LATERAL tg_adjacent_pairs(nbrs)")


@op("SELECT 'part_supp' AS graph, round(sum(log2(d)), 4) AS bits FROM (SELECT l_suppkey - lag(l_suppkey) OVER (PARTITION BY l_partkey ORDER BY l_suppkey) AS d FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)) WHERE d IS NOT NULL")
def op_sql_surface(s, d):
    register_all(s)
    _adjacency(s, d).createOrReplaceTempView("tg_adj")
    return s.sql("SELECT 'part_supp' AS graph, round(sum(tg_log_gap(nbrs)), 4) AS bits FROM tg_adj")


# Formats --------------------------------------------------------------------------------
_LINKS = GRAPH_SQL["page_link"][0]


def _written(s, d, kind: str, write):
    path = f"{shared_folder(s)}/format-{kind}-{s.sparkContext.applicationId}"
    write(BUILDERS["page_link"](s, d)[0], path)
    return path


_EDGE = "src long, dst long"


@op(_LINKS)
def op_csv_rt(s, d):
    return s.read.schema(_EDGE).csv(_written(s, d, "csv", lambda e, p: e.write.mode("overwrite").option("header", True).csv(p)), header=True)


@op(_LINKS)
def op_json_rt(s, d):
    return s.read.schema(_EDGE).json(_written(s, d, "json", lambda e, p: e.write.mode("overwrite").json(p)))


@op(_LINKS)
def op_orc_rt(s, d):
    return s.read.orc(_written(s, d, "orc", lambda e, p: e.write.mode("overwrite").orc(p)))


@op(f"SELECT src, dst FROM ({_LINKS}) WHERE src // 50 = 2")
def op_partitioned_rt(s, d):
    path = _written(s, d, "parts", lambda e, p: e.withColumn("part", F.floor(F.col("src") / 50)).write.mode("overwrite").partitionBy("part").parquet(p))
    return s.read.parquet(path).where("part = 2").select("src", "dst")


@op(_LINKS)
def op_text_adj_rt(s, d):
    """Adjacency lines ``vid n1 n2 ...`` written and parsed with built-in functions."""
    path = _written(s, d, "text", write_adjacency_text)
    parts = F.split("value", " ")
    return s.read.text(path).select(F.get(parts, 0).cast("long").alias("src"), F.explode(F.transform(F.slice(parts, 2, F.size(parts)), lambda x: x.cast("long"))).alias("dst"))


@op(_LINKS)
def op_datasource(s, d):
    """The same lines through the registered Python data source."""
    path = _written(s, d, "source", write_adjacency_text)
    register_sources(s)
    return s.read.format("adjlist").load(path).select("vid", F.explode("nbrs").alias("dst")).select(F.col("vid").alias("src"), "dst")
