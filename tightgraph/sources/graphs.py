"""Graphs built from the given tables. Ids are dense; the second side starts at the row count of the first side's key table."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tightgraph.model import ADJ
from tightgraph.operators.blocks import distinct, list_batch
from tightgraph.operators.ids import dense_ids
from tightgraph.session import cut_lineage

Graph = tuple[DataFrame, int]

#: Bytes of text that a task splits at once; distinct words, and letters in them, that every task may hold.
TEXT_BYTES = 1 << 25
WORDS = 8_000_000
WORD_LETTERS = 128_000_000
_BLANKED = np.where((np.arange(256) >= 97) & (np.arange(256) <= 122), np.arange(256), 32).astype(np.uint8)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _rows(spark: SparkSession, sf_dir: str, *names: str) -> list[int]:
    return [table(spark, sf_dir, n).count() for n in names]


def _edges(df: DataFrame, src, dst) -> DataFrame:
    return df.select(F.expr(src).cast("long").alias("src") if isinstance(src, str) else src.cast("long").alias("src"), F.expr(dst).cast("long").alias("dst") if isinstance(dst, str) else dst.cast("long").alias("dst")).where("src IS NOT NULL AND dst IS NOT NULL").distinct()


def part_supp(spark: SparkSession, sf_dir: str) -> Graph:
    p, s = _rows(spark, sf_dir, "part", "supplier")
    return _edges(table(spark, sf_dir, "lineitem"), "l_partkey", f"{p} + l_suppkey"), p + s


def _customer_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return orders.join(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))


def cust_supp(spark: SparkSession, sf_dir: str) -> Graph:
    c, s = _rows(spark, sf_dir, "customer", "supplier")
    return _edges(_customer_lines(spark, sf_dir), "o_custkey", f"{c} + l_suppkey"), c + s


def cust_part(spark: SparkSession, sf_dir: str) -> Graph:
    c, p = _rows(spark, sf_dir, "customer", "part")
    return _edges(_customer_lines(spark, sf_dir), "o_custkey", f"{c} + l_partkey"), c + p


def order_supp(spark: SparkSession, sf_dir: str) -> Graph:
    o, s = _rows(spark, sf_dir, "orders", "supplier")
    return _edges(table(spark, sf_dir, "lineitem"), "l_orderkey", f"{o} + l_suppkey"), o + s


def order_part(spark: SparkSession, sf_dir: str) -> Graph:
    o, p = _rows(spark, sf_dir, "orders", "part")
    return _edges(table(spark, sf_dir, "lineitem"), "l_orderkey", f"{o} + l_partkey"), o + p


def _sharing(lines: DataFrame, key: str, item: str) -> DataFrame:
    """Pairs of different items under one key, both directions, from distinct (key, item) rows."""
    one = lines.select(F.col(key).alias("k"), F.col(item).alias("i")).distinct()
    return one.alias("x").join(one.alias("y"), F.col("x.k") == F.col("y.k")).where("x.i <> y.i").select(F.col("x.i").alias("src"), F.col("y.i").alias("dst")).distinct()


def supp_supp(spark: SparkSession, sf_dir: str) -> Graph:
    return _sharing(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_suppkey"), _rows(spark, sf_dir, "supplier")[0]


def copurchase(spark: SparkSession, sf_dir: str) -> Graph:
    return _sharing(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey"), _rows(spark, sf_dir, "part")[0]


def user_next(spark: SparkSession, sf_dir: str) -> Graph:
    """Each user points to the user of the next event. Days are windows of their own; the first event of a day closes the one before."""
    events = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    order = Window.partitionBy("day").orderBy("ts", "event_id")
    inside = events.select("user_id", "day", "ts", "event_id", F.lead("user_id").over(order).alias("next"))
    days = events.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    across = days.select(F.col("last").alias("src"), F.lead("first").over(Window.orderBy("day")).alias("dst"))
    edges = inside.where("next IS NOT NULL").select(F.col("user_id").alias("src"), F.col("next").alias("dst")).unionByName(across.where("dst IS NOT NULL"))
    top = events.agg(F.max("user_id")).first()[0]
    return _edges(edges.where("src <> dst"), "src", "dst"), int(top or -1) + 1


def user_hour(spark: SparkSession, sf_dir: str) -> Graph:
    events = table(spark, sf_dir, "events").select("user_id", F.floor(F.unix_timestamp("ts") / 3600).alias("hour"))
    low, high, users = events.agg(F.min("hour"), F.max("hour"), F.max("user_id")).first()
    return _edges(events, "user_id", f"{users + 1} + hour - {low}"), int(users + 1 + high - low + 1)


def _word_ids(words: DataFrame, order: list[str], base: int) -> tuple[DataFrame, int]:
    first = words.groupBy("word").agg(F.min(F.struct(*order)).alias("at")) if order != ["word"] else words.select("word").distinct().withColumn("at", F.col("word"))
    named = dense_ids(first.select("word", "at"), ["at"], "wid", base)
    return named.select("word", "wid"), base + named.count()


def _tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split(F.lower("text"), "[^a-z]+")).alias("at", "word"))
    return docs.where("word <> ''")


def doc_word(spark: SparkSession, sf_dir: str, order: tuple[str, ...] = ("doc_id", "at")) -> Graph:
    base = _rows(spark, sf_dir, "documents")[0]
    words = _tokens(spark, sf_dir)
    ids, n = _word_ids(words, list(order), base)
    return _edges(words.select("doc_id", "word").distinct().join(ids, "word"), "doc_id", "wid"), n


def _letters(texts: pa.Array) -> pa.Array:
    """``texts`` with a blank for every byte that is no letter; bytes of longer characters are none."""
    valid, ends, data = texts.buffers()
    if data is None:
        return texts
    return pa.Array.from_buffers(texts.type, len(texts), [valid, ends, pa.py_buffer(_BLANKED[np.frombuffer(data, np.uint8)])], offset=texts.offset)


def _spelled(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array]]:
    """Ids and token counts of texts, and their tokens as codes into distinct spellings; '' may be one of them."""
    for batch in batches:
        at, most = 0, max(1, batch.num_rows * TEXT_BYTES // max(batch.nbytes, 1))
        while at < batch.num_rows:
            some = batch.slice(at, most)
            at += most
            tokens = pc.ascii_split_whitespace(_letters(some.column("text")))
            coded = tokens.flatten().dictionary_encode()
            counts = tokens.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            yield some.column("doc_id").to_numpy(), counts, coded.indices.to_numpy(), coded.dictionary


def _first_places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``word, doc_id, at``: the least place of each word in some texts."""
    for docs, counts, codes, spelled in _spelled(batches):
        doc = np.repeat(docs, counts)
        at = np.arange(len(codes)) - np.repeat(np.cumsum(counts) - counts, counts)
        order = np.repeat(np.argsort(np.argsort(docs)), counts) << 32 | at
        least = np.full(len(spelled), np.iinfo(np.int64).max)
        np.minimum.at(least, codes, order)
        by = np.sort(docs)
        yield pa.RecordBatch.from_arrays([spelled, pa.array(by[least >> 32]), pa.array(least & 0xFFFFFFFF)], ["word", "doc_id", "at"])


def doc_word_lists(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int] | None:
    """The lists of ``doc_word`` with no row for each word of each text; None where ids are null or repeat, or where the words are too many for a task."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), F.lower("text").alias("text"))
    base, ids = docs.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    if base != ids:
        return None
    seen = docs.mapInArrow(_first_places, "word string, doc_id long, at long").where("word <> ''")
    first = cut_lineage(seen.groupBy("word").agg(F.min(F.struct("doc_id", "at")).alias("at")).select("word", "at.doc_id", "at.at"))
    words, letters = first.agg(F.count(F.lit(1)), F.sum(F.length("word"))).first()
    if words > WORDS or (letters or 0) > WORD_LETTERS:
        return None
    held = spark.sparkContext.broadcast(first.orderBy("doc_id", "at").select("word").toArrow().column("word").combine_chunks())
    pa.default_memory_pool().release_unused()

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for docs, counts, codes, spelled in _spelled(batches):
            known = pc.index_in(spelled, value_set=held.value).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
            wid = known[codes]
            key = distinct((np.repeat(np.arange(len(docs)), counts) << 32 | wid)[wid >= 0])[0]
            sizes = np.bincount(key >> 32, minlength=len(docs))
            yield list_batch(docs[sizes > 0], sizes[sizes > 0], base + (key & 0xFFFFFFFF))

    return docs.mapInArrow(lists, ADJ), base + words


def doc_word_abc(spark: SparkSession, sf_dir: str) -> Graph:
    return doc_word(spark, sf_dir, ("word",))


def doc_line(spark: SparkSession, sf_dir: str) -> Graph:
    base = _rows(spark, sf_dir, "documents")[0]
    lines = table(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("at", "word")).where("word <> ''")
    ids, n = _word_ids(lines, ["doc_id", "at"], base)
    return _edges(lines.select("doc_id", "word").distinct().join(ids, "word"), "doc_id", "wid"), n


def page_link(spark: SparkSession, sf_dir: str) -> Graph:
    base = _rows(spark, sf_dir, "pages")[0]
    links = table(spark, sf_dir, "pages").select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("word"))
    ids, n = _word_ids(links, ["word"], base)
    return _edges(links.distinct().join(ids, "word"), "page_id", "wid"), n


def page_host(spark: SparkSession, sf_dir: str) -> Graph:
    base = _rows(spark, sf_dir, "pages")[0]
    hosts = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("word"))
    ids, n = _word_ids(hosts, ["word"], base)
    return _edges(hosts.join(ids, "word"), "page_id", "wid"), n


def hierarchy(spark: SparkSession, sf_dir: str) -> Graph:
    """Regions, nations, suppliers, customers and orders in one id range, parents pointing to children."""
    r, na, s, c, o = _rows(spark, sf_dir, "region", "nation", "supplier", "customer", "orders")
    nation, supp = r, r + na
    cust, order = supp + s, supp + s + c
    parts = [
        table(spark, sf_dir, "nation").select(F.col("n_regionkey").alias("src"), (F.col("n_nationkey") + nation).alias("dst")),
        table(spark, sf_dir, "supplier").select((F.col("s_nationkey") + nation).alias("src"), (F.col("s_suppkey") + supp).alias("dst")),
        table(spark, sf_dir, "customer").select((F.col("c_nationkey") + nation).alias("src"), (F.col("c_custkey") + cust).alias("dst")),
        table(spark, sf_dir, "orders").select((F.col("o_custkey") + cust).alias("src"), (F.col("o_orderkey") + order).alias("dst")),
    ]
    edges = parts[0]
    for more in parts[1:]:
        edges = edges.unionByName(more)
    return _edges(edges, "src", "dst"), order + o


def conv(spark: SparkSession, sf_dir: str) -> Graph:
    turns = table(spark, sf_dir, "conversations").select("conv_id", F.explode(F.split("text", " ")).alias("word")).where("word <> ''")
    base = int(turns.agg(F.max("conv_id")).first()[0] or -1) + 1
    ids, n = _word_ids(turns, ["word"], base)
    return _edges(turns.distinct().join(ids, "word"), "conv_id", "wid"), n


def label(spark: SparkSession, sf_dir: str) -> Graph:
    docs = _rows(spark, sf_dir, "documents")[0]
    return _edges(table(spark, sf_dir, "labels"), "quality", "2 + doc_id"), docs + 2


def vec_knn(spark: SparkSession, sf_dir: str, k: int = 10, block: int = 2048) -> Graph:
    """Each vector points to its ``k`` nearest by cosine.

    Blocks of vectors meet blocks: a task holds two blocks and gives back the best ``k`` of
    each left vector, so the rows shuffled are k for each vector and block, never all pairs.
    """
    import numpy as np
    import pandas as pd

    vectors = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    n = vectors.count()
    blocks = max(1, -(-n // block))
    placed = vectors.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    meet = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    left = placed.select(F.col("b").alias("x"), meet.alias("y"), F.lit(True).alias("ask"), "vec_id", "embedding")
    right = placed.select(meet.alias("x"), F.col("b").alias("y"), F.lit(False).alias("ask"), "vec_id", "embedding")

    def near(pdf: pd.DataFrame) -> pd.DataFrame:
        unit = np.stack(pdf["embedding"].to_numpy()).astype(np.float64)
        unit /= np.maximum(np.linalg.norm(unit, axis=1, keepdims=True), 1e-30)
        ask, ids = pdf["ask"].to_numpy(), pdf["vec_id"].to_numpy()
        own, other = ids[ask], ids[~ask]
        if not len(own) or not len(other):
            return pd.DataFrame({"src": [], "dst": [], "score": []}).astype({"src": "int64", "dst": "int64", "score": "float64"})
        score = np.round(unit[ask] @ unit[~ask].T, 9)
        score[own[:, None] == other[None, :]] = -np.inf
        order = np.lexsort((np.broadcast_to(other, score.shape), -score), axis=1)[:, :k]
        rows = pd.DataFrame({"src": np.repeat(own, order.shape[1]), "dst": other[order].ravel(), "score": np.take_along_axis(score, order, 1).ravel()})
        return rows[np.isfinite(rows["score"])]

    best = left.unionByName(right).groupBy("x", "y").applyInPandas(near, "src long, dst long, score double")
    top = Window.partitionBy("src").orderBy(F.desc("score"), "dst")
    return best.withColumn("r", F.row_number().over(top)).where(F.col("r") <= k).select("src", "dst"), n


def bench_doc(spark: SparkSession, sf_dir: str, width: int = 8) -> Graph:
    """A benchmark item points to every document that shares a run of ``width`` words with it."""
    items = _rows(spark, sf_dir, "benchmark")[0]
    docs = _rows(spark, sf_dir, "documents")[0]

    def runs(name: str, key: str) -> DataFrame:
        words = F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: w != "")
        starts = F.sequence(F.lit(1), F.size("w") - width + 1)
        cut = table(spark, sf_dir, name).select(F.col(key).alias("k"), words.alias("w")).where(F.size("w") >= width)
        return cut.select("k", F.explode(F.transform(starts, lambda p: F.array_join(F.slice("w", p, F.lit(width)), " "))).alias("run")).distinct()

    shared = runs("benchmark", "item_id").withColumnRenamed("k", "item").join(runs("documents", "doc_id").withColumnRenamed("k", "doc"), "run")
    return _edges(shared, "item", f"{items} + doc"), items + docs


BUILDERS: dict[str, Callable[[SparkSession, str], Graph]] = {
    f.__name__: f
    for f in (
        part_supp, cust_supp, cust_part, order_supp, order_part, supp_supp, copurchase, user_next, user_hour,
        doc_word, doc_word_abc, doc_line, page_link, page_host, hierarchy, conv, label, vec_knn, bench_doc,
    )
}

#: Builders of ``vid, nbrs`` that are quicker than edges, where they apply.
LISTS: dict[str, Callable[[SparkSession, str], Graph | None]] = {"doc_word": doc_word_lists}

#: The same graphs for DuckDB: ``src, dst`` queries, and the size of the id range.
SQL: dict[str, tuple[str, str]] = {
    "part_supp": ("SELECT DISTINCT l_partkey AS src, (SELECT count(*) FROM part) + l_suppkey AS dst FROM lineitem", "(SELECT count(*) FROM part) + (SELECT count(*) FROM supplier)"),
    "cust_supp": ("SELECT DISTINCT o_custkey AS src, (SELECT count(*) FROM customer) + l_suppkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey", "(SELECT count(*) FROM customer) + (SELECT count(*) FROM supplier)"),
    "cust_part": ("SELECT DISTINCT o_custkey AS src, (SELECT count(*) FROM customer) + l_partkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey", "(SELECT count(*) FROM customer) + (SELECT count(*) FROM part)"),
    "order_supp": ("SELECT DISTINCT l_orderkey AS src, (SELECT count(*) FROM orders) + l_suppkey AS dst FROM lineitem", "(SELECT count(*) FROM orders) + (SELECT count(*) FROM supplier)"),
    "order_part": ("SELECT DISTINCT l_orderkey AS src, (SELECT count(*) FROM orders) + l_partkey AS dst FROM lineitem", "(SELECT count(*) FROM orders) + (SELECT count(*) FROM part)"),
    "supp_supp": ("SELECT DISTINCT x.l_suppkey AS src, y.l_suppkey AS dst FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_suppkey <> y.l_suppkey", "(SELECT count(*) FROM supplier)"),
    "copurchase": ("SELECT DISTINCT x.l_partkey AS src, y.l_partkey AS dst FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey <> y.l_partkey", "(SELECT count(*) FROM part)"),
    "user_next": ("SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst", "(SELECT max(user_id) + 1 FROM events)"),
    "user_hour": ("SELECT DISTINCT user_id AS src, (SELECT max(user_id) + 1 FROM events) + h - min(h) OVER () AS dst FROM (SELECT user_id, floor(epoch(ts) / 3600)::BIGINT AS h FROM events)", "(SELECT max(user_id) + 1 + max(floor(epoch(ts) / 3600)::BIGINT) - min(floor(epoch(ts) / 3600)::BIGINT) + 1 FROM events)"),
    "doc_word": (
        "SELECT DISTINCT doc_id AS src, (SELECT count(*) FROM documents) + wid AS dst FROM (SELECT doc_id, word, dense_rank() OVER (ORDER BY d0, a0) - 1 AS wid FROM "
        "(SELECT doc_id, word, first_value(doc_id) OVER w AS d0, first_value(k) OVER w AS a0 FROM (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS k FROM "
        "(SELECT doc_id, string_split_regex(lower(text), '[^a-z]+') AS ws FROM documents)) WHERE word <> '' WINDOW w AS (PARTITION BY word ORDER BY doc_id, k)))",
        "(SELECT count(*) FROM documents) + (SELECT count(DISTINCT w) FROM (SELECT unnest(string_split_regex(lower(text), '[^a-z]+')) AS w FROM documents) WHERE w <> '')",
    ),
    "doc_word_abc": (
        "SELECT DISTINCT doc_id AS src, (SELECT count(*) FROM documents) + dense_rank() OVER (ORDER BY word) - 1 AS dst FROM (SELECT doc_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS word FROM documents) WHERE word <> ''",
        "(SELECT count(*) FROM documents) + (SELECT count(DISTINCT w) FROM (SELECT unnest(string_split_regex(lower(text), '[^a-z]+')) AS w FROM documents) WHERE w <> '')",
    ),
    "doc_line": (
        "SELECT DISTINCT doc_id AS src, (SELECT count(*) FROM documents) + wid AS dst FROM (SELECT doc_id, word, dense_rank() OVER (ORDER BY d0, a0) - 1 AS wid FROM "
        "(SELECT doc_id, word, first_value(doc_id) OVER w AS d0, first_value(k) OVER w AS a0 FROM (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS k FROM "
        "(SELECT doc_id, string_split(text, chr(10)) AS ws FROM documents)) WHERE word <> '' WINDOW w AS (PARTITION BY word ORDER BY doc_id, k)))",
        "(SELECT count(*) FROM documents) + (SELECT count(DISTINCT w) FROM (SELECT unnest(string_split(text, chr(10))) AS w FROM documents) WHERE w <> '')",
    ),
    "page_link": (
        "SELECT DISTINCT page_id AS src, (SELECT count(*) FROM pages) + dense_rank() OVER (ORDER BY word) - 1 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS word FROM pages)",
        "(SELECT count(*) FROM pages) + (SELECT count(DISTINCT w) FROM (SELECT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS w FROM pages))",
    ),
    "page_host": (
        "SELECT DISTINCT page_id AS src, (SELECT count(*) FROM pages) + dense_rank() OVER (ORDER BY regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) - 1 AS dst FROM pages",
        "(SELECT count(*) FROM pages) + (SELECT count(DISTINCT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) FROM pages)",
    ),
    "hierarchy": (
        "WITH k AS (SELECT (SELECT count(*) FROM region) AS nat, (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) AS sup, (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM supplier) AS cus, "
        "(SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) AS ord) "
        "SELECT n_regionkey::BIGINT AS src, n_nationkey + nat AS dst FROM nation, k UNION ALL SELECT s_nationkey + nat, s_suppkey + sup FROM supplier, k "
        "UNION ALL SELECT c_nationkey + nat, c_custkey + cus FROM customer, k UNION ALL SELECT o_custkey + cus, o_orderkey + ord FROM orders, k",
        "(SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) + (SELECT count(*) FROM orders)",
    ),
    "conv": (
        "SELECT DISTINCT conv_id AS src, (SELECT max(conv_id) + 1 FROM conversations) + dense_rank() OVER (ORDER BY word) - 1 AS dst FROM (SELECT conv_id, unnest(string_split(text, ' ')) AS word FROM conversations) WHERE word <> ''",
        "(SELECT max(conv_id) + 1 FROM conversations) + (SELECT count(DISTINCT w) FROM (SELECT unnest(string_split(text, ' ')) AS w FROM conversations) WHERE w <> '')",
    ),
    "vec_knn": (
        "SELECT src, dst FROM (SELECT a.vec_id::BIGINT AS src, b.vec_id::BIGINT AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) AS r "
        "FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10",
        "(SELECT count(*) FROM embeddings)",
    ),
    "bench_doc": (
        "WITH r AS (SELECT DISTINCT kind, k, array_to_string(w[p:p + 7], ' ') AS run FROM (SELECT kind, k, w, unnest(range(1, len(w) - 6)) AS p FROM (SELECT kind, k, list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '') AS w "
        "FROM (SELECT 0 AS kind, item_id AS k, text FROM benchmark UNION ALL SELECT 1, doc_id, text FROM documents)))) "
        "SELECT DISTINCT a.k AS src, (SELECT count(*) FROM benchmark) + b.k AS dst FROM r a JOIN r b ON a.run = b.run WHERE a.kind = 0 AND b.kind = 1",
        "(SELECT count(*) FROM benchmark) + (SELECT count(*) FROM documents)",
    ),
    "label": ("SELECT DISTINCT quality::BIGINT AS src, 2 + doc_id AS dst FROM labels WHERE quality IS NOT NULL", "(SELECT count(*) + 2 FROM documents)"),
}
