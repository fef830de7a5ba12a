"""Streaming queries; each drains its feed and returns the sink."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.model import CompressedGraph, CompressionConfig, to_edges
from tightgraph.operators.rules import decompress
from tightgraph.sources.graphs import SQL as GRAPH_SQL
from tightgraph.sources.graphs import table
from tightgraph.streaming import edges as E

QUERIES, ORACLE_SQL = {}, {}


def st(sql: str | None = None):
    def keep(run):
        QUERIES[run.__name__] = run
        if sql is not None:
            ORACLE_SQL[run.__name__] = " ".join(sql.split())
        return run

    return keep


@st("SELECT epoch(date_trunc('day', ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def st_tumbling(s: SparkSession, d: str) -> DataFrame:
    return E.drain(E.tumbling(E.feed(s, d)), "complete")


@st("SELECT epoch(date_trunc('day', ts))::BIGINT - 86400 * k AS start, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def st_sliding(s: SparkSession, d: str) -> DataFrame:
    return E.drain(E.sliding(E.feed(s, d)), "complete")


@st(
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), "
    "n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS start, count(*) AS n FROM n GROUP BY user_id, k"
)
def st_session(s: SparkSession, d: str) -> DataFrame:
    return E.drain(E.sessions(E.feed(s, d)), "complete")


@st()
def st_watermark_late(s: SparkSession, d: str) -> DataFrame:
    """Daily counts that the watermark closed; events that came too late are not in them."""
    return E.drain(E.tumbling(E.feed(s, d, late=True).withWatermark("ts", "1 day")))


@st("SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")
def st_dedup(s: SparkSession, d: str) -> DataFrame:
    """Every event sent twice; counts are as if it had been sent once."""
    stream = E.feed(s, d)
    twice = stream.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", "30 days").dropDuplicatesWithinWatermark(["event_id"])
    return E.drain(twice.select("user_id", "event_type")).groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


@st("SELECT event_id, n_name FROM events JOIN nation ON n_nationkey = user_id % 25")
def st_static_join(s: SparkSession, d: str) -> DataFrame:
    nation = table(s, d, "nation").select("n_nationkey", "n_name")
    return E.drain(E.feed(s, d).withColumn("k", F.col("user_id") % 25).join(nation, F.col("k") == F.col("n_nationkey")).select("event_id", "n_name"))


@st("SELECT v.event_id AS view, p.event_id AS purchase FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts > v.ts AND p.ts <= v.ts + INTERVAL 3 HOUR WHERE v.event_type = 'view' AND p.event_type = 'purchase'")
def st_stream_join(s: SparkSession, d: str) -> DataFrame:
    side = lambda kind, name: E.feed(s, d).where(F.col("event_type") == kind).select(F.col("event_id").alias(name), F.col("ts").alias(f"{name}_ts"), F.col("user_id").alias(f"{name}_user")).withWatermark(f"{name}_ts", "30 days")
    views, buys = side("view", "view"), side("purchase", "purchase")
    near = F.expr("view_user = purchase_user AND purchase_ts > view_ts AND purchase_ts <= view_ts + INTERVAL 3 HOURS")
    return E.drain(views.join(buys, near).select("view", "purchase"))


@st("SELECT user_id, event_type AS src, nxt AS dst, count(*) AS n FROM (SELECT user_id, event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL GROUP BY ALL")
def st_stateful_pairs(s: SparkSession, d: str) -> DataFrame:
    return E.drain(E.type_steps(E.feed(s, d))).groupBy("user_id", "src", "dst").agg(F.count(F.lit(1)).alias("n"))


@st(GRAPH_SQL["user_hour"][0])
def st_foreach_compress(s: SparkSession, d: str) -> DataFrame:
    """User-hour edges arrive in batches; the stored compressed graph decodes to the batch-built one."""
    low, users = table(s, d, "events").agg(F.min(F.floor(F.unix_timestamp("ts") / 3600)), F.max("user_id")).first()
    n = int(users) + 1 + 24 * 40
    config = CompressionConfig(n_slices=4)
    stream = E.feed(s, d).select(F.col("user_id").alias("src"), (F.floor(F.unix_timestamp("ts") / 3600) - low + users + 1).cast("long").alias("dst"))
    out = []

    def decode(stored: DataFrame) -> None:
        rows = stored.where("kind = 0").select("slice", F.col("id").alias("vid"), "nbrs")
        bodies = stored.where("kind > 0").select("slice", F.col("id").alias("rid"), F.col("kind").alias("round"), F.col("nbrs").alias("body"), F.lit(0).cast("long").alias("freq"), F.lit(0).cast("long").alias("replaced"))
        out.append(to_edges(decompress(CompressedGraph(n, rows, bodies, config))))

    E.recompress(stream, n, config, decode)
    return out[0]
