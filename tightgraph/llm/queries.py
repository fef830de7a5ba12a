"""The registered queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.llm import divergence, langid, media, mixing, ordinal, pieces, pii, rollups, simhash, sitetree
from tightgraph.llm.sql import ORACLE_SQL
from tightgraph.session import shared_folder


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    classes = simhash.near_duplicate_classes(_table(spark, sf_dir, "documents"))
    return classes.select("doc_id", simhash.fingerprint_hex(F.col("code")).alias("fingerprint"), "component_id")


def op2_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    stored = media.pack_texts(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    seen = media.analyse(stored)
    feature = F.concat_ws(":", F.concat_ws("x", "width", "height"), "thumb_hash", "thumb_sha256")
    return seen.select(
        "doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256",
        feature.alias("feature"), "width", "height",
    )


def grades(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels as grades: 0 toxic, 1 poor but harmless, 2 good and harmless."""
    grade = F.when(F.col("toxic") == 1, 0).otherwise(1 + F.col("quality")).cast("int")
    return _table(spark, sf_dir, "labels").select("doc_id", grade.alias("grade"))


def op3_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = ordinal.fit(docs, grades(spark, sf_dir))
    scored = ordinal.score(docs, model, at_least=2)
    return scored.select("doc_id", "expected_grade", "tail_probability", (F.col("tail_probability") >= 0.5).alias("selected"))


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = pieces.encode(_table(spark, sf_dir, "documents"))
    return coded.select("doc_id", "n_pieces", "ids_sha256", "exact")


def op5_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").withColumn("held_out", langid.held_out(F.col("doc_id")))
    profiles = langid.fit(docs.where("NOT held_out"))
    return langid.predict(docs, profiles, keep=("doc_id", "held_out"))


def op6_distribution_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = divergence.judge(_table(spark, sf_dir, "documents"))
    return judged.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept",
        F.round("char_distance", 6).alias("char_distance"), F.round("word_distance", 6).alias("word_distance"),
    )


def op7_token_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents inserted, one residue class revised to its lower-cased text, one deleted, and every batch sent twice."""
    store = rollups.RollupStore(spark, f"{shared_folder(spark)}/rollups-{uuid.uuid4().hex}")
    counters = {"words@1": rollups.word_counter, "byte_bpe_50k@1": rollups.BytePairCounter()}
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "lang", "text")
    revised = docs.where("doc_id % 10 = 3")
    batches = {
        "0-insert": docs.withColumn("op", F.lit("insert")),
        "1-revise": revised.withColumn("op", F.lit("revise_from")).unionByName(revised.withColumn("text", F.lower("text")).withColumn("op", F.lit("revise_to"))),
        "2-delete": docs.where("doc_id % 10 = 7").withColumn("op", F.lit("delete")),
    }
    for batch_id, changes in [*batches.items(), *batches.items()]:
        store.commit(batch_id, changes, counters)
    return store.totals()


def op8_skip_chain_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(_table(spark, sf_dir, "documents"))


def op9_site_style_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    texts = sitetree.extract(_table(spark, sf_dir, "pages"))
    return texts.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    chosen = mixing.select_blocks(_table(spark, sf_dir, "documents"))
    return chosen.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_simhash_near_dedup,
        op2_media_columns,
        op3_ordinal_quality,
        op4_sentencepiece,
        op5_language_profiles,
        op6_distribution_divergence,
        op7_token_rollups,
        op8_skip_chain_field,
        op9_site_style_tree,
        op10_source_mixing,
    )
}

__all__ = ["ORACLE_SQL", "QUERIES", "grades"]
