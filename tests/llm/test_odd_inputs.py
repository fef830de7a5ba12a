"""Every operator and stage on odd rows and on an empty table: no crash, and the results its docstring defines."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tightgraph.llm import divergence, langid, media, mixing, ordinal, pieces, pii, rollups, simhash, sitetree


def run_all(spark, docs, folder):
    pages = docs.select(F.col("doc_id").alias("page_id"), F.col("source").alias("url"), F.col("text").alias("html"), "template", "k0")
    rated = docs.withColumn("grade", (F.col("doc_id") % 3).cast("int"))
    store = rollups.RollupStore(spark, folder)
    store.commit("one", docs.withColumn("op", F.lit("insert")), {"words@1": rollups.word_counter})
    return {
        "simhash": simhash.near_duplicate_classes(docs), "media": media.analyse(media.pack_texts(docs)), "ordinal": ordinal.score(docs, ordinal.fit(docs, rated), 2),
        "pieces": pieces.encode(docs), "langid": langid.predict(docs, langid.fit(docs)), "divergence": divergence.judge(docs), "rollups": store.totals(),
        "pii": pii.detect(docs), "sitetree": sitetree.extract(pages), "mixing": mixing.select_blocks(docs),
    }


def test_odd_rows(spark, odd, tmp_path):
    n = odd.count()
    got = {k: v.collect() for k, v in run_all(spark, odd, f"file://{tmp_path}/s").items()}
    assert all(len(v) == n for k, v in got.items() if k != "rollups")
    codes = {r.doc_id: r for r in got["simhash"] if r.doc_id is not None}
    assert codes[4].code == codes[5].code == codes[6].code == 0 and codes[5].component_id == 4
    assert codes[1].component_id == codes[2].component_id == 1
    stored = {r.doc_id: r for r in got["media"]}
    assert stored[4].n_bytes == 0 and stored[4].payload_bytes == 64 and stored[4].media_sha256 == stored[5].media_sha256
    assert {r.doc_id: r.n_pieces for r in got["pieces"]}[4] == 0
    assert all(r.exact for r in got["pieces"] if r.doc_id != 11)
    lang = {r.doc_id: r for r in got["langid"]}
    assert lang[4].lang_pred == lang[5].lang_pred == lang[10].lang_pred == "und" and lang[4].score == 0 and lang[3].lang_pred == "es"
    verdict = {r.doc_id: r for r in got["divergence"]}
    assert verdict[4].n_words == 0 and verdict[4].base_failed and not verdict[4].kept
    assert [r.n_phone for r in got["pii"] if r.doc_id is None and r.spans] == [1]
    assert {r.page_id: r.text for r in got["sitetree"]}[4] == ""
    taken = {r.doc_id: r for r in got["mixing"]}
    assert taken[4].taken == 0 and all(r.taken <= 3 * r.size for r in got["mixing"])
    assert sum(r.n_docs for r in got["rollups"]) == n


def test_empty_table(spark, nothing, tmp_path):
    got = run_all(spark, nothing, f"file://{tmp_path}/s")
    assert all(v.count() == 0 for v in got.values())


@pytest.mark.parametrize("table", ["odd", "nothing"])
def test_stages(spark, table, request):
    docs = request.getfixturevalue(table)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, "")
        assert out.count() <= 3 * docs.count()
        if name != "sentencepiece":
            assert out.columns == list(corpus_pipeline.COLUMNS)


def test_unknown_operation_is_refused(spark, odd):
    with pytest.raises(Exception, match="unknown operation"):
        rollups.deltas(odd.withColumn("op", F.lit("upsert")), {"words@1": rollups.word_counter}).collect()
