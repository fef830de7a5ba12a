"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import importlib.util
import json
import os
import sys
import time

from tightgraph import workloads
from tightgraph.session import local_session

HEADLINE = [
    "gr_part_supp_stats", "w_rounds_3_cust_supp", "w_rounds_3_sliced", "w_roundtrip_part_supp", "w_roundtrip_coded_part_supp", "w_codes", "w_varint_bytes",
    "w_pairs_r1_doc_word", "w_filter_rules_part_supp", "w_pr_hybrid", "w_pr_compressed", "w_pr_coded", "w_pr_raw", "w_cc_hybrid", "w_cc_compressed", "w_cc_raw",
    "w_bfs_compressed", "w_tri_compressed", "w_tri_raw", "op_join_asof", "op_join_interval", "st_tumbling",
]
LLM = ["op1_simhash_near_dedup", "op5_language_profiles", "op6_distribution_divergence", "op8_skip_chain_field", "op9_site_style_tree", "op10_source_mixing"]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(os.environ.get("BENCH_CPUS", "8"), 8)
    spark.sparkContext.setLogLevel("ERROR")
    queries, names = dict(workloads.QUERIES), list(HEADLINE)
    if importlib.util.find_spec("tightgraph.llm") is not None and importlib.util.find_spec("tightgraph.llm.queries") is not None:
        queries |= importlib.import_module("tightgraph.llm.queries").QUERIES
        names += LLM
    spark.range(1000).selectExpr("sum(id)").collect()  # start the executors before the clock
    seconds = {}
    for name in names:
        start = time.perf_counter()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - start, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
