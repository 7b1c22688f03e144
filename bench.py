"""Headline queries, timed: one JSON line. BENCH_SF_DIR (default sf0.1), BENCH_CPUS (default 4).

State tables that several queries share count where they are first made: bootstrap_bins makes the pairs shown to reviewers,
learned_cutoffs the training set, candidate_pairs the join by these cutoffs.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = ["match_name_trigram", "match_value_jaccard", "match_welch_p", "mapping_decisions", "similarity_join_docs", "similarity_join_incremental", "cluster_docs", "bootstrap_bins", "learned_cutoffs", "candidate_pairs", "candidate_pairs_incremental", "nb_posterior", "golden_longest", "claims_by_provider", "vote_confidence", "attr_profile_numeric", "op_join_star", "op_win_running"]


def main() -> None:
    from tessella import catalogue
    from tessella.plans.workloads import w2_by_source
    from tessella.session import local_session

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(os.environ.get("BENCH_CPUS", "4"), "8g", "bench")
    spark.range(1000).selectExpr("sum(id)").collect()
    known, took = catalogue.queries(), {}
    for name in HEADLINE:
        t0 = time.time()
        known[name](spark, d).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - t0, 3)
    t0 = time.time()
    rows = w2_by_source(spark, d, [f"src{i}" for i in range(5)]).collect()
    secs = sum(r["seconds"] for r in rows)
    took["dedup_by_source_5"] = round(time.time() - t0, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "records_per_second": round(sum(r["records"] for r in rows) / secs, 1), "seconds_per_source": round(secs / len(rows), 2), "sf": os.path.basename(d.rstrip("/"))}))


if __name__ == "__main__":
    main()
