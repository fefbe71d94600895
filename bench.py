"""Times the headline queries and prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from corpusloom import registry
from corpusloom.session import local_session

HEADLINE = [
    "qf_token_counts", "qf_hashed_tf", "qf_lr_steps", "qf_scores", "qf_pareto_keep", "qf_alpha_grid", "qf_retention_report",
    "fd_signatures", "fd_pairs", "fd_clusters", "fd_shrinkage", "dc_collisions", "dc_spans", "dc_pipeline", "dc_whole_doc", "dc_audit",
    "ov_choose_n", "ov_dirty", "ov_table", "mx_epochs", "mx_sample", "mx_pack", "mx_pack_stats", "cp_flops", "hs_ttest", "sa_nucleus",
    "am_unigram_loss", "am_token_f1", "ag_pricing", "jn_sort_merge", "jn_asof", "jn_interval", "wn_running", "so_knn",
]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = local_session(cpus, 2 * int(cpus) if cpus.isdigit() else 16)
    spark.sparkContext.setLogLevel("ERROR")
    queries, took = registry.queries(), {}
    queries["ag_pricing"](spark, sf_dir).write.format("noop").mode("overwrite").save()  # starts the JVM's machinery
    for name in HEADLINE:
        began = time.perf_counter()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
        spark.catalog.clearCache()
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
