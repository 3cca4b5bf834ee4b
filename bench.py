"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


def main() -> None:
    from pyspark.sql import SparkSession

    from tuplerank import queries as Q
    from tuplerank.baselines import mips_topk
    from tuplerank.operators import block_topk, full_enumeration, threshold_topk
    from tuplerank.sources.tables import force

    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus)) if cpus.isdigit() else "16")
        .config("spark.driver.memory", "16g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    cbm, cp = Q.setting(spark, folder, "cbm")
    _, cp2 = Q.setting(spark, folder, "cbm", "l2")
    cpm, big = Q.setting(spark, folder, "cpm")
    spm, mid = Q.setting(spark, folder, "spm")
    runs = {
        # the first two and the last read the tables, the others start from cut tensors and factors
        "topk_exact_block": lambda: force(Q.topk_exact_block(spark, folder)),
        "tensor_stats": lambda: force(Q.tensor_stats(spark, folder)),
        "block_exact_cbm_l2": lambda: block_topk(cbm, cp2, 100),
        "threshold_cbm": lambda: force(threshold_topk(cbm, cp, 100).topk),
        "enumeration_cbm": lambda: force(full_enumeration(cbm, cp, 100)),
        "mips_flat_cbm": lambda: force(mips_topk(cbm, cp, 100, "flat")),
        "mips_norm_bucket_cbm": lambda: force(mips_topk(cbm, cp, 100, "norm_bucket")),
        "block_anytime_spm_b100": lambda: block_topk(spm, mid, 100, b=100, mode="anytime"),
        "block_anytime_cpm_b100": lambda: block_topk(cpm, big, 100, b=100, mode="anytime"),
        "block_exact_cpm": lambda: block_topk(cpm, big, 100),
        "hyperedge_topk": lambda: force(Q.hyperedge_topk(spark, folder)),
    }
    took = {}
    for name, fn in runs.items():
        t = time.perf_counter()
        fn()
        took[name] = round(time.perf_counter() - t, 3)
    total = round(sum(took.values()), 3)
    print(json.dumps({"metric": "headline queries, total", "value": total, "unit": "sec", "queries": took, "sf": os.path.basename(folder.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
