"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS], each from a cold start; prints one JSON line."""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))

HEADLINES = ("tx_brand", "frequent_brand", "frequent_type", "closed_entities", "profile_theta", "est_chain", "est_tree", "kl_combo3", "restoration_error", "agglomerate_pairs", "sweep_docs", "sweep_brand")
#: Run again on what they have prepared.
WARM = ("est_chain", "est_tree", "kl_combo3", "restoration_error", "agglomerate_pairs")


def main() -> None:
    from pyspark.sql import SparkSession

    from profilefold.plans import cost
    from profilefold.plans.queries import forget, queries

    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    known, took, warm, shuffled, errors = queries(), {}, {}, {}, {}
    for name in HEADLINES:
        forget()
        rows, spent = cost.measured(spark, lambda name=name: known[name](spark, sf).collect())
        took[name], shuffled[name] = spent["sec"], spent["shuffled_mb"]
        if name in WARM:
            began = time.time()
            known[name](spark, sf).collect()
            warm[name] = round(time.time() - began, 2)
        if name.startswith("sweep"):
            errors |= {f"{r['workload']}/{r['method']}/K{r['K']}": round(r["j"], 4) for r in rows}
    print(json.dumps({"metric": "headline queries, total of cold runs", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "warm": warm, "shuffled_mb": shuffled, "sf": os.path.basename(sf.rstrip("/")), "restoration_error": errors}))
    spark.stop()


if __name__ == "__main__":
    main()
