"""Times the headline queries at BENCH_SF_DIR on local[BENCH_CPUS]; one line of JSON."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from accordant.operators import evaluate, growth, measures
from accordant.plans import catalog

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))

HEADLINE = ["link_corpus", "agree_all_pairs", "consensus_tier1_link", "consensus_pool6", "consensus_lineitem", "consensus_nations", "tiers_link", "pool_sizes", "best_pick_bounds", "merge_log", "text_dup_consensus", "consensus_avg3"]


def drain(df: DataFrame) -> None:
    """Run the whole plan and keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * CPUS))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    drain(catalog.planted_key(spark, SF_DIR))  # start the engine
    times: dict[str, float] = {}
    for name in HEADLINE:
        start = time.perf_counter()
        drain(catalog.QUERIES[name](spark, SF_DIR))
        times[name] = round(time.perf_counter() - start, 3)
    key, resp = catalog.key_of(spark, SF_DIR), catalog.resp_of(spark, SF_DIR, catalog.T1)
    scores = evaluate.score_ensembles(key, {100: growth.consensus(resp)}, ("link", "b3")).unionByName(measures.all_parts(key, resp, ("link", "b3")))
    accuracy = {f"{r['system_id']} {r['measure']}": round(100 * r["f"], 2) for r in evaluate.report(scores).collect()}
    runs = evaluate.scorer_runs(growth.merge_log(resp), resp).agg(F.sum("plain").alias("plain"), F.sum("memo").alias("memo")).first().asDict()
    docs = resp.select("doc_id").distinct().count()
    out = {"metric": "seconds for the headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rstrip("/").rpartition("sf")[2]}
    out |= {"documents_per_second": round(docs / times["consensus_tier1_link"]), "scorer_runs": runs, "f_of_ensemble_100_and_components": accuracy}
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
