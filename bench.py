"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from roadstate.plans import catalog
from roadstate.plans import experiments as E
from roadstate.runtime import get_spark

#: Formulation to weights, learning and inference of the published setting, and the wide shuffles under them.
HEADLINES = ["edge_weights", "loss_ratio", "w1_sparsity", "w3_hourly", "w6_small_training", "transitions_o1", "infer_step_o1", "beliefs", "sparse_series", "lane_records", "overall_loss_baseline"]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = get_spark(os.environ.get("BENCH_CPUS", "8"), "bench")
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    seconds: dict[str, float] = {}
    for name in HEADLINES:
        build = catalog.QUERIES["sparsity_by_alpha" if name == "w1_sparsity" else name]
        began = time.time()
        build(spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    phases = {}
    for r in E.w4_efficiency(spark, sf_dir).collect():
        phases[f"alpha{r['alpha']}"] = {k: round(r[k], 6) for k in ("formulation_s", "beliefs_s", "learn_infer_s", "s_per_interval")}
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "phases": phases, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
