"""Runs the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line."""

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
HEADLINE = ("integrate_star", "topk_star", "topk_synth", "directed_similarity_star", "column_profile", "value_containment", "materialize_party_union", "materialize_has_split", "drift_keys_by_day")


def main() -> None:
    from pyspark.sql import SparkSession

    from rankmerge import scenarios
    from rankmerge.operators import cost, measures, topk
    from rankmerge.plans.integrate import integrate
    from rankmerge.plans.queries import QUERIES, corr_of

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took = {}
    for name in HEADLINE:
        start = time.perf_counter()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - start, 3)
    # the published measure: milliseconds between two results of the lazy enumerator, on a pair of 18 ambiguous bits
    deltas = sorted(range(10_000_000, 910_000_000, 50_000_000))
    per = {f"top-{k}": round(ms, 5) for k, ms in measures.time_per_schema(deltas)}
    # the same on the declared pairs, and whole schemas of one pair: ranking, decisions, classes, attributes, references
    pairs = {}
    for name in ("star", "party", "nest", "text"):
        own = [r.delta for r in cost.flip_costs(cost.bit_costs(corr_of(spark, sf_dir, name))).orderBy("pos").collect()]
        pairs[name] = {f"top-{k}": round(ms, 5) for k, ms in measures.time_per_schema(own)}
    scn, corr = scenarios.scenario(spark, "star"), corr_of(spark, sf_dir, "star")
    start = time.perf_counter()
    r = integrate(scn, 64, corr=corr)
    for df in (r.attributes, r.edges):
        df.write.format("noop").mode("overwrite").save()
    whole = (time.perf_counter() - start) * 1000 / 64
    start = time.perf_counter()
    topk.topk_fold(cost.bit_costs(scenarios.synthetic(spark, 100)), 64).write.format("noop").mode("overwrite").save()
    fold = time.perf_counter() - start
    print(json.dumps({"metric": "total headline time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1], "ms_per_schema": per, "ms_per_schema_pairs": pairs, "ms_per_whole_schema_star_64": round(whole, 3), "scenarios_per_sec_fold_top64": round(100 / fold, 2), "cpus": int(cpus), "median": statistics.median(took.values())}))


if __name__ == "__main__":
    main()
