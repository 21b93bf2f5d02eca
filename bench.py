"""Times headline plans at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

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

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from revidx import queries as q
    from revidx.operators import bounds, model, profile, vdocs
    from revidx.plans import index, measures, query
    from revidx.sources import histories
    from revidx.sources.scratch import stash

    times: dict[str, float] = {}

    def timed(name, make):
        began = time.perf_counter()
        out = make()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    def run(name, df):
        timed(name, lambda: df().write.format("noop").mode("overwrite").save())

    v = timed("h1_versions", lambda: stash(histories.revised_documents(spark, sf_dir), "h1"))
    run("h1_changes", lambda: model.to_changes(v))
    changes = timed("h1_changes_kept", lambda: stash(model.to_changes(v), "changes"))
    runs = timed("h1_runs_kept", lambda: stash(model.to_runs(changes), "runs"))
    stats = timed("h1_stats_kept", lambda: stash(model.version_stats(v, changes), "stats"))
    run("change_size_cdf", lambda: profile.change_size_cdf(stats))
    run("change_distance", lambda: profile.change_distance_hist(changes))
    run("co_deletion", lambda: profile.co_deletion(runs))
    run("bounds_report", lambda: bounds.bounds_report(stats))
    run("cutoff_sweep", lambda: vdocs.sweep_cutoff(runs, q.CUTOFFS))
    for method, order in (("toggles", "plain"), ("toggles", "size"), ("spans", "size"), ("mixed", "size")):
        run(f"postings_{method}_{order}", lambda m=method, o=order: index.make_postings(v, m, o, 5, False))
        run(f"pfor_bytes_{method}_{order}", lambda m=method, o=order: measures.block_sizes(index.make_postings(v, m, o, 5, False)))
    built = index.build_index(v, "mixed", "size", codec2="pfor", shards=8)
    for part in ("doc_info", "level2", "level1", "vdocs", "vectors"):
        setattr(built, part, timed(f"build_mixed_size_{part}", lambda p=part: stash(getattr(built, p), p)))
    trace = stash(histories.query_trace(spark.read.parquet(f"{sf_dir}/benchmark.parquet"), 10_000), "trace")
    run("and_docs_10000", lambda: query.match_docs(built, trace))
    run("and_versions_10000", lambda: query.match_versions(built, trace))
    run("query_cost_10000", lambda: query.query_cost(built, trace))
    for name in ("h4_changes", "bounds_report_h4", "h5_changes", "roundtrip_mixed_size_pfor_h4"):
        run(name, lambda n=name: q.QUERIES[n](spark, sf_dir))
    times["ms_per_query_and_versions"] = round(1000 * times["and_versions_10000"] / max(1, trace.count()), 4)
    print(json.dumps({"metric": "total_wall_clock", "value": round(sum(t for n, t in times.items() if not n.startswith("ms_")), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
