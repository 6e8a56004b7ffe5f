"""Headline timings: python bench.py prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEM", "12g")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from factorweave.combine import baselines, factor_first
    from factorweave.decompose.als import cp_als_batched
    from factorweave.joinpush.factor_join import complex_query
    from factorweave.measure.fit import fit
    from factorweave.queries import QUERIES
    from factorweave.workloads.experiments import pair_of, whole_of
    from factorweave.workloads.fixtures import words

    seconds: dict[str, float] = {}
    fits: dict[str, float] = {}

    def run(name, f):
        at = time.perf_counter()
        out = f()
        seconds[name] = round(time.perf_counter() - at, 2)
        print(name, seconds[name], file=sys.stderr, flush=True)
        return out

    for q in ("t_occurrence_t1", "t_join", "mttkrp_3_broadcast"):
        run(q, lambda q=q: QUERIES[q](spark, SF).write.format("noop").mode("overwrite").save())
    sweeps = {"max_sweeps": 3, "tol": 0}
    a, b = run("pair_T1_S20", lambda: pair_of(spark, SF, "T1", 0.2))
    w = whole_of(a, b)
    m = run("decompose_sources_batched", lambda: cp_als_batched({"l": a, "r": b}, 10, **sweeps))
    ff = run("factor_first_reuse", lambda: factor_first.factor_first(a, b, 10, m["l"], m["r"]))
    mf = run("merge_first", lambda: baselines.merge_first(a, b, 10, **sweeps))
    g = run("grid_decompose", lambda: baselines.grid_models(a, b, 10, **sweeps))
    gb = run("grid_reuse", lambda: baselines.grid_blocks(a, b, 10, models=g))
    fits |= {"factor_first": fit(w, ff), "merge_first": mf.fit, "grid_blocks": fit(w, gb)}
    u = words(spark, SF)
    for plan in ("merge_join_decompose", "join_first+factor_first", "factor_join+factor_first"):
        run(plan, lambda plan=plan: complex_query(a, b, u, ["part"], plan, 10, als_sweeps=2, als_tol=0))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "fits": {k: round(v, 6) for k, v in fits.items()}, "sf": SF}))


if __name__ == "__main__":
    main()
