"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Methods run on the paper's workload shapes: four graphs, the same worlds for every method. Ratios between methods, and the work
they do, are the figures to compare with published ones; absolute seconds are of another machine.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
TRIALS = int(os.environ.get("BENCH_TRIALS", "20000"))  #: of full runs; each is timed as a whole


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from winglattice.plans import candidates, engine, heaviest_first, kernels, priority_trials, shared_estimator, union_estimator
    from winglattice.plans.leaders import leaders_from_winners
    from winglattice.plans.lineage import cut
    from winglattice.sources.graphs import graph

    took: dict[str, float] = {}
    extra: dict[str, float] = {}

    def run(name, fn):
        began = time.time()
        out = fn()
        rows = out.count()
        took[name] = round(time.time() - began, 3)
        extra[f"{name}_rows"] = rows
        return out

    for g, base_n, kernel_n in (("g1", 10, TRIALS), ("g2", 4, TRIALS), ("g3", 0, 100), ("g4", 1, 200)):
        e = cut(graph(spark, SF, g), f"bench-{g}")
        extra[f"{g}_edges"] = e.count()
        if base_n:  # all butterflies of a dense world at this size are out of reach, as they are for the published baseline
            run(f"{g}_priority_wedge_{base_n}", lambda e=e, n=base_n: priority_trials.priority_wedge_leaders(e, n, coin="fast"))
        run(f"{g}_heaviest_first_10", lambda e=e: heaviest_first.heaviest_first_leaders(e, 10, coin="fast"))  # prefix of 2^18 edges, then rounds
        run(f"{g}_heaviest_first_kernel_{kernel_n}", lambda e=e, n=kernel_n: leaders_from_winners(kernels.kernel_winners(e, n), n))
        prepare = cut(kernels.kernel_winners(e, 100, "42p"), "bench-prepare")
        c = cut(run(f"{g}_prepare_100", lambda e=e, p=prepare: candidates.describe(p, e)), "bench-candidates")
        run(f"{g}_shared_bits_20000", lambda e=e, c=c: shared_estimator.shared_trial_estimate_bits(c, e, 20_000, coin="fast"))
        run(f"{g}_union_dynamic", lambda e=e, c=c: union_estimator.union_estimate(c, e, "mu_floor", mu=0.05, n_max=20_000, kind="fast"))
        if base_n:
            base, first = took[f"{g}_priority_wedge_{base_n}"] / base_n, took[f"{g}_heaviest_first_kernel_{kernel_n}"] / kernel_n
            extra[f"{g}_speedup_heaviest_first_per_trial"] = round(base / first, 1)
        run(f"{g}_two_phase_shared_full", lambda e=e: engine.two_phase_leaders(e, 100, "shared", TRIALS, coin="fast"))  # preparing inside
        full = took[f"{g}_heaviest_first_kernel_{kernel_n}"] / kernel_n * TRIALS  # measured where kernel_n is TRIALS, else scaled
        extra[f"{g}_speedup_two_phase" + ("" if kernel_n == TRIALS else "_scaled")] = round(full / took[f"{g}_two_phase_shared_full"], 1)
        extra[f"{g}_union_over_shared"] = round(took[f"{g}_union_dynamic"] / took[f"{g}_shared_bits_20000"], 2)
    try:
        from winglattice.llm.queries import QUERIES as ops
    except ImportError:
        ops = {}
    for name in sorted(ops):
        run(name, lambda f=ops[name]: f(spark, SF))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF, "extra": extra}))


if __name__ == "__main__":
    main()
