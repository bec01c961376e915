"""Headline queries at BENCH_SF_DIR on local[BENCH_CPUS], and the published experiments at their sizes; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from pairweave import experiments  # noqa: E402
from pairweave.functions.measure import timed  # noqa: E402
from pairweave.operators import exact, flow, fulljoin, greedy, merge  # noqa: E402
from pairweave.sources import workloads  # noqa: E402


def cases(spark: SparkSession, d: str) -> dict:
    """Each method beside the full join on the same workload."""
    w = {f"lineitem_{name}": workloads.lineitem_keys(spark, d, keys) for name, keys in (("part_supplier", ("l_partkey", "l_suppkey")), ("part_flag", ("l_partkey", "l_returnflag")), ("supplier_flag", ("l_suppkey", "l_returnflag")))}
    w |= {
        "orders_2eq": workloads.orders(spark, d),
        "jobs_2eq": workloads.jobs(spark, d, 2),
        "jobs_eq_lt": workloads.jobs(spark, d, 3),
        "jobs_2lt": workloads.jobs(spark, d, 4),
        "balance_lt": workloads.balances(spark, d),
        "attribution_eq_lt": workloads.attribution(spark, d),
        "attribution_eq_2lt": workloads.attribution(spark, d, True),
    }
    parts = workloads.parts(spark, d)
    prices = {name: workloads.prices(spark, d, both) for name, both in (("prices_lt", False), ("prices_2lt", True))}
    runs = {f"join_{k}": (lambda v=v: fulljoin.theta_join(*v)) for k, v in w.items()}
    runs |= {f"merge_{k}": (lambda v=v: merge.merge_match(*v)) for k, v in (w | prices).items()}
    runs |= {f"flow_{k}": (lambda v=w[k]: flow.flow_match(*v)) for k in ("jobs_2eq", "jobs_eq_lt")}
    runs["flow_jobs_2lt"] = lambda: flow.flow_match(*w["jobs_2lt"], algo="distributed")  # 3.7 M group edges at sf0.1, more than a task should solve
    runs["flow_parts_groups"] = lambda: flow.flow_match(*parts)
    runs |= {f"greedy_{k}": (lambda v=w[k]: greedy.greedy_match(*v)) for k in ("jobs_2eq", "jobs_eq_lt", "jobs_2lt")}
    runs["exact_jobs_eq_lt"] = lambda: exact.join_then_match(*w["jobs_eq_lt"])
    for name, method, build in experiments.replicas(spark):
        runs[f"{method} {name}"] = build
    return runs


def ratios(seconds: dict[str, float]) -> dict[str, float]:
    """How many times faster than the full join each method is on the same workload."""
    out = {}
    for name, s in seconds.items():
        for mark in ("_", " "):
            method, _, rest = name.partition(mark)
            if method in ("merge", "flow", "greedy", "exact") and f"join{mark}{rest}" in seconds:
                out[name] = round(seconds[f"join{mark}{rest}"] / s, 2)
    return out


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    runs, seconds, rows = cases(spark, d), {}, {}
    try:
        from pairweave.llm import queries as corpus

        runs |= {k: (lambda f=f: f(spark, d)) for k, f in corpus.QUERIES.items() if k.startswith("op")}
    except ImportError:
        pass
    for name in ("merge_jobs_2eq", "merge_jobs_2lt"):  # compile and start workers
        timed(runs[name])
    for name, build in runs.items():
        begin = time.perf_counter()
        s, n = timed(build)
        seconds[name], rows[name] = round(s, 3), n
        print(name, round(time.perf_counter() - begin, 2), n, file=sys.stderr)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "rows": rows, "times_faster_than_join": ratios(seconds), "sf": Path(d).name.removeprefix("sf")}))


if __name__ == "__main__":
    main()
