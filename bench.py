"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

BENCH_FULL=1 also runs the experiments' ratios (strategies, pruning, policies against the
no-index baseline) and writes their measure rows to bench/measures.csv.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

HERE = Path(__file__).resolve().parent
sys.path.insert(0, str(HERE))

HEADLINE = (
    *[f"match_T{i}_{g}" for g in ("copurchase", "coorder", "trade") for i in (1, 2, 4, 5, 6)],
    "subiso_T1_copurchase", "noindex_T1_copurchase_full", "eager_T1_copurchase", "parkrun_T1_copurchase", "parkidle_T1_copurchase",
    "pruned_pairs_T4_coorder", "far_coorder_u5", "twohop_out_trade", "e5_paths_l2_T2_copurchase", "match_lower_T1", "e10_fof", "degree_trade", "two_hop_copurchase", "stream_session",
)
#: Run-wait of the contenders: templates with their usual bounds, on a graph.
WAITS = (("T2", "trade"),)
CONTENDERS = ("no_index", "eager", "park_run", "park_idle", "late")


def session():
    from pyspark.sql import SparkSession

    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    from pathmatch import registry
    from pathmatch.plans import workloads as w
    from pathmatch.sources.graphs import graph

    queries = registry.queries()
    queries["noindex_T1_copurchase_full"] = lambda s, d: w.no_index(s, d, "copurchase", w.template("T1"))
    took: dict[str, float] = {}
    for name in w.GRAPHS:
        start = time.perf_counter()
        graph(spark, sf_dir, name)
        took[f"build_{name}"] = time.perf_counter() - start
    for name in w.GRAPHS:
        start = time.perf_counter()
        w.distance_index(spark, sf_dir, name)
        took[f"index_{name}"] = time.perf_counter() - start
    for name in HEADLINE:
        start = time.perf_counter()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = time.perf_counter() - start
    for name, g in WAITS:
        for key, seconds in waits(spark, sf_dir, g, name, limit_s=30).items():
            took[f"wait_{key}_{name}_{g}"] = seconds
    took = {k: round(v, 3) for k, v in took.items()}
    if os.environ.get("BENCH_FULL"):
        experiments(spark, sf_dir)
    print(json.dumps({"metric": "path matching headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": Path(sf_dir).name}))


def waits(spark, sf_dir: str, g: str, name: str, limit_s: float) -> dict[str, float]:
    """Seconds from Run to the count of all matches, for each contender; one that is cut off has the limit."""
    from pathmatch.plans import workloads as w
    from pathmatch.plans.measures import Recorder

    rec = Recorder(spark, limit_s)
    contenders(rec, spark, sf_dir, g, name, w.template(name, g), "waits")
    return {r.policy: r.value for r in rec.rows if r.name in ("run_wait", "dnf")}


def experiments(spark, sf_dir: str, limit_s: float = 300) -> None:
    """All experiments as rows of measures: strategies, pruning, policies beside the no-index baseline, wide
    bounds, lower bounds, changes, orders, preprocessing."""
    from pathmatch.plans import workloads as w
    from pathmatch.plans.measures import Recorder

    rec = Recorder(spark, limit_s)
    templates = os.environ.get("BENCH_TEMPLATES", ",".join(w.TEMPLATES)).split(",")
    graphs = os.environ.get("BENCH_GRAPHS", ",".join(w.GRAPHS)).split(",")
    for g in graphs:
        rec.preprocessing("E8", spark, sf_dir, g)
        rec.vertex_step("E8", spark, sf_dir, g, w.template("T1", g).labels[1])
        for name in templates:
            p, wide = w.template(name, g), w.four_way(name, g)
            for run, how in (("E1 strategies-3", {}), ("E1 strategies-1", {"strategies": 1}), ("E2 no-pruning", {"prunes": False})):
                rec.session(run, spark, sf_dir, g, name, "eager", p, provider=w.distance_index(spark, sf_dir, g), **how)
            contenders(rec, spark, sf_dir, g, name, wide, "E3")
            if name in ("T2", "T5", "T6"):
                for lower in (1, 2, 3):
                    rec.lower_check(f"E5 lower {lower}", spark, sf_dir, g, name, p.bounds({x.e: (lower, max(x.upper, lower)) for x in p.edges if x.e in (2, 3)}))
            if name in ("T4", "T5", "T6"):
                rec.changes("E6", spark, sf_dir, g, name, p)
            for order in w.ORDERS.get(name, ()):
                rec.session("E7 " + "".join(map(str, order)), spark, sf_dir, g, name, "park_idle", p.ordered(order))
    for (g, name), (fixed, swept) in w.SWEEP.items():
        for upper in w.UPPERS:
            contenders(rec, spark, sf_dir, g, name, w.template(name, g, fixed | dict.fromkeys(swept, upper)), f"E4 upper {upper}")
    out = HERE / "bench"
    out.mkdir(exist_ok=True)
    rec.to_df(spark).toPandas().to_csv(out / "measures.csv", index=False)


def contenders(rec, spark, sf_dir: str, g: str, name: str, p, run: str) -> None:
    """The no-index baseline and all policies on one pattern."""
    from pathmatch.plans import workloads as w

    provider = w.distance_index(spark, sf_dir, g, max(x.upper for x in p.edges))
    rec.timed(run, "no_index", name, g, "run_wait", lambda: w.no_index(spark, sf_dir, g, p, provider).count())
    for who in CONTENDERS[1:]:
        rec.session(run, spark, sf_dir, g, name, who, p, provider=provider)


if __name__ == "__main__":
    main()
