"""Headline timings: the four-phase plan beside its baselines, as one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    from pyspark.sql import SparkSession

    from utilseq.functions.threshold import Threshold
    from utilseq.plans import four_phase as M
    from utilseq.plans import metrics
    from utilseq.plans.level_wise import mine_level_wise
    from utilseq.session import ship
    from utilseq.sources import synth
    from utilseq.sources import workloads as W

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    ship(spark)
    m = 8
    t = Threshold.of
    made = {
        "basket": W.basket(spark, sf, m=m),
        "retail": W.replicated(W.basket(spark, sf, "tail", m=m, per_year=False), 5, m),
        "clicks": W.click(spark, sf, m=m),
        "synthetic1": synth.generate(spark, 100_000, C=10, T=3, S=4, I=3, n_patterns=1000, skew=3.0, m=m),
        "synthetic2": synth.generate(spark, 100_000, C=15, T=2.5, S=4, I=2.25, n_patterns=1000, skew=3.0, m=m),
    }
    rows = {}
    for name, df in made.items():
        made[name] = df.persist()
        rows[name] = made[name].select("seq").distinct().count()
    methods = {"full": M.mine, "basic": M.mine_basic, "single": M.mine_single_node}
    for method in methods.values():  # warm up code and workers
        method(made["basket"], t(percent=8)).patterns.count()
    plan = [("basket", "1", ("full", "basic")), ("clicks", "4", ("full", "basic"))]
    plan += [("retail", p, ("full", "basic", "single") if p == "1" else ("full", "basic")) for p in ("1", "0.5")]
    plan += [("synthetic1", p, ("full", "basic", "single") if p == "0.5" else ("full", "basic")) for p in ("0.5", "0.2")]
    plan += [("synthetic2", p, ("full", "basic", "single") if p == "0.5" else ("full", "basic")) for p in ("0.5", "0.2")]
    seconds, answers, phases, ratios = {}, {}, {}, {}
    for data, percent, names in plan:
        for name in names:
            label = f"{name}_{data}_{percent.replace('.', '')}pct"
            began = time.monotonic()
            result = methods[name](made[data], t(percent=percent))
            answers[label] = result.patterns.count()
            seconds[label] = round(time.monotonic() - began, 2)
            phases[label] = result.seconds
            if name != "full":
                ratios[f"{name}_over_full_{data}_{percent}pct"] = round(seconds[label] / seconds[f"full_{data}_{percent.replace('.', '')}pct"], 2)
    began = time.monotonic()
    answers["level_wise_basket_2pct"] = mine_level_wise(made["basket"], t(percent=2)).count()
    seconds["level_wise_basket_2pct"] = round(time.monotonic() - began, 2)
    found = {f"{d}_{p}pct": {k: metrics.counters(made[d], t(percent=p), **o) for k, o in (("full", {}), ("basic", {"prune_items": False, "prune_candidates": False}))} for d, p in (("retail", "1"), ("synthetic2", "0.5"))}
    out = {
        "metric": "high-utility sequence mining, total of headline queries",
        "value": round(sum(seconds.values()), 2),
        "unit": "sec",
        "queries": seconds,
        "sf": sf,
        "answers": answers,
        "sequences": rows,
        "ratios": ratios,
        "phases": phases,
        "counters": found,
        "sequences_per_second": {f"{d}_{p}pct": round(rows[d] / seconds[f"full_{d}_{p.replace('.', '')}pct"]) for d, p, _ in plan},
    }
    print(json.dumps(out))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
