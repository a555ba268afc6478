"""Headline queries at BENCH_SF_DIR on local[BENCH_CPUS]; prints one JSON line.

Each pipeline's scoring table is read, joined, dealt to all cores and cached once outside the timings, so that a time is a query's own: T is scanned from
memory, encoded and scored into the noop sink.  Times are the median of two runs after one to warm up; a run is cancelled after LIMIT_S seconds, and
then its time is a lower bound (its name is in ``over``); ``refused``: CASEs of more branches than the library writes.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession

from encplan.baselines.inference import predict_arrow_udf, predict_external, predict_row_udf
from encplan.measures.metrics import exec_time, over
from encplan.operators.translate import CASE_LIMIT, to_dataframe, written_branches
from encplan.plans import cost as C
from encplan.plans import select as S
from encplan.session import tune
from encplan.workloads import pipelines as P

LIMIT_S = 30.0
NAMES = ("w0", "w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8")


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.log.level", "OFF")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    tune(spark)
    times: dict[str, float] = {}
    ratios: dict[str, float] = {}
    late: list[str] = []
    refused: list[str] = []

    def run(name: str, frame, runs: int = 2) -> float:
        seconds = statistics.median(exec_time(frame, runs, LIMIT_S))
        times[name] = seconds
        if over(seconds, LIMIT_S):
            late.append(name)
        return seconds

    # the cost model's constants are measured on this machine, once
    began = time.perf_counter()
    stats = C.profile(spark, (50_000, 200_000, 600_000), (4, 64, 512), runs=2).collect()
    times["calibrate"] = time.perf_counter() - began
    calibrated = C.Analytic.calibrated(stats, 1e6)
    learned = C.Learned.fit(spark.createDataFrame(stats, C.PROFILE_SCHEMA), 1e6)
    errors = [max(e / r.seconds, r.seconds / e) for r, e in zip(stats, learned.predict(C.np.array([C.features(r.rows, r.entries, r.n_keys, r.m, r.key_bytes, r.algo == "case", r.work) for r in stats])), strict=True)]
    ratios["learned_median_q_error"] = statistics.median(errors)

    for name in NAMES:
        began = time.perf_counter()
        df, graph = P.pipeline(spark, sf, name)
        times[f"fit_{name}"] = time.perf_counter() - began
        if name == "w8":
            graph = graph.folded()  # 162 features: unfolded it has some 1,500 outputs
        df = df.repartition(int(cpus)).persist()
        rows = df.count()
        p = calibrated.at(rows).problem(graph)
        began = time.perf_counter()
        chosen = S.adaptive(p)
        times[f"choose_{name}"] = time.perf_counter() - began
        plans = {"case": S.fixed(p, "case"), "separate": S.fixed(p, "separate"), "adaptive": chosen, "local": S.local_only(p), "fixed_constants": S.adaptive(C.Analytic(float(rows)).problem(graph)), "learned": S.adaptive(C.Learned(learned.coefficients, float(rows)).problem(graph))}
        if name in ("w1", "w2", "w4"):
            plans["dp"] = S.by_group(p)
        for strategy, plan in plans.items():
            # a plan of the same groups was timed already
            same = next((k for k in plans if f"{k}_{name}" in times and sorted((g.members, g.approach) for g in plans[k].groups) == sorted((g.members, g.approach) for g in plan.groups)), None)
            if written_branches(e for e in graph.encoders if any(g.approach == "case" and e.name in g.members for g in plan.groups)) > CASE_LIMIT:
                refused.append(f"{strategy}_{name}")
            elif same:
                times[f"{strategy}_{name}"] = times[f"{same}_{name}"]
            else:
                run(f"{strategy}_{name}", to_dataframe(df, graph, plan))
        if name != "w8":
            folded = graph.folded()
            run(f"folded_{name}", to_dataframe(df, folded, S.adaptive(calibrated.at(rows).problem(folded))))
        ours = times[f"adaptive_{name}"]
        ratios[f"best_fixed_over_adaptive_{name}"] = min(times.get(f"case_{name}", LIMIT_S), times[f"separate_{name}"]) / ours
        if f"case_{name}" in times:
            ratios[f"case_over_separate_{name}"] = times[f"case_{name}"] / times[f"separate_{name}"]
        if f"dp_{name}" in times:
            ratios[f"separate_over_dp_{name}"] = times[f"separate_{name}"] / times[f"dp_{name}"]
        if name in ("w0", "w1", "w4"):
            for k, f in (("row_udf", predict_row_udf), ("arrow_udf", predict_arrow_udf)):
                ratios[f"{k}_over_adaptive_{name}"] = run(f"{k}_{name}", f(df, graph)) / ours
            seconds = [sum(predict_external(df, graph)[1].values()) for _ in range(2)]
            times[f"external_{name}"] = min(seconds)
            ratios[f"external_over_adaptive_{name}"] = min(seconds) / ours
        ratios[f"rows_per_second_{name}"] = rows / ours
        df.unpersist()
    total = sum(v for k, v in times.items() if k.startswith("adaptive_"))
    print(json.dumps({"metric": "scoring_adaptive_total", "value": round(total, 4), "unit": "sec", "queries": {k: round(v, 4) for k, v in times.items()}, "ratios": {k: round(v, 3) for k, v in ratios.items()}, "over": late, "refused": refused, "sf": sf}))
    spark.stop()


if __name__ == "__main__":
    main()
