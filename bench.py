"""Seconds of the headline queries; prints one JSON line, and progress on stderr.

BENCH_RUNS (3) sets the runs of each query, of which the mean is taken.
BENCH_STUDY=1 times the level-wise miner instead: four variants on the seven expressions, mean over supports;
BENCH_KEYS and BENCH_SUPPORTS, comma-separated, choose some of them.
"""

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession

from stopseq.workloads import mining

DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "3"))
KEYS = ("re1", "re2", "re3", "re4", "re5", "re6", "re7", "re7_orders", "ex6_parts", "q2", "q_region", "fig15_counts")


def study(spark) -> None:
    """Seconds and candidates of each variant and expression, mean over supports, and patterns at each support; the ratios that the study reports."""
    from stopseq.plans import miner
    from stopseq.plans.compile import bind

    keys = [k for k in os.environ.get("BENCH_KEYS", "").split(",") if k] or mining.RES
    supports = [int(x) for x in os.environ.get("BENCH_SUPPORTS", "").split(",") if x] or mining.PERCENTS
    toi, cat, catalog = mining.load(spark, DIR, "place17")
    toi = toi.cache()
    miner.mine(toi, cat, bind(mining.EXPRESSIONS["re1"][1], catalog), "wrt_early")  # compiles and warms up
    seconds, candidates, found = {}, {}, {}
    for key in keys:
        for v in mining.FOUR:
            took = []
            for p in supports:
                for _ in range(RUNS):
                    began = time.time()
                    r = miner.mine(toi, cat, bind(mining.EXPRESSIONS[key][1], catalog), v, p, support_stop=True)
                    n = r.patterns(p).count()
                    took.append(time.time() - began)
                found[f"{key}@{p}"] = n
            seconds[f"{key}_{v}"], candidates[f"{key}_{v}"] = round(sum(took) / len(took), 2), sum(x[2] for x in r.levels)
            print(key, v, seconds[f"{key}_{v}"], candidates[f"{key}_{v}"], file=sys.stderr, flush=True)
    ratio = lambda a, b: round(seconds[a] / seconds[b], 2) if a in seconds and b in seconds else None
    ratios = {f"{k}_postponed/early_{x}": ratio(f"{k}_{x}_postponed", f"{k}_{x}_early") for k in keys for x in ("legal", "wrt")} | {"re2/re1": ratio("re2_wrt_early", "re1_wrt_early")}
    print(json.dumps({"metric": f"mean of {RUNS} runs over supports", "unit": "sec", "queries": seconds, "after_automaton": candidates, "patterns": found, "ratios": ratios, "sf": Path(DIR).name.removeprefix("sf")}))


def main() -> None:
    spark = (SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
             .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    if os.environ.get("BENCH_STUDY"):
        return study(spark)
    queries, seconds = mining.queries(), {}
    queries["re1"](spark, DIR).write.format("noop").mode("overwrite").save()  # compiles and warms up
    for key in KEYS:
        runs = []
        for _ in range(RUNS):
            began = time.time()
            queries[key](spark, DIR).write.format("noop").mode("overwrite").save()
            runs.append(time.time() - began)
        seconds[key] = round(sum(runs) / len(runs), 3)
        print(key, seconds[key], file=sys.stderr, flush=True)
    print(json.dumps({"metric": f"mean of {RUNS} runs, summed over queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(DIR).name.removeprefix("sf")}))


if __name__ == "__main__":
    main()
