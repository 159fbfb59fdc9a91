"""Run the experiments and print their tables: python experiments.py NAME [--sf DIR] [--view VIEW] [--cpus N]

runtime    methods on growing data, medians of three (--view order_mixed, synth_short or synth_long; --sizes 1,5,10 or rows)
counting   the vote miner against subset counting on the short synthetic data, until counting is refused
segments   stage segments on growing data, from stage metrics  theta      stage segments for falling thresholds
speedup    stage times on 2, 4, ... cores, against two         scaleup    data and cores grown together
afp        allowed false positives by threshold                accuracy   errors and interval widths by threshold
guarantee  failed runs over seeds, eps, delta, thresholds      plans      the best plan for every accuracy
patterns   number of frequent itemsets of growing data
"""

from __future__ import annotations

import argparse
import json
import os
import subprocess
import sys

from pyspark.sql import SparkSession


def session(cpus: int) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("votemine-experiments")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def stages(sf: str, view: str, cpus: int, times: int) -> dict:
    """Seconds of the two stages and in all, on so many cores and copies of the data (a process of its own)."""
    code = (
        "import json, experiments as e; from votemine.operators import costs; from votemine.workloads import growing\n"
        f"s = e.session({cpus}); tx = growing(s, {sf!r}, {view!r}, {times}); tx.count(); costs.segments(tx, 0.1)\n"
        "print('RESULT', json.dumps(costs.segments(tx, 0.1)))"
    )
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=os.path.dirname(os.path.abspath(__file__)), check=True).stdout
    rows = json.loads(next(x for x in out.splitlines() if x.startswith("RESULT"))[7:])
    one = sum(r["seconds"] for r in rows if r["segment"].startswith(("profile", "stage1"))) / cpus
    two = sum(r["seconds"] for r in rows if r["segment"].startswith("stage2")) / cpus
    return {"cpus": cpus, "times": times, "stage1": round(one, 2), "stage2": round(two, 2), "all": round(one + two, 2)}


def main() -> None:
    p = argparse.ArgumentParser(description=__doc__, formatter_class=argparse.RawDescriptionHelpFormatter)
    p.add_argument("name")
    p.add_argument("--sf", default=os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"))
    p.add_argument("--view", default="order_mixed")
    p.add_argument("--cpus", type=int, default=os.cpu_count() or 4)
    p.add_argument("--thetas", default="0.06,0.09,0.12,0.15")
    p.add_argument("--sizes", default="1,5,10")
    p.add_argument("--seeds", type=int, default=20)
    a = p.parse_args()
    if a.name in ("speedup", "scaleup"):
        cores = [c for c in (2, 4, 8, 16) if c <= a.cpus]
        rows = [stages(a.sf, a.view, c, 10 if a.name == "speedup" else 5 * c // 2) for c in cores]
        for r in rows:
            print(r if a.name == "scaleup" else r | {f"{k}_speedup": round(rows[0][k] / max(r[k], 0.01), 2) for k in ("stage1", "stage2", "all")})
        return
    spark = session(a.cpus)
    from votemine import workloads as w

    thetas, sizes = tuple(float(x) for x in a.thetas.split(",")), tuple(int(x) for x in a.sizes.split(","))
    made = {
        "runtime": lambda: w.runtime_vs_size(spark, a.sf, a.view, sizes=sizes, methods=("vote_miner", "sharded_growth", "library_growth")),
        "counting": lambda: w.runtime_vs_size(spark, a.sf, "synth_short", sizes=(20_000, 50_000, 100_000, 250_000, 1_000_000, 2_000_000), times=1, methods=("vote_miner", "powerset_counter")),
        "patterns": lambda: w.patterns_vs_size(spark, a.sf, a.view, sizes),
        "segments": lambda: w.segments_vs_size(spark, a.sf, a.view, sizes=sizes),
        "theta": lambda: w.segments_vs_theta(spark, a.sf, a.view, thetas),
        "afp": lambda: w.false_positive_table(spark, a.sf, a.view, thetas),
        "accuracy": lambda: w.accuracy_vs_theta(spark, a.sf, a.view, thetas),
        "guarantee": lambda: w.guarantee_grid(spark, a.sf, ("order_types", "order_brands"), (0.12, 0.15), (0.05, 0.1), (0.01, 0.1), range(1, a.seeds + 1)),
        "plans": lambda: w.plan_grid(spark),
    }[a.name]()
    made.show(200, truncate=False)
    spark.stop()


if __name__ == "__main__":
    main()
