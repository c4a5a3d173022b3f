"""Runs the published simulation grid (or a part of it) and prints its tables.

    python run_experiments.py [repetitions] [cpus]
"""

from __future__ import annotations

import os
import sys

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, os.environ.get("PYTHONPATH", "")])
os.environ.setdefault("OMP_NUM_THREADS", "1")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from graphsketch.operators import experiments, metrics

    reps, cpus = int(sys.argv[1]) if len(sys.argv) > 1 else 100, sys.argv[2] if len(sys.argv) > 2 else "*"
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "4g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    thin = experiments.simulate_trials(spark, {"gamma": (0.05,)}, reps)
    wide = experiments.simulate_trials(spark, {"gamma": (0.275, 0.5)}, reps, ("sketch",)).where("hypothesis = 'null'")
    done = experiments.run_trials(thin.unionAll(wide), patience=8).persist()
    table = metrics.error_table(done).toPandas().round(3)
    print("| n | d | rho | gamma | method | type-I | power | mean seconds | regressions under the null |\n|---|---|---|---|---|---|---|---|---|")
    for r in table.sort_values(["gamma", "n", "d", "method", "rho"]).itertuples():
        print(f"| {r.n} | {r.d} | {r.rho} | {r.gamma} | {r.method} | {r.type1:.2f} | {r.power:.2f} | {r.seconds:.3f} | {r.null_regressions:.0f} |")
    print()
    by_gamma = done.where("method = 'sketch' AND hypothesis = 'null' AND n = 400 AND d = 100 AND rho = 0.25").groupBy("gamma").agg(F.avg("seconds").alias("s"), F.avg("regressions").alias("r"), F.avg("vertices_visited").alias("v")).orderBy("gamma")
    print("Sketch under the null, n=400, d=100, rho=0.25, by gamma:", [(x["gamma"], round(x["s"], 3), round(x["r"], 1), round(x["v"], 1)) for x in by_gamma.collect()])


if __name__ == "__main__":
    main()
