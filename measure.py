"""Measured runs: every mode on the workloads at $BENCH_SF_DIR, one Markdown row each, and costs calibrated on them.

python measure.py lr:country18 gbdt:country18 mlp:device2 [--modes hybrid,gtp,mtp,dp,sp] [--workers 1,2,4,8]
"""

from __future__ import annotations

import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def main() -> None:
    from groupfit.operators import execute as E
    from groupfit.operators.learn import Boosting, Logistic, Network
    from groupfit.plans import cost as C
    from groupfit.queries import learning as L
    from groupfit.sources import frames as S

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.01"), int(os.environ.get("BENCH_CPUS", "8"))
    flags = dict(zip(sys.argv[1:], sys.argv[2:], strict=False))
    modes, workers = flags.get("--modes", "hybrid,gtp,mtp,dp,sp").split(","), [int(w) for w in flags.get("--workers", str(cpus)).split(",")]
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    kinds = {"lr": (S.click_matrix, Logistic, L.LR), "gbdt": (L.binned_matrix, Boosting, L.TREES), "mlp": (S.click_matrix, Network, L.NET)}
    measured = []
    print("| workload | mode | workers | s | place, load, epochs, final | cores busy | peak MB of a task | accuracy of the best |", flush=True)
    for name in [a for a in sys.argv[1:] if ":" in a]:
        kind, scheme = name.split(":")
        frame, learner, grid = kinds[kind]
        for p in workers:
            for mode in modes:
                began = time.perf_counter()
                f = E.fit(frame(spark, sf_dir, scheme), learner(), grid, 10, mode, p)
                best = f.best.agg((F.sum("n_right") / F.sum("n_valid")).alias("a")).first().a
                took = time.perf_counter() - began
                used = f.tasks.agg(F.sum("cpu").alias("cpu"), F.max("peak_kb").alias("kb")).first()
                phases = ", ".join(f"{f.phases[k]:.1f}" for k in ("place", "load", "epochs", "final"))
                print(f"| {name} | {mode} | {p} | {took:.1f} | {phases} | {(used.cpu or 0) / 1e6 / took / cpus:.2f} | {(used.kb or 0) / 1024:.0f} | {best:.4f} |", flush=True)
                if mode in C.SYSTEMS:
                    width = 21 if kind != "gbdt" else 5000
                    terms = {r.term: r.value for r in C.costs(C.with_parameters(f.stats, len(grid), 10, p, width, 32, 5000)).where((F.col("system") == mode) & (F.col("pattern") == learner().pattern)).collect()}
                    measured.append((terms["compute"] / p, terms["io"] / p, terms["network"] / p, terms["idle"], took / 60))
    if len(measured) >= 4:
        c = C.calibrate(measured)
        print(f"calibrated on these runs: alpha {c.alpha:.3g}, beta {c.beta:.3g}, gamma {c.gamma:.3g}, delta {c.delta:.3g} (minutes a unit)", flush=True)


if __name__ == "__main__":
    main()
