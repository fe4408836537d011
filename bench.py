"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query runs once to warm up and then RUNS times, in plain and encrypted, results in hand; means count. Set-up (encryption) is
timed apart. ``value`` is the sum of the encrypted queries' seconds. client_share is what the trusted side takes of them.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from veil import metrics  # noqa: E402
from veil.ir import Col, Sum  # noqa: E402
from veil.query import Q  # noqa: E402
from veil.workloads import d19, h22, registry  # noqa: E402
from veil.workloads.tables import system  # noqa: E402

HEADLINE = ("h1", "h3", "h5", "h6", "h9", "h12", "h14", "h18", "h22", "d2", "d6", "d12")
ABLATED = ("h1", "h9")
RUNS = 3


def timed(f) -> float:
    t = time.perf_counter()
    f()
    return round(time.perf_counter() - t, 3)


def mean(run) -> tuple[float, float]:
    """(seconds, share of the trusted side) over RUNS, after one that doesn't count."""
    run().collect()
    each = [metrics.halves(run) for _ in range(RUNS)]
    return round(sum(t for t, _ in each) / RUNS, 3), round(sum(s for _, s in each) / RUNS, 3)


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    suite = h22.H | d19.D
    engine = system(spark, sf)
    setup = timed(lambda: [engine.vault.tables[t] for t in ("lineitem", "orders", "customer", "supplier", "part", "nation", "region")])
    queries, plain, share = {}, {}, {}
    for name in HEADLINE:
        q = suite[name][0]
        plain[name] = mean(lambda q=q: engine.plain(q))[0]
        queries[name], share[name] = mean(lambda q=q: engine.run(q))
    total = round(sum(queries.values()), 3)
    times = {n: round(queries[n] / max(plain[n], 1e-3), 2) for n in HEADLINE}
    average = lambda names: round(sum(times[n] for n in names) / len(names), 2)
    ablation = {}
    for name, features in registry.ABLATION.items():
        own = system(spark, sf, features=features)
        ablation[name] = round(sum(mean(lambda n=n: own.run(suite[n][0]))[0] for n in ABLATED), 3)
    balances = Q.table("customer").agg(["c_mktsegment"], s=Sum(Col("c_acctbal")))  # few rows: asymmetric set-up is slow
    asym = system(spark, sf, "asym", paillier_bits=512)
    asym_setup = timed(lambda: asym.vault.tables["customer"])
    versus = {"asym_split_512": mean(lambda: asym.run(balances))[0], "engine": mean(lambda: engine.run(balances))[0], "plain": mean(lambda: engine.plain(balances))[0], "asym_setup": asym_setup}
    print(json.dumps({
        "metric": "encrypted decision-support queries", "value": total, "unit": "sec", "queries": queries, "plain": plain, "times_plain": times,
        "mean_times_plain": average(HEADLINE), "mean_times_plain_h": average([n for n in HEADLINE if n[0] == "h"]), "mean_times_plain_d": average([n for n in HEADLINE if n[0] == "d"]),
        "client_share": share, "ablation_sec": ablation, "balances_sec": versus, "setup_sec": setup, "sf": sf,
    }))


if __name__ == "__main__":
    main()
