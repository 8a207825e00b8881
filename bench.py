"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. Session start-up is not counted.

The published sizes are grown from a base with a slight trend (m13), on which bounds matter. ``ratios`` are verified
candidates over frequent patterns from level 3 on; ``against_basic`` are times under the tighter head/tail bound over
those without a bound, both with counting arrays on run-length data. Runs that would begin after $BENCH_SECONDS are
named in ``skipped``.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import DataFrame

from rankweave.operators.matrix import regularise
from rankweave.operators.miner import mine
from rankweave.operators.scaling import scale_matrix
from rankweave.operators.support import Threshold
from rankweave.plans import registry
from rankweave.plans.session import local_session, ship_package
from rankweave.sources.matrices import matrix
from rankweave.sources.work import written

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
NAMED = ["mine_m1_ht", "mine_m2_ht", "mine_m4_ht", "mine_m9_deep", "odds_ratio_m1", "ttest_mine_m1_05"]
LIMIT = float(os.environ.get("BENCH_SECONDS", "600"))
#: Rows, columns, replicates, share of rows; the sizes at which times are reported.
ROWS = int(os.environ.get("BENCH_ROWS", "25000"))
SIZES = {
    "25k_20_4_rho20": (ROWS, 20, 4, "0.2", ("ht", "ht_array", "basic_array", "min_array")),
    "25k_20_4_rho10": (ROWS, 20, 4, "0.1", ("ht", "ht_array", "basic_array")),
    "25k_30_4_rho20": (ROWS, 30, 4, "0.2", ("ht", "ht_array", "basic_array")),
    "25k_20_10_rho20": (ROWS, 20, 10, "0.2", ("ht", "ht_array")),
}
#: The product kernel is the default; counting arrays per candidate are the competitors' common verifier.
COMPETITORS = {"ht": ("ht", "product"), "ht_array": ("ht", "array"), "min_array": ("min", "array"), "basic_array": ("none", "array")}


def main() -> None:
    spark = ship_package(local_session(CPUS, CPUS))
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    ratios: dict[str, float] = {}
    frequent: dict[str, int] = {}
    skipped: list[str] = []
    started = time.perf_counter()
    spark.range(1000).selectExpr("sum(id)").collect()
    for name in NAMED:
        began = time.perf_counter()
        registry.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)
    base = written(regularise(matrix(spark, SF_DIR, "m13")))
    grown: dict[tuple, DataFrame] = {}
    for name, (rows, columns, replicates, share, competitors) in SIZES.items():
        size = (rows, columns, replicates)
        if time.perf_counter() - started > LIMIT:
            skipped += [f"{name}_{label}" for label in competitors]
            continue
        if size not in grown:
            grown[size] = written(scale_matrix(base, *size, 1).repartition(CPUS, "row_id"))
        for label in competitors:
            if time.perf_counter() - started > LIMIT:
                skipped.append(f"{name}_{label}")
                continue
            bound, verify = COMPETITORS[label]
            began = time.perf_counter()
            result = mine(grown[size], Threshold.share(share), bound=bound, verify=verify)
            seconds[f"{name}_{label}"] = round(time.perf_counter() - began, 3)
            ratios[f"{name}_{label}"] = round(result.ratio(3), 4)
            frequent[name] = sum(r[3] for r in result.ledger_rows)
            print(name, label, seconds[f"{name}_{label}"], ratios[f"{name}_{label}"], file=sys.stderr, flush=True)
    against = {n: round(seconds[f"{n}_ht_array"] / seconds[f"{n}_basic_array"], 3) for n in SIZES if f"{n}_basic_array" in seconds}
    print(json.dumps({"metric": "mining_and_validation_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "ratios": ratios, "frequent": frequent, "against_basic": against, "skipped": skipped, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
