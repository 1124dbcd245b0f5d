"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The headline is the published configuration (level 13, 0.0056 degrees), best of five runs with the spread of each. Beside it
are variants and baselines, and what the published figures show: growth with volume, speedups of the orders of work, shares
of phases and passes, bytes redistributed, peak memory."""

from __future__ import annotations

import json
import os
import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from skyjoin import catalogue, metrics  # noqa: E402
from skyjoin.fixtures import THETA, catalog  # noqa: E402
from skyjoin.operators import match  # noqa: E402
from skyjoin.queries.methods import CASES, ORDERS_OF_WORK, PUBLISHED, ZONES  # noqa: E402

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
HEADLINE = [*CASES, "w10_truth"]
BESIDE = [f"{name}_zones" for name in CASES]
BESIDE += ["m_match_healpix", "m_match_zone", "m_sliced", "m_overlapped", "m_two_level", "m_larger_ref", "b_interval", "b_zone_band", "b_single_cell", "m_rdd"]
RUNS, BESIDE_RUNS = 5, 1


def rounded(found: dict, digits: int = 3) -> dict:
    return {k: round(v, digits) for k, v in found.items()}


def measures(spark: SparkSession, took: dict[str, float]) -> dict:
    """What the figures show, at this size: ratios and shares."""
    sides = {c: catalog(spark, SF_DIR, c) for c in "EOL"}
    out: dict = {"options": {}, "phase_shares": {}, "interval_first_pass_share": {}, "shuffle_bytes": {}}
    for name in ("w1_self_small", "w4_small_mid", "w8_mid_large"):
        r, s = (sides[c] for c in CASES[name])
        each = {order: min(metrics.timed(lambda make=make: make(r, s, PUBLISHED)) for _ in range(2)) for order, make in ORDERS_OF_WORK.items()}
        out["options"][name] = {"sliced_over_one_pass": round(metrics.speedup(each["one_pass"], each["sliced"]), 2), "overlapped_over_sliced": round(metrics.speedup(each["sliced"], each["overlapped"]), 2)}
        phases = metrics.phase_breakdown(r, s, THETA, PUBLISHED.scheme)
        out["phase_shares"][name] = rounded({k: v / sum(phases.values()) for k, v in phases.items()})
        turns = metrics.iteration_breakdown(r, s, THETA, ZONES)
        out["interval_first_pass_share"][name] = round(turns[0] / sum(turns), 3)
        out["shuffle_bytes"][name] = metrics.shuffle_bytes(match.match_pairs(r, s, PUBLISHED.but(strategy="merge")))
    curve = metrics.volume_curve(sides["L"], lambda part: match.self_match(part, PUBLISHED))
    out["volume_curve"] = [[n, round(t, 3)] for n, t in curve]
    out["smaller_first"] = {a: round(took[b] / took[a], 2) for a, b in (("w4_small_mid", "w5_mid_small"), ("w6_small_large", "w7_large_small"), ("w8_mid_large", "w9_large_mid"))}
    out["over_interval"] = round(metrics.speedup(took["b_interval"], took["m_match_healpix"]), 2)
    out["peak_heap_mb"] = {k: v >> 20 for k, v in metrics.peak_memory(spark).items()}
    return out


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for _ in range(2):  # the first queries also start the JVM's compiler
        metrics.run(catalogue.QUERIES["w4_small_mid"](spark, SF_DIR))
    best = {name: metrics.best_of(lambda name=name: catalogue.QUERIES[name](spark, SF_DIR), RUNS if name in HEADLINE else BESIDE_RUNS) for name in HEADLINE + BESIDE}
    took = {name: b["best"] for name, b in best.items()}
    line = {
        "metric": "sum of the best times of w1 to w10 on the published cells",
        "value": round(sum(took[n] for n in HEADLINE), 3),
        "unit": "sec",
        "queries": rounded(took),
        "sf": float(Path(SF_DIR).name.removeprefix("sf") or 0),
        "spread": rounded({name: best[name]["spread"] for name in HEADLINE}),
        "measures": measures(spark, took),
    }
    print(json.dumps(line))
    spark.stop()


if __name__ == "__main__":
    main()
