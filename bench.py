"""Headline timings: one JSON line on stdout.

Runs at $BENCH_SF_DIR (default /root/testdata/sf0.1) on local[$BENCH_CPUS]. The one-run and two-run
approaches, the closed baselines and the positive-first route are timed on the stand-ins of the
paper's three datasets, from the same condensed table where the paper shares its prefix tree.
``python bench.py --tables`` prints the full table of supports and thresholds instead.
"""

from __future__ import annotations

import json
import os
import sys
import time

from contrast_lattice.operators import closed as C
from contrast_lattice.operators import mining as M
from contrast_lattice.operators.direct import positive_first_borders
from contrast_lattice.operators.encode import encode
from contrast_lattice.operators.joint import mine_classes, mine_generators
from contrast_lattice.plans.workloads import WORKED, WORKLOADS
from contrast_lattice.session import build_session, run_noop, timed

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session():
    return build_session("bench", spark__master=f"local[{CPUS}]", spark__ui__enabled="false", spark__sql__shuffle__partitions=CPUS, spark__driver__memory="8g", spark__ui__showConsoleProgress="false")


#: Runs of each timing, of which the median counts, after one that warms the code up.
RUNS = int(os.environ.get("BENCH_RUNS", "3"))


def seconds(make) -> float:
    """Median seconds of ``RUNS`` runs."""
    return round(timed(make, RUNS), 3)


def warm_up(spark) -> None:
    """Every timed path once on the worked example, so that no workload pays for cold code."""
    tx = WORKED.tx(spark, SF)
    enc = encode(tx, 2)
    for make in (lambda: M.mine_odds_ratio(tx, 2, 2, enc=enc), lambda: M.mine_odds_ratio(tx, 2, 2, approach="two_run", enc=enc), lambda: C.baseline_closed_conditional(tx, 2, enc=enc), lambda: C.baseline_closed_projection(tx, 2, enc=enc)):
        run_noop(make())


def headline(spark) -> dict[str, float]:
    out: dict[str, float] = {}
    warm_up(spark)
    for name, ms in (("orders_star", 0.002), ("emb_sign", 0.05), ("lineitem_attrs", 0.01)):
        w = WORKLOADS[name]
        tx = w.tx(spark, SF)
        taken = []
        for _ in range(RUNS):
            began = time.perf_counter()
            enc = encode(tx, ms)
            taken.append(time.perf_counter() - began)
        out[f"encode_{name}"] = round(sorted(taken)[RUNS // 2], 3)
        out[f"one_run_{name}"] = seconds(lambda: M.mine_odds_ratio(tx, ms, 2.5, enc=enc))
        out[f"two_run_{name}"] = seconds(lambda: M.mine_odds_ratio(tx, ms, 2.5, approach="two_run", enc=enc))
        out[f"closed_a_{name}"] = seconds(lambda: C.baseline_closed_conditional(tx, ms, enc=enc))
        out[f"closed_b_{name}"] = seconds(lambda: C.baseline_closed_projection(tx, ms, enc=enc))
    w = WORKLOADS["doc_features"]
    out["positive_first_doc_features"] = seconds(lambda: positive_first_borders(w.tx(spark, SF), w.ms, or_min=2.5))
    out["relative_risk_doc_features"] = seconds(lambda: M.mine_relative_risk(w.tx(spark, SF), w.ms, 2.5))
    w = WORKLOADS["order_baskets"]
    out["generators_order_baskets"] = seconds(lambda: mine_generators(w.tx(spark, SF), 0.01))
    w = WORKLOADS["event_userday"]
    out["classes_event_userday"] = seconds(lambda: mine_classes(w.tx(spark, SF), 0.01))
    return out


def tables(spark) -> None:
    """Support x threshold: closed patterns, generators, two-run and one-run seconds, and the closed baselines."""
    print("workload | support | OR >= | closed | generators | two-run s | one-run s | two/one | closed A s | closed B s | one/A")
    warm_up(spark)
    for name in ("orders_star", "emb_sign", "lineitem_attrs", "orders_signal", "lineitem_signal"):
        w = WORKLOADS[name]
        for ms in w.supports:
            tx = w.tx(spark, SF)
            enc = encode(tx, ms)
            a, b = seconds(lambda: C.baseline_closed_conditional(tx, ms, enc=enc)), seconds(lambda: C.baseline_closed_projection(tx, ms, enc=enc))
            for k in (2.5, 5.0, 10.0):
                one = seconds(lambda: M.mine_odds_ratio(tx, ms, k, enc=enc))
                two = seconds(lambda: M.mine_odds_ratio(tx, ms, k, approach="two_run", enc=enc))
                n = M.count_bounds(M.mine_odds_ratio(tx, ms, k, enc=enc)).first()
                print(f"{name} | {ms:g} | {k:g} | {n['n_closed']} | {n['n_generators']} | {two} | {one} | {two / one:.2f} | {a} | {b} | {one / a:.2f}", flush=True)


if __name__ == "__main__":
    spark = session()
    spark.sparkContext.setLogLevel("ERROR")
    if "--tables" in sys.argv:
        tables(spark)
    else:
        began = time.perf_counter()
        found = headline(spark)
        print(json.dumps({"metric": "headline mining queries, total", "value": round(time.perf_counter() - began, 3), "unit": "sec", "queries": found, "sf": SF.rsplit("sf", 1)[-1]}))
    spark.stop()
