"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``: seconds for capture and mining, I/O included.

Prints one JSON line. Every run captures its window anew, so a figure holds the pass over the
tables, the writing of the matrix and the mining; the mean of ``$BENCH_REPEATS`` runs is given.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REPEATS = int(os.environ.get("BENCH_REPEATS", "2"))


def main() -> None:
    from pyspark.sql import SparkSession

    from edgestream import workloads
    from edgestream.engine import Window
    from edgestream.session import save

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    supply = workloads.order_supply(spark, SF_DIR, 6000)
    signs = workloads.VIEWS["embed_sign"].rows(spark, SF_DIR)
    # The paper's batches of 6,000 graphs and window of 5.
    window = lambda: Window.capture(supply, 4, 5)
    took: dict[str, float] = {}
    tried: dict[str, int] = {}

    def timed(name: str, run) -> None:
        runs = []
        for _ in range(REPEATS):
            t = time.time()
            trace = run()
            runs.append(time.time() - t)
        took[name] = round(sum(runs) / len(runs), 3)
        if trace:
            tried[name] = int(trace.get("tried", 0))

    def mined(make, method: str, minsup: float, cap: int, rule: str | None = None):
        def run():
            win = make()
            found, trace = win.mine_all(method, minsup, cap)
            found = save(found, "found")
            if method != "m5":
                from edgestream import connect

                found = connect.filter_isolated(found, win.vocabulary) if rule == "isolated" else connect.filter_connected(found, win.vocabulary)
            found.write.format("noop").mode("overwrite").save()
            return trace

        return run

    mined(window, "m5", 1000, 2)()  # compile code and warm the page cache
    timed("capture", lambda: window() and None)
    for method in ("m1", "m2", "m3", "m4", "m5"):
        timed(f"{method}_supply", mined(window, method, 30, 3))
    for minsup in (60, 480, 4500):
        timed(f"m5_minsup_{minsup}", mined(window, "m5", minsup, 3))
    for n in (10, 25):
        timed(f"m5_batches_{n}", mined(lambda n=n: Window.capture(supply, n - 1, n), "m5", 0.001, 3))
    dense = lambda: Window.capture(signs)
    for method in ("m4", "m5"):
        timed(f"{method}_signs", mined(dense, method, 0.05, 3))
    value = round(sum(took.values()), 3)
    print(json.dumps({"metric": "capture_and_mine_seconds", "value": value, "unit": "sec", "queries": took, "tried": tried, "sf": os.path.basename(SF_DIR.rstrip("/")), "cpus": CPUS, "repeats": REPEATS}))


if __name__ == "__main__":
    main()
