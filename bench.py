"""Time the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Every mining run starts from the encoded relation alone (no counts, roll-ups or
partitions of an earlier run); a run before the first one warms the session up,
and the order of the methods alternates, so none has the others' warmth.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

from pyspark.sql import SparkSession  # noqa: E402

from depmine.api import MineSpec, Session  # noqa: E402
from depmine.queries import QUERIES  # noqa: E402
from depmine.sources.views import relation  # noqa: E402
from depmine.workloads import METHODS, speed_ups  # noqa: E402

TABLES = ("part", "orders", "events", "cust_geo")
PAIR = ("separate-and-conquer", "level-wise")
SINGLE = ("cube_pairs_lineitem7", "partition_stats_lineitem", "encode_lineitem", "repairs_dirty")


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    measures: dict[str, dict] = {}
    reports = []

    def run(session: Session, t: str, e: str, method: str) -> None:
        session.forget()
        _, r = METHODS[method](session, MineSpec.of(e, time_limit=60))
        key = f"{method.replace(' ', '_')}_{t}_{e}"
        times[key] = round(r.seconds, 2)
        measures[key] = {"deps": r.n_deps, "calculations": r.calculations, "bound": r.calc_lower_bound, "jobs": r.spark_jobs, "complete": r.complete, "phases": {k: round(v, 2) for k, v in r.phases.items()}}
        r.algorithm = f"{method} {t}"
        reports.append(r)

    turn = 0
    for t in TABLES:
        session = Session(relation(spark, sf_dir, t))
        times[f"encode_{t}"] = round(session.encode_seconds, 2)
        if not turn:
            for method in PAIR:
                METHODS[method](session, MineSpec.of("0.02"))
        for e in ("0.01", "0.05"):
            for method in PAIR if turn % 2 else PAIR[::-1]:
                run(session, t, e, method)
            turn += 1
        if t == "cust_geo":
            for method in ("separate-and-conquer serial", "random walk"):
                run(session, t, "0.05", method)
        session.close()
    session = Session(relation(spark, sf_dir, "lineitem8"))
    times["encode_lineitem8"] = round(session.encode_seconds, 2)
    for method in PAIR:
        run(session, "lineitem8", "0.01", method)
    for k in (10, 1000, 10_000):
        session.forget()
        _, r = session.mine(MineSpec.of("0.01", sample_size=k, sample_from=0, time_limit=90))
        times[f"mine_lineitem8_sample_{k}"] = round(r.seconds, 2)
        measures[f"mine_lineitem8_sample_{k}"] = {"deps": r.n_deps, "calculations": r.calculations, "estimates": r.estimates, "bound": r.calc_lower_bound, "jobs": r.spark_jobs, "complete": r.complete, "phases": {k: round(v, 2) for k, v in r.phases.items()}}
    session.close()
    for name in SINGLE:
        began = time.time()
        QUERIES[name](spark, sf_dir).count()
        times[name] = round(time.time() - began, 2)
    gains = {k: round(v, 2) for k, v in speed_ups([r for r in reports if r.algorithm.startswith(PAIR) and "serial" not in r.algorithm]).items()}
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "speed_ups": gains, "measures": measures, "sf": sf_dir.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
