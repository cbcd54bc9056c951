"""Headline queries on one scale folder; prints one JSON line. BENCH_SF_DIR, BENCH_CPUS as the driver sets them."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from trusslab.graph.from_tables import GRAPHS  # noqa: E402
from trusslab.graph.layout import to_rows  # noqa: E402
from trusslab.peel.driver import Rounds, k_truss  # noqa: E402
from trusslab.plans.staging import staged  # noqa: E402
from trusslab.sources.edge_lists import drain  # noqa: E402
from trusslab.support.dispatch import KERNELS  # noqa: E402

SUPPORT = [("copart", "row_credit_join"), ("copart", "row_credit"), ("copart", "vertex_messages"), ("page_nav", "row_credit_join"), ("page_nav", "masked"), ("page_nav", "incidence"), ("page_nav", "vertex_messages")]
PEEL = [("copart", 4, {}), ("copart", 4, {"schedule": "frontier"}), ("cosupp", 4, {}), ("page_nav", 60, {})]


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    metps: dict[str, float] = {}
    graphs, sizes = {}, {}
    for name in dict.fromkeys([g for g, _ in SUPPORT] + [g for g, *_ in PEEL]):
        began = time.time()
        graphs[name] = staged(GRAPHS[name](spark, sf), name)
        times[f"build_{name}"] = round(time.time() - began, 3)
        sizes[name] = graphs[name].count()
    drain(KERNELS["row_credit_join"](graphs["page_nav"]))  # warm-up
    for name, kernel in SUPPORT:
        began = time.time()
        drain(KERNELS[kernel](graphs[name]))
        key = f"support_{kernel}_{name}"
        times[key] = round(time.time() - began, 3)
        metps[key] = round(sizes[name] / times[key] / 1e6, 4)
    for name, k, options in PEEL:
        rounds = Rounds()
        began = time.time()
        drain(k_truss(graphs[name], k, canonical=True, rounds=rounds, **options))
        key = f"ktruss{k}_{options.get('schedule', 'jacobi')}_{name}"
        times[key] = round(time.time() - began, 3)
        metps[key] = round(rounds.swept / times[key] / 1e6, 4)
    began = time.time()
    drain(to_rows(graphs["copart"]).agg(F.sum(F.size("nbrs"))))
    times["rows_layout_copart"] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "metps": metps, "edges": sizes, "sf": sf.rstrip("/").rpartition("sf")[2]}))
    spark.stop()


if __name__ == "__main__":
    main()
