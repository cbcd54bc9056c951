"""Time at the greatest k with a non-empty truss: every graph by every method, on a number of threads. Prints rows of RUNS.

usage: experiments.py SF_DIR THREADS WORKLOAD; workloads: methods, threads, ablations. Times begin after the graph is
staged and end at the noop sink; a run beyond the limit has no time.
"""

from __future__ import annotations

import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from trusslab.graph.from_tables import GRAPHS  # noqa: E402
from trusslab.measure.runs import timed  # noqa: E402
from trusslab.peel.driver import baseline_serial, k_truss  # noqa: E402
from trusslab.plans.staging import staged  # noqa: E402
from trusslab.support import row_credit  # noqa: E402

LIMIT_S = 60
#: Greatest k with a non-empty truss at sf0.01.
KMAX = {"page_nav": 8, "doc_sent": 65, "embed_cos": 3, "cosupp": 5, "page_nav1": 29, "fk_star": 2, "copart": 13}


def peel(**options):
    return lambda k: lambda e, rounds: k_truss(e, k, canonical=True, rounds=rounds, **options)


METHODS = {
    ("row_credit", "auto"): peel(kernel="auto"),
    ("row_credit", "arrays"): peel(kernel="row_credit"),
    ("row_credit", "frontier"): peel(kernel="auto", schedule="frontier"),
    ("masked", "jacobi"): peel(kernel="masked"),
    ("incidence", "jacobi"): peel(kernel="incidence"),
    ("framework", "jacobi"): peel(kernel="vertex_messages"),
    ("framework", "in_place"): peel(schedule="in_place", slices=2),
    ("serial", "one task"): lambda k: lambda e, rounds: baseline_serial(e, k, rounds),
}
ABLATIONS = {
    ("row_credit", "fused"): peel(kernel="row_credit"),
    ("row_credit", "unfused"): peel(kernel="row_credit_unfused"),
    ("row_credit", "unpacked"): peel(kernel="row_credit", packing="none"),
    ("row_credit", "core first"): peel(kernel="row_credit", prefilter="core"),
    ("row_credit_support", "late end"): lambda k: lambda e, rounds: row_credit.support_row_credit(e, early_end=False),
    ("row_credit_support", "early end"): lambda k: lambda e, rounds: row_credit.support_row_credit(e),
}
WORKLOADS = {
    "methods": (list(KMAX), METHODS),
    "threads": (["page_nav", "copart"], {x: METHODS[x] for x in [("row_credit", "auto")]}),
    "ablations": (["page_nav1", "copart"], ABLATIONS),
}


def main(sf_dir: str, threads: str, workload: str) -> None:
    spark = SparkSession.builder.master(f"local[{threads}]").config("spark.sql.shuffle.partitions", threads).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    graphs, methods = WORKLOADS[workload]
    for name in graphs:
        edges = staged(GRAPHS[name](spark, sf_dir), name)
        n = edges.count()
        timed(edges, peel(kernel="auto")(KMAX[name]), LIMIT_S)  # warm-up
        for (kernel, variant), run in methods.items():
            millis, rounds = timed(edges, run(KMAX[name]), LIMIT_S)
            row = (workload, name, kernel, variant, KMAX[name], int(threads), len(rounds.rows), n, rounds.swept or n, millis and round(millis, 1))
            print(f"    {row!r},", flush=True)
    spark.stop()


if __name__ == "__main__":
    main(*sys.argv[1:])
