"""Run times by support, parts and rows, as tables: ``python experiments.py [grid rows business]`` over $BENCH_SF_DIR."""

from __future__ import annotations

import os
import sys

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, os.environ.get("PYTHONPATH", "")])
sys.path.insert(0, ROOT)

from lodecube.catalog.mining import parted  # noqa: E402
from lodecube.mining import measures  # noqa: E402
from lodecube.mining.distributed import mine_distributed, split_round_robin  # noqa: E402
from lodecube.mining.miner import mine_itemsets  # noqa: E402
from lodecube.sources.tables import DOC10, STAR15, doc_profile  # noqa: E402

SHARES, PARTS, FACTORS, BUSINESS = ("55%", "12%", "3%"), (1, 2, 4, 8), (1, 100, 1000), ("10%", "6%", "4%")


def table(head: list[str], rows: list[list]) -> None:
    print("| " + " | ".join(head) + " |\n|" + "-|" * len(head))
    for row in rows:
        print("| " + " | ".join(f"{v:.2f}" if isinstance(v, float) else str(v) for v in row) + " |", flush=True)
    print(flush=True)


def grid(spark: SparkSession, sf: str) -> None:
    """Seconds by support and number of parts, the speed-up against one part, and the ratio to ideal scaling."""
    rows = []
    for share in SHARES:
        seconds, found = {}, set()
        for n in PARTS:
            parts = split_round_robin(doc_profile(spark, sf), n, key=list(DOC10))
            seconds[n], k = measures.timed(lambda parts=parts: mine_distributed(parts, DOC10, share))
            found.add(k)
        faster, ratio = measures.speedup(seconds), measures.ratio_to_ideal(seconds)
        assert len(found) == 1, "parts change a result"
        rows += [[share, n, found.copy().pop(), seconds[n], faster[n], ratio[n]] for n in PARTS]
    table(["support", "parts", "itemsets", "seconds", "speed-up", "times ideal"], rows)


def row_scaling(spark: SparkSession, sf: str) -> None:
    """Seconds of the undivided search at 6 % over the rows 1, 100 and 1000 times."""
    one, rows = doc_profile(spark, sf), []
    n = one.count()
    for factor in FACTORS:
        seconds, found = measures.timed(lambda factor=factor: mine_itemsets(measures.inflate(one, factor), DOC10, "6%"))
        rows.append([factor, factor * n, found, seconds])
    table(["factor", "rows", "itemsets", "seconds"], rows)


def business(spark: SparkSession, sf: str) -> None:
    """Seconds of the 15 attributes in 11 parts, without a bound on size."""
    rows = []
    for share in BUSINESS:
        seconds, found = measures.timed(lambda share=share: mine_distributed(parted(spark, sf, 11, STAR15), STAR15, share))
        rows.append([share, found, seconds])
    table(["support", "itemsets", "seconds"], rows)


def main() -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    sf, known = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), {"grid": grid, "rows": row_scaling, "business": business}
    measures.timed(lambda: mine_itemsets(doc_profile(spark, sf), DOC10, "55%"))  # compiles what all runs share
    for name in sys.argv[1:] or known:
        print(f"{name}, {os.path.basename(sf)}", flush=True)
        known[name](spark, sf)


if __name__ == "__main__":
    main()
