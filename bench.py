"""Headline queries, timed on one machine: prints one JSON line.

``BENCH_SF_DIR`` names the tables (default ``/root/testdata/sf0.1``), ``BENCH_CPUS`` the cores.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from propbounds.operators import bounds as B  # noqa: E402
from propbounds.operators import outliers  # noqa: E402
from propbounds.operators.nested import mine_nested_bounds  # noqa: E402
from propbounds.plans.shipping import make_importable  # noqa: E402
from propbounds.sources.kbs import load_kb  # noqa: E402
from propbounds import registry  # noqa: E402

#: Runs of which the compared queries report the average; nested ones run once.
AVERAGED = 3


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    make_importable(spark)
    named = registry.queries()
    queries = {
        # Type with equality axioms: both variants from triples to bounds, and mining without the filter
        # and its statistics.
        "part_parallel": lambda: B.mine(load_kb(spark, sf_dir, "part"), "Part"),
        "part_parallel_nofilter": lambda: B.mine(load_kb(spark, sf_dir, "part"), "Part", outliers=outliers.NoFilter()),
        "part_nested": lambda: mine_nested_bounds(load_kb(spark, sf_dir, "part"), "Part"),
        # Type without axioms.
        "order_parallel": lambda: B.mine(load_kb(spark, sf_dir, "order"), "Order"),
        "order_parallel_nofilter": lambda: B.mine(load_kb(spark, sf_dir, "order"), "Order", outliers=outliers.NoFilter()),
        "order_nested": lambda: mine_nested_bounds(load_kb(spark, sf_dir, "order"), "Order"),
        **{
            name: (lambda q=named[name]: q(spark, sf_dir))
            for name in (
                "mine_all", "unqualified_commerce", "cliques_star_part", "cliques_minlabel_part", "validate_all_part",
                "quality_part", "mine_document", "mine_user", "kb_profile_commerce",
            )
        },
    }
    queries["part_parallel"]().write.format("noop").mode("overwrite").save()  # compiles the common paths
    seconds = {name: [] for name in queries}
    compared = [name for name in queries if name.startswith(("part_parallel", "order_parallel"))]
    others = [name for name in queries if name not in compared]
    # What is compared runs in turn, so that a slow moment of the machine does not fall on one of them.
    for name in [*compared * AVERAGED, *others, *(n for n in others if not n.endswith("nested"))]:
        began = time.perf_counter()
        queries[name]().write.format("noop").mode("overwrite").save()
        seconds[name].append(time.perf_counter() - began)
    seconds = {name: round(sum(s) / len(s) if name in compared else min(s), 3) for name, s in seconds.items()}
    out = {
        "metric": "headline queries, total of averages of compared and best of other runs",
        "value": round(sum(seconds.values()), 3),
        "unit": "sec",
        "queries": seconds,
        "sf": os.path.basename(sf_dir.rstrip("/")),
        "speedup_part": round(seconds["part_nested"] / seconds["part_parallel"], 2),
        "speedup_order": round(seconds["order_nested"] / seconds["order_parallel"], 2),
        "filter_overhead_part": round(seconds["part_parallel"] / seconds["part_parallel_nofilter"] - 1, 3),
        "filter_overhead_order": round(seconds["order_parallel"] / seconds["order_parallel_nofilter"] - 1, 3),
    }
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
