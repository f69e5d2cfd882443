"""The experiments with seconds: prints one table each. BENCH_SF_DIR and BENCH_CPUS as for bench.py; names choose experiments."""

from __future__ import annotations

import os
import sys

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def experiments(spark):
    from dcmine import metrics as m
    from dcmine.experiments import orders34_fixed_space, unrestricted_customer_space
    from dcmine.plans.discover import SicConfig
    from dcmine.workloads import PRICE_PAIRS, WORKLOADS, bars_space, src

    orders, bars = src.orders_wide(spark, SF_DIR), src.daily_bars(spark, SF_DIR)
    part, customer, lineitem = (WORKLOADS[n] for n in ("part", "customer", "lineitem11"))
    wide, stock = orders34_fixed_space(), bars_space(PRICE_PAIRS, True, ("sym", "day"))
    sizes = [1_000, 2_000, 4_000, 8_000, 16_000, 32_000, 64_000, 128_000]
    return {
        "rows": lambda: m.row_scaling(orders, wide, sizes, ["o_orderkey"], baseline=False),
        "rows_baseline": lambda: m.row_scaling(orders, wide, sizes[:4], ["o_orderkey"], max_seconds=120),
        "rows_baseline_parallel": lambda: m.row_scaling(orders, wide, sizes[:4], ["o_orderkey"], max_seconds=120, tasks=int(CPUS)),
        "predicates": lambda: m.predicate_scaling(m.prefix(orders, 20_000, ["o_orderkey"]), wide, (3, 6, 9, 12, 15), tries=2),
        "phases": lambda: m.run(bars, stock, repeats=3),
        "trace": lambda: m.sampling_trace(m.prefix(part.frame(spark, SF_DIR), 4_000, ["p_partkey"]), part.space()),
        "parameters": lambda: m.parameters(part.frame(spark, SF_DIR), part.space()),
        "inverters": lambda: m.inverters(bars, stock, max_seconds=60),
        "completions": lambda: m.completions(part.frame(spark, SF_DIR), part.space()),
        "spaces": lambda: m.by_space(customer.frame(spark, SF_DIR), {"same attribute": customer.space(), "unrestricted": unrestricted_customer_space()}),
        "fds": lambda: m.fd_only(orders, wide),
        "large_copy": lambda: m.run(m.enlarged(lineitem.frame(spark, SF_DIR), 5, ("l_orderkey",)), lineitem.space(), SicConfig(max_dc_size=2, completion="witness", inverter="parallel", sample_rows=20_000, focused_max_runs=40), repeats=1),
        "heap_orders34": lambda: m.heap_ladder(spark, "orders34", SF_DIR),
        "heap_bars82": lambda: m.heap_ladder(spark, "bars82", SF_DIR),
    }


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("experiments").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    known = experiments(spark)
    for name in sys.argv[1:] or known:
        print(f"{name} ({os.path.basename(SF_DIR)})", flush=True)
        known[name]().show(40, truncate=60)


if __name__ == "__main__":
    main()
