"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus) if cpus.isdigit() else 16)).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from grovespan.api import as_twig, edge_distances, load_tree, match
    from grovespan.kernel.engine import kernel_counters
    from grovespan.plans.enumerate import twigs
    from grovespan.plans.sweep import sweep
    from grovespan.sources.store import run_noop
    from grovespan.workloads.registry import MIXED_LINES, NESTED, NESTED_PATH, queries_of

    times: dict[str, float] = {}

    def timed(name: str, make) -> None:
        began = time.time()
        run_noop(make())
        times[name] = round(time.time() - began, 3)

    orders, customers = load_tree(spark, sf, "order_tree"), load_tree(spark, sf, "customer_tree")
    timed("encode_order_tree", lambda: orders)
    orders, customers = orders.persist(), customers.persist()
    n_elements = orders.count() + customers.count()
    for name, method in (("merge", "holistic_merge"), ("index", "holistic_index"), ("split_merge", "split_merge"), ("split_index", "split_index")):
        timed(f"mixed_order_lines_{name}", lambda m=method: match(orders, MIXED_LINES, m, output="last"))
        timed(f"nested_customers_{name}", lambda m=method: match(customers, NESTED, m))
    timed("nested_path_last", lambda: match(customers, NESTED_PATH, output="last"))
    for n_or in (1, 2, 3):
        for cell in ("s01", "s5"):
            timed(f"qs{n_or}_{cell}", lambda a=n_or, b=cell: twigs(sweep(customers, queries_of(a, b)[0]), queries_of(a, b)[0], keys=False))

    # The cost measures of the cursor algorithms, on one large document as in the published setting (0.8 million elements).
    small = os.path.join(os.path.dirname(sf.rstrip("/")), "sf0.01")
    market = load_tree(spark, small if os.path.isdir(small) else sf, "market_tree").persist()
    measures: dict[str, dict] = {}
    for cell, bound in (("0.1%", 1), ("1%", 10), ("5%", 50)):
        q = as_twig(f"//market//nationnode//order[.//v<={bound}]//line[v<={bound} or (v<={2 * bound} and .//size<=5)]")
        distances = edge_distances(market, q)
        measures[cell] = {}
        for m in ("merge", "index", "split_merge", "split_index"):
            sums = [0, 0, 0]
            for part in q.decompose() if m.startswith("split") else [q]:
                r = kernel_counters(market, part, m.split("_")[-1], distances=distances).agg(F.sum("elements_scanned"), F.sum("pages_read"), F.sum("cpu_us")).first()
                sums = [a + (b or 0) for a, b in zip(sums, r)]
            measures[cell][m] = {"elements_scanned": sums[0], "pages_read": sums[1], "cpu_ms": round(sums[2] / 1000)}
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "twig_matching_total", "value": total, "unit": "sec", "queries": times, "sf": sf, "elements": n_elements, "measures": measures}))


if __name__ == "__main__":
    main()
