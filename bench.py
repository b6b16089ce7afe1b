"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from terrajoin.fixtures import points
    from terrajoin.operators.join import overlap_join
    from terrajoin.operators.neighbours import all_nn, grouped_nn
    from terrajoin.plans.diagram import diagram
    from terrajoin.points import PointSet

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(4 * int(cpus)))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    orders = points(spark, sf_dir, "U-ord").df
    p, q = PointSet(orders.where("id % 2 = 0")), PointSet(orders.where("id % 2 = 1"))
    one = lambda c: points(spark, sf_dir, c)
    part = lambda k, rest: PointSet(orders.where(f"id % {k} {rest} 0"))
    kw = {"distinct_places": True}
    queries = {
        "join_lazy_halves": lambda: overlap_join(p, q, "lazy", **kw),
        "join_partial_halves": lambda: overlap_join(p, q, "partial", **kw),
        "join_full_halves": lambda: overlap_join(p, q, "full", **kw),
        "regions_lazy_halves": lambda: overlap_join(p, q, "lazy", what="regions", **kw),
        "join_lazy_purchase_signup": lambda: overlap_join(one("E-signup"), one("E-purchase"), **kw),
        "join_lazy_1_to_4": lambda: overlap_join(part(5, "<>"), part(5, "="), "lazy", **kw),
        "join_lazy_4_to_1": lambda: overlap_join(part(5, "="), part(5, "<>"), "lazy", **kw),
        "join_lazy_1_to_100": lambda: overlap_join(part(101, "<>"), part(101, "="), "lazy", **kw),
        "join_full_1_to_100": lambda: overlap_join(part(101, "<>"), part(101, "="), "full", **kw),
        "diagram_orders": lambda: diagram(one("U-ord")),
        "all_nn_orders_suppliers": lambda: all_nn(one("U-ord"), one("U-supp")),
        "grouped_nn_orders": lambda: grouped_nn(one("U-ord"), one("U-supp"), one("U-cust")),
    }
    queries["join_lazy_halves"]().agg(F.count("*")).collect()  # compiles code, starts workers
    seconds, rows = {}, {}
    for name, f in queries.items():
        began = time.time()
        rows[name] = f().agg(F.count("*")).first()[0]
        seconds[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total wall time of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "rows": rows, "sf": Path(sf_dir).name.removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
