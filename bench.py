"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.path.dirname(os.path.abspath(__file__)) + os.pathsep + os.environ.get("PYTHONPATH", "")

HEADLINE = (
    "cc_order_part", "cc_order_customer", "cc_original_copurchase_45", "cc_original_copurchase", "cc_auto_rho_copurchase", "cc_event_chain", "cc_page_link", "cc_no_balance_copurchase_45", "cc_balance_no_exclude_copurchase_45",
    "baseline_agnostic_copurchase_45", "baseline_star_mapreduce_copurchase_45", "baseline_linear_algebra_copurchase_45", "op_component_size", "op_rebalanced_forest",
)


def main() -> None:
    from ccengine import CCConf, connected_components
    from ccengine.operators.baselines import BASELINES, processor_agnostic
    from ccengine.plans.checkpoints import cut
    from ccengine.queries import QUERIES
    from ccengine.sources.rmat import rmat

    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    QUERIES["cc_bulk_discount"](spark, sf).count()  # starts workers and compiles

    def timed(run) -> float:
        began = time.time()
        run().write.format("noop").mode("overwrite").save()
        return round(time.time() - began, 3)

    took = {}
    for name in HEADLINE:
        took[name] = timed(lambda name=name: QUERIES[name](spark, sf))
        print(name, took[name], file=sys.stderr, flush=True)
    ratios = {}
    for scale in map(int, os.environ.get("BENCH_SCALES", "14,16,18").split(",")):
        # The same graph and the same eight owners for the method and those it is compared with.
        graph = cut(rmat(spark, scale).repartition(int(cpus)))
        for name, run in (
            ("method", lambda: connected_components(graph, conf=CCConf(rho=8)).components), ("auto", lambda: connected_components(graph).components),
            ("agnostic", lambda: processor_agnostic(graph).components), ("star_mapreduce", lambda: BASELINES["star_mapreduce"](graph)),
        ):
            took[f"rmat_{scale}_{name}"] = timed(run)
            print(f"rmat_{scale}_{name}", took[f"rmat_{scale}_{name}"], file=sys.stderr, flush=True)
        ratios |= {f"rmat_{scale}_{name}_over_method": round(took[f"rmat_{scale}_{name}"] / took[f"rmat_{scale}_method"], 2) for name in ("agnostic", "star_mapreduce")}
    graph = rmat(spark, 14)
    sent = {n: connected_components(graph, conf=CCConf(rho=8, **c)).metrics.agg(F.sum("sent")).first()[0] for n, c in (("original", {}), ("plain", {"rebalance": "never", "pre_reduce": "uf", "exclude_unchanged": False}))}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf, "speedups": ratios, "edges_sent_rmat_14": sent}))
    spark.stop()


if __name__ == "__main__":
    main()
