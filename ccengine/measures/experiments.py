"""The experiments, over the given tables and synthetic graphs. Each gives rows of plain values.

    python -m ccengine.measures.experiments traffic /root/testdata/sf0.01
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import threading
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.measures import runs, theory
from ccengine.operators.baselines import BASELINES, initially_balanced, processor_agnostic
from ccengine.operators.components import CCResult, connected_components
from ccengine.plans.checkpoints import cut
from ccengine.plans.conf import VARIANTS, CCConf
from ccengine.sources.builders import GRAPHS
from ccengine.sources.rmat import rmat

LOAD, TRAFFIC, MEMORY = ("no_balance", "balance_initial", "original"), ("no_balance_no_exclude", "balance_no_exclude", "original"), ("no_balance_no_discard", "balance_no_discard", "original")


def _timed(edges: DataFrame, conf: CCConf) -> tuple[CCResult, float]:
    began = time.time()
    result = connected_components(edges, conf=conf)
    result.components.write.format("noop").mode("overwrite").save()
    return result, time.time() - began


def _variant(name: str, rho: int) -> CCConf:
    return CCConf(**({"rho": rho} | VARIANTS[name]))


def load_balance(edges: DataFrame, rho: int = 10) -> list[dict]:
    """Idle share of the busiest owner's colleagues, imbalance and time, without, with initial and with full rebalancing."""
    out = []
    for name in LOAD:
        result, seconds = _timed(edges, _variant(name, rho))
        worst = runs.imbalance(result.metrics).agg(F.max("sent_ratio").alias("s"), F.max("received_ratio").alias("r")).first()
        idle = runs.idle_share(result.metrics).agg(F.max("idle").alias("i")).first()
        steps = result.metrics.agg(*(F.sum(f"{s}_ms").alias(s) for s in runs.STEPS)).first().asDict()
        waited = runs.communication(result.metrics).first().asDict()
        out.append({"variant": name, "seconds": seconds, "rounds": result.rounds, "sent_ratio": worst.s, "received_ratio": worst.r, "most_idle": idle.i, **{f"{k}_edges": v for k, v in waited.items()}, **{f"{k}_ms": v for k, v in steps.items()}})
    return out


def traffic(edges: DataFrame, rho: int = 10) -> list[dict]:
    """Edges sent in each round in the three versions."""
    return [{"variant": name, "round": r["round"], "sent": r.sent} for name in TRAFFIC for r in runs.rounds(connected_components(edges, conf=_variant(name, rho)).metrics).orderBy("round").collect()]


def memory(edges: DataFrame, rho: int = 10) -> list[dict]:
    """Foreign pointers held in each round in the three versions: over all owners, and of the owner with the most."""
    out = []
    for name in MEMORY:
        held = runs.outer_edges(connected_components(edges, conf=_variant(name, rho)).metrics)
        out += [{"variant": name, "round": r["round"], "held": r.held, "most": r.most} for r in held.groupBy("round").agg(F.sum("outer_edges").alias("held"), F.max("outer_edges").alias("most")).orderBy("round").collect()]
    return out


def data_scalability(spark: SparkSession, scales: tuple[int, ...] = (10, 12, 14, 16, 18, 20), rho: int = 8, algorithms: tuple[str, ...] = ("agnostic", "star_mapreduce")) -> list[dict]:
    """Seconds over synthetic graphs of growing size, with the slope in logarithms for each algorithm."""
    out = []
    for name in ("original", *algorithms):
        _run(name, rmat(spark, 8), rho).count()  # starts workers and compiles
        took = []
        for scale in scales:
            edges = cut(rmat(spark, scale))
            began = time.time()
            _run(name, edges, rho).write.format("noop").mode("overwrite").save()
            took.append(time.time() - began)
        out += [{"algorithm": name, "scale": s, "seconds": t} for s, t in zip(scales, took)]
        out.append({"algorithm": name, "slope": runs.loglog_slope([2.0**s for s in scales], took)})
    return out


def owner_scalability(edges: DataFrame, owners: tuple[int, ...] = (1, 2, 4, 8, 10)) -> list[dict]:
    """Seconds by number of owners; the number of cores is the session's."""
    took = [_timed(edges, CCConf(rho=rho))[1] for rho in owners]
    return [{"rho": r, "seconds": t} for r, t in zip(owners, took)] + [{"slope": runs.loglog_slope(list(map(float, owners)), took)}]


def core_scalability(cores: tuple[int, ...] = (1, 2, 4, 8), scale: int = 16, rho: int = 8, names: tuple[str, ...] = ("original", "agnostic", "star_mapreduce")) -> list[dict]:
    """Seconds by number of cores, each in a process of its own, with the slope in logarithms; the same owners throughout."""
    out = []
    for name in names:
        took = []
        for k in cores:
            done = subprocess.run([sys.executable, "-m", "ccengine.measures.experiments", "one", str(k), str(scale), str(rho), name], capture_output=True, text=True, check=True, timeout=900)
            took.append(json.loads(done.stdout.splitlines()[-1])["seconds"])
        out += [{"algorithm": name, "cores": k, "seconds": t} for k, t in zip(cores, took)]
        out.append({"algorithm": name, "slope": runs.loglog_slope(list(map(float, cores)), took)})
    return out


def _run(name: str, edges: DataFrame, rho: int) -> DataFrame:
    if name == "original":
        return connected_components(edges, conf=CCConf(rho=rho)).components
    if name == "agnostic":
        return processor_agnostic(edges, CCConf(rho=rho)).components
    if name == "initial_balance":
        return initially_balanced(edges, CCConf(rho=rho)).components
    return BASELINES[name](edges)


def one(cores: str, scale: str, rho: str, name: str) -> dict:
    """One run in a session of so many cores, after one that warms it up."""
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "6g").getOrCreate()
    _run(name, rmat(spark, 8), int(rho)).count()
    edges = cut(rmat(spark, int(scale)).repartition(8))
    began = time.time()
    _run(name, edges, int(rho)).write.format("noop").mode("overwrite").save()
    return {"seconds": time.time() - began}


class Sampler:
    """Peak memory of this session's Python workers, all together and the largest, and of the JVM's heap, while a block runs. Linux only."""

    def __init__(self, spark: SparkSession, every: float = 0.05):
        self.runtime, self.every = spark._jvm.java.lang.Runtime.getRuntime(), every
        self.jvm = int(spark._jvm.java.lang.ProcessHandle.current().pid())
        self.workers = self.largest = self.heap = 0

    def _look(self) -> None:
        parent, size = {}, {}
        for name in os.listdir("/proc"):
            if name.isdigit():
                try:
                    with open(f"/proc/{name}/stat") as stat, open(f"/proc/{name}/statm") as statm:
                        parent[int(name)], size[int(name)] = int(stat.read().rsplit(")", 1)[1].split()[1]), int(statm.read().split()[2 - 1]) * 4096
                except (OSError, IndexError, ValueError):
                    continue
        mine, more = {self.jvm}, True
        while more:
            more = {p for p, q in parent.items() if q in mine} - mine
            mine |= more
        held = [size[p] for p in mine - {self.jvm} if p in size] or [0]
        self.workers, self.largest = max(self.workers, sum(held)), max(self.largest, max(held))
        self.heap = max(self.heap, self.runtime.totalMemory() - self.runtime.freeMemory())

    def __enter__(self):
        self.runtime.gc()
        self.on = True

        def watch():
            while self.on:
                self._look()
                time.sleep(self.every)

        self.thread = threading.Thread(target=watch, daemon=True)
        self.thread.start()
        return self

    def __exit__(self, *_):
        self.on = False
        self.thread.join()

    def row(self) -> dict:
        return {"workers_mb": self.workers >> 20, "largest_worker_mb": self.largest >> 20, "heap_mb": self.heap >> 20}


def all_memory(edges: DataFrame, rho: int = 8, names: tuple[str, ...] = ("original", *BASELINES)) -> list[dict]:
    """Seconds and peak memory of every family on one graph."""
    out = []
    for name in names:
        with Sampler(edges.sparkSession) as watched:
            began = time.time()
            _run(name, edges, rho).write.format("noop").mode("overwrite").save()
            seconds = time.time() - began
        out.append({"algorithm": name, "seconds": seconds, **watched.row()})
    return out


def capacity_within(spark: SparkSession, bound_mb: int, scales: tuple[int, ...] = (12, 14, 16, 18), rho: int = 8, names: tuple[str, ...] = ("original", "sequential", "external", "shared_memory")) -> list[dict]:
    """The largest synthetic graph that each algorithm handles with no Python worker beyond bound_mb over an idle one."""
    with Sampler(spark) as idle:
        connected_components(rmat(spark, 4)).components.count()
    out = []
    for name in names:
        seen = []
        for scale in scales:
            edges = cut(rmat(spark, scale).repartition(8))
            with Sampler(spark) as watched:
                _run(name, edges, rho).write.format("noop").mode("overwrite").save()
            seen.append((scale, (watched.largest - idle.largest) >> 20 <= bound_mb))
        out.append({"algorithm": name, "largest_scale": runs.capacity(seen)})
    return out


def algorithms(edges: DataFrame) -> list[dict]:
    """Seconds and components of every algorithm on one graph."""
    out = []
    for name in ("original", *BASELINES):
        began = time.time()
        df = connected_components(edges).components if name == "original" else BASELINES[name](edges)
        found = df.agg(F.count_distinct("component").alias("c"), F.count(F.lit(1)).alias("n")).first()
        out.append({"algorithm": name, "seconds": time.time() - began, "vertices": found.n, "components": found.c})
    return out


def peak_memory(edges: DataFrame, rho: int = 8) -> list[dict]:
    """Peak bytes of the owners' arrays for the method and its distributed relatives."""
    out = []
    for name in ("original", "no_balance_no_exclude", "no_balance_no_discard", "balance_initial"):
        m = runs.memory_profile(connected_components(edges, conf=_variant(name, rho)).metrics).first()
        out.append({"variant": name, "mean": m.mean, "least": m.least, "most": m.most})
    return out


def theory_check(edges: DataFrame, owners: tuple[int, ...] = (2, 4, 8, 16)) -> list[dict]:
    """Children, converged traffic and memory rows with their bounds."""
    count = edges.count()
    components = cut(connected_components(edges).components)
    return [theory.bound_report(components, count, rho) for rho in owners]


ON_GRAPHS = {"load_balance": load_balance, "traffic": traffic, "memory": memory, "owner_scalability": owner_scalability, "algorithms": algorithms, "peak_memory": peak_memory, "all_memory": all_memory, "theory": theory_check}


def main(name: str, *rest: str) -> None:
    """one cores scale rho algorithm | core_scalability | data_scalability | an experiment of ON_GRAPHS with a folder of tables and a graph, or rmat and a scale."""
    if name == "one":
        return print(json.dumps(one(*rest)))
    if name == "core_scalability":
        return [print(json.dumps(row)) for row in core_scalability()]
    spark = SparkSession.builder.config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").getOrCreate()
    if name == "data_scalability":
        rows = data_scalability(spark, tuple(map(int, rest)) or (10, 12, 14, 16, 18, 20))
    else:
        place, graph = rest[0], rest[1] if len(rest) > 1 else "copurchase_45"
        edges = rmat(spark, int(graph)).repartition(8) if place == "rmat" else GRAPHS[graph].edges(spark, place)
        rows = ON_GRAPHS[name](cut(edges))
    for row in rows:
        print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:])
