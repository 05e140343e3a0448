"""Rounds kept in a shared folder, so that a run can go on after its driver is lost."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.plans.checkpoints import delete_folder, folder_names
from ccengine.sources.tables import write_state

#: Rows of a round that aren't kept with it: the archive has a folder of its own.
_COUNTER, _ARCHIVE = 3, 4


class RoundStore:
    """path/layer-k (archives), path/round-k (the last two), path/counters/round-k, and path/manifest/k, written last.

    A store belongs to one graph and one setting; resume() refuses others'
    settings. Rounds hold local roots and messages only.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def layer(self, number: int, rows: DataFrame) -> None:
        write_state(rows, f"{self.path}/layer-{number}")

    def keep(self, number: int, rho: int, conf, out: DataFrame, seen: dict) -> None:
        out.where(F.col("kind") != _ARCHIVE).write.mode("overwrite").parquet(f"{self.path}/round-{number}")
        counters = out.where(F.col("kind") == _COUNTER).select(F.lit(number).alias("round"), "pid", "stats")
        counters.write.mode("overwrite").parquet(f"{self.path}/counters/round-{number}")
        told = json.dumps({"rho": rho, "conf": self._name(conf), "seen": seen})
        self.spark.createDataFrame([(told,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/manifest/{number}")
        if number >= 2:
            delete_folder(self.spark, f"{self.path}/round-{number - 2}")

    def last(self) -> int | None:
        """The last round that is whole."""
        done = [int(n) for n in folder_names(self.spark, f"{self.path}/manifest") if n.isdigit() and "_SUCCESS" in folder_names(self.spark, f"{self.path}/manifest/{n}")]
        return max(done, default=None)

    def resume(self, conf) -> tuple | None:
        """(round, rho, archives, out, seen) of the last whole round, or nothing."""
        number = self.last()
        if number is None:
            return None
        told = json.loads(self.spark.read.text(f"{self.path}/manifest/{number}").first()[0])
        if told["conf"] != self._name(conf):
            raise ValueError("the store holds rounds of other settings")
        # A layer of a round that isn't whole is written anew with it.
        numbers = sorted(int(n[6:]) for n in folder_names(self.spark, self.path) if n.startswith("layer-"))
        layers = [self.spark.read.schema("v bigint, a bigint, pid int").parquet(f"{self.path}/layer-{k}").select("pid", "v", "a") for k in numbers if k <= number]
        return number, told["rho"], layers, self.spark.read.parquet(f"{self.path}/round-{number}"), told["seen"]

    def counters(self) -> DataFrame:
        """A row for each owner and round, of all rounds so far."""
        rows = self.spark.read.parquet(*(f"{self.path}/counters/round-{k}" for k in range(self.last() + 1)))
        names = ("sent", "received", "changed", "outer_edges", "inner_rows", "children", "began_ms", "busy_ms", "find_ms", "balance_ms", "pick_ms", "peak_bytes")
        return rows.select("round", "pid", *(F.col("stats")[name].alias(name) for name in names))

    @staticmethod
    def _name(conf) -> str:
        return repr(conf.but(max_rounds=1))
