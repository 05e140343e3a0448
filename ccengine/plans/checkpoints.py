"""Cutting lineage in the folder that all machines of the cluster share."""

from __future__ import annotations

import tempfile
from contextlib import contextmanager

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, Observation, SparkSession


def ensure_folder(spark: SparkSession) -> None:
    """Use spark.checkpoint.dir; only a local master without that setting gets a folder of its own."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured and not sc.master.split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(configured or tempfile.mkdtemp(prefix="ccengine-checkpoints-"))


def cut(df: DataFrame) -> DataFrame:
    """Compute df once and go on from its files, which outlive any executor."""
    ensure_folder(df.sparkSession)
    return _without_estimates(df.checkpoint(eager=True))


def _without_estimates(df: DataFrame) -> DataFrame:
    """The same checkpoint without the size estimates of the plan that made it.

    A join is estimated at the product of its sides. A loop of joins over
    checkpoints would double the digits of the estimate in every round, until
    planning takes longer than the work. Partitioning and order are kept.
    """
    try:
        jvm, plan = df.sparkSession._jvm, df._jdf.queryExecution().logical()
        none = getattr(getattr(jvm.scala, "None$"), "MODULE$")
        session = df.sparkSession._jsparkSession
        bare = jvm.org.apache.spark.sql.execution.LogicalRDD(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), False, none, session, none, none)
        return DataFrame(jvm.org.apache.spark.sql.classic.Dataset.ofRows(session, bare), df.sparkSession)
    except (AttributeError, TypeError, Py4JError):  # another Spark's plan nodes: slower to plan, same rows
        return df


def cut_observed(df: DataFrame, **metrics) -> tuple[DataFrame, dict]:
    """As cut(), with aggregates of the rows taken in the same job."""
    seen = Observation()
    done = cut(df.observe(seen, *(column.alias(name) for name, column in metrics.items())))
    return done, seen.get


def _files(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()), where


def folder_names(spark: SparkSession, path: str) -> list[str]:
    """Names in a folder of any file system that Spark reads; none if it isn't there."""
    fs, where = _files(spark, path)
    return [f.getPath().getName() for f in fs.listStatus(where)] if fs.exists(where) else []


def delete_folder(spark: SparkSession, path: str) -> None:
    fs, where = _files(spark, path)
    fs.delete(where, True)


def forget(df: DataFrame) -> None:
    """Delete the files of a checkpoint that nothing reads any more."""
    plan = df._jdf.queryExecution().logical()
    if plan.getClass().getSimpleName() == "LogicalRDD" and (where := plan.rdd().getCheckpointFile()).isDefined():
        delete_folder(df.sparkSession, where.get())


@contextmanager
def fixed_plans(spark: SparkSession):
    """Plans that keep a checkpoint's partitioning: no adaptive change, no broadcast joins."""
    wanted = {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {key: spark.conf.get(key, None) for key in wanted}
    for key, value in wanted.items():
        spark.conf.set(key, value)
    try:
        yield
    finally:
        for key, value in before.items():
            spark.conf.unset(key) if value is None else spark.conf.set(key, value)
