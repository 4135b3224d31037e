"""Lineage cuts: reliable checkpoints in the folder that the session names, so that lost executors lose no state."""

from __future__ import annotations

import gc
import tempfile

from pyspark.sql import DataFrame, SparkSession


def checkpoint_folder(spark: SparkSession) -> None:
    """Keeps ``spark.checkpoint.dir``; where it is unset, sets one: temporary in local mode, else under the warehouse."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isDefined():
        return
    named = context.getConf().get("spark.checkpoint.dir", None)
    local = context.master == "local" or context.master.startswith("local[")
    context.setCheckpointDir(named or ("file://" + tempfile.mkdtemp(prefix="bicores-") if local else spark.conf.get("spark.sql.warehouse.dir") + "/_checkpoints"))


def cut(df: DataFrame) -> DataFrame:
    """df, computed and stored; later plans start here."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(g):
    """The graph with its edge table computed once: scan, join and distinct don't run again for each use."""
    return g if g.kept else type(g)(cut(g.edges.select("u", "v")), True)


def unused_freed(spark: SparkSession) -> None:
    """Shuffle files of tables that nothing refers to any more go when the driver's collector has met them, which by itself it may not for half an hour."""
    gc.collect()
    spark.sparkContext._jvm.java.lang.System.gc()


def shuffles_freed(rdd) -> None:
    """Removes the shuffle files that a persisted, computed RDD was made from; lost blocks are made again by its lineage."""
    rdd._jrdd.rdd().cleanShuffleDependencies(False)
