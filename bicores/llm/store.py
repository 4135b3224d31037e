"""Where intermediate tables go: only the shared folder that the session names, so that a lost executor loses no state."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; where it is unset, one is set: under the warehouse, or a temporary one in local mode."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    present = context._jsc.sc().getCheckpointDir()
    if present.isDefined():
        return present.get().rstrip("/")
    if context.master.startswith("local[") or context.master == "local":
        folder = "file://" + tempfile.mkdtemp(prefix="shared-")
    else:
        folder = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    context.setCheckpointDir(folder)
    return folder


def bounded_batches(spark: SparkSession, rows: int = 1_000, size: int = 4_194_304) -> None:
    """Fewer rows and bytes at a time between Spark and Python, so that a batch of long texts stays small in a worker. Settings of the session that may change while it runs; results don't depend on them."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(size))


class Kept(dict):
    """A worker's cache of bounded size. Common keys come early and stay; after many keys that found no room it starts anew, in case the input has changed."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.spilled = most, 0

    def keep(self, key, value):
        if len(self) < self.most:
            self[key] = value
        else:
            self.spilled += 1
            if self.spilled > 4 * self.most:
                self.clear()
                self.spilled = 0
        return value


def released() -> None:
    """Hand memory that is free again back to the system: a worker lives on between tasks, and its allocators would keep it."""
    import ctypes
    import gc

    import pyarrow

    gc.collect()
    pyarrow.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def whole_groups(batches, by: list[str]):
    """Batches of rows sorted by ``by``, cut anew so that no group stands in two; a batch has as many rows as it came with, and one group more at most."""
    held: list[pd.DataFrame] = []
    for batch in batches:
        if not len(batch):
            continue
        if held and (batch[by].iloc[-1] == held[-1][by].iloc[-1]).all():
            held.append(batch)
            continue
        keys = batch[by].to_numpy()
        last = int(np.flatnonzero((keys != keys[-1]).any(axis=1))[-1]) + 1 if (keys != keys[-1]).any() else 0
        if held or last:
            yield pd.concat([*held, batch.iloc[:last]], ignore_index=True)
        held = [batch.iloc[last:]]
    if held:
        yield pd.concat(held, ignore_index=True)


def persisted(df: DataFrame) -> DataFrame:
    """Write ``df`` as a compressed table in the shared folder and return a frame that reads it: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
