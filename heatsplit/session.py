"""Session defaults for tests and benches, and staging of intermediate tables."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession


def local_session(cores: int | str = "*", partitions: int = 8) -> SparkSession:
    """A session for one machine; clusters bring their own."""
    return (
        SparkSession.builder.master(f"local[{cores}]").appName("heatsplit")
        .config("spark.sql.shuffle.partitions", str(partitions)).config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true").config("spark.ui.enabled", "false")
        .config("spark.driver.memory", os.environ.get("HEATSPLIT_DRIVER_MEMORY", "8g")).getOrCreate()
    )


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.  Where it is unset, one of our own if all run on one
    machine; on a cluster executors would each write to their own disk, so that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        own = tempfile.mkdtemp(prefix="heatsplit-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        spark.conf.set("spark.checkpoint.dir", found := f"file://{own}")
    return found


def staged(frame: DataFrame, name: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write ``frame`` to a fresh table in the shared folder and read it back; lost executors lose nothing of it."""
    spark = frame.sparkSession
    path = f"{shared_root(spark)}/stage-{uuid.uuid4().hex}/{name}"
    frame.write.partitionBy(*partition_by).parquet(path)
    return spark.read.schema(frame.schema).parquet(path)


def unstage(frame: DataFrame | None) -> None:
    """Delete a table of ``staged`` that no later plan reads."""
    for file in (frame.inputFiles() if frame is not None else [])[:1]:
        path = frame.sparkSession._jvm.org.apache.hadoop.fs.Path(file).getParent()
        if "/stage-" in path.toString():
            path.getFileSystem(frame.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def observed(seen: Observation, name: str) -> int:
    """A count that was observed while a frame was written; 0 where the optimiser found the frame empty and took the
    observation out with it."""
    row = seen._jo.getRow()
    return row.getLong(row.fieldIndex(name)) if row.length() else 0
