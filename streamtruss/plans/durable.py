"""Durable cuts of a lineage: iterations write their state where every executor can read it."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir, or else by the Spark context's checkpoint folder.

    Where neither is set, a session on one machine (master local) gets a folder below its warehouse; on a cluster that is an
    error, as executors would each write to a disk of their own.
    """
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        place = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_cuts"
        _delete_at_exit(spark, place)
        spark.conf.set("spark.checkpoint.dir", place)
    return place.rstrip("/")


def _delete_at_exit(spark: SparkSession, place: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(place)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(path)


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back.cut_path = path
    for made in _scratch:
        made.append(back)
    return back


_scratch: list[list[DataFrame]] = []


@contextmanager
def scratch(keep: str):
    """Cuts made inside are deleted at the end, but for those by the name keep: nothing may read the others later."""
    made: list[DataFrame] = []
    _scratch.append(made)
    try:
        yield
    finally:
        _scratch.remove(made)
    forget(*[df for df in made if not df.cut_path.rsplit("/", 1)[1].startswith(f"{keep}-")])
    if made:
        release(made[0].sparkSession)


def release(spark: SparkSession) -> None:
    """Have the driver's collector find what nothing refers to any more, so that Spark deletes the shuffle files of it."""
    spark._jvm.java.lang.System.gc()


def relieve(spark: SparkSession) -> None:
    """Have the executors' collectors give back heap that earlier work left unused: it counts for as long as they live.

    One short task for each core, so that idle executors are reached, as many as there are; results depend on none of it.
    """
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.java_method(F.lit("java.lang.System"), F.lit("gc"))).collect()


def forget(*cuts: DataFrame) -> None:
    """Delete the files of cuts that nothing will read again."""
    for df in cuts:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.cut_path)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)
