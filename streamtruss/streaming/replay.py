"""A given table as a stream: cut into files in order of time, read one file a micro-batch."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from streamtruss.plans.durable import shared_dir
from streamtruss.sources import streams
from streamtruss.streaming.driver import Config, start

SCHEMA = T.StructType([T.StructField(n, T.LongType()) for n in ("src", "dst", "t")])


def as_files(arrivals: DataFrame, path: str, cuts: list[int]) -> DataFrame:
    """Write (src, dst, t) with t in each (cuts[i], cuts[i + 1]] as one batch of files, and read them as a stream."""
    for lo, hi in zip(cuts, cuts[1:], strict=False):
        arrivals.where((F.col("t") > lo) & (F.col("t") <= hi)).select("src", "dst", "t").coalesce(1).write.mode("append").parquet(path)
    return arrivals.sparkSession.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)


def truss_replay(spark: SparkSession, sf_dir: str, method: str = "full", opts: tuple = ()) -> DataFrame:
    """(slide_id, src, dst) of the whole relay stream, sent in four files: windows of a fifth, a twentieth a step.

    A slide fires once a later arrival has come, so that the last is the one before the newest arrival.
    """
    base = f"{shared_dir(spark)}/replay-{uuid.uuid4().hex}"
    n = spark.read.parquet(f"{sf_dir}/events.parquet").agg(F.max("event_id")).first()[0] + 1
    stream = as_files(streams.relay(spark, sf_dir), f"{base}/in", [0, n // 4, n // 2, n // 4 * 3, n])
    query = start(stream, Config(tau=n // 5, beta=n // 20, kc=1, kf=1, method=method, opts=opts), f"{base}/state", f"{base}/out")
    query.awaitTermination()
    out = T.StructType([*SCHEMA.fields[:2], T.StructField("slide_id", T.LongType())])
    return spark.read.schema(out).parquet(f"{base}/out/community").select("slide_id", "src", "dst")
