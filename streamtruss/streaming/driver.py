"""Communities of an unbounded stream of arrivals: Structured Streaming with versioned state tables.

Every micro-batch reads the state that the batch before it wrote and writes its own version, so that a batch that runs
again reads what it read the first time and overwrites what it wrote: results are exactly-once without locks.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener

from streamtruss.operators import community, live
from streamtruss.operators.community import Monitor
from streamtruss.plans.durable import cut


@dataclass
class Config:
    """A standing query. A slide fires once an arrival later than it, by more than lateness, has come."""

    tau: int
    beta: int
    kc: int
    kf: int
    method: str = "full"
    opts: tuple = ()
    lateness: int = 0


def _version(spark: SparkSession, state_dir: str, name: str, batch: int) -> DataFrame | None:
    path = f"{state_dir}/{name}/v={batch}"
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    if not p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p):
        return None
    return spark.read.parquet(path)


def process(batch: DataFrame, batch_id: int, cfg: Config, state_dir: str, sink: str) -> None:
    """One micro-batch of (src, dst, t): fire every slide that the newest arrival has passed.

    Arrivals that come after their slide has fired go to late_applied if the next window still reaches them, which then takes
    them in, else to late_arrivals. Rows with a null go to bad_arrivals; self loops are dropped.
    """
    spark = batch.sparkSession
    old, meta = _version(spark, state_dir, "arrivals", batch_id - 1), _version(spark, state_dir, "meta", batch_id - 1)
    fired = meta.first()["fired"] if meta is not None else None
    bad = batch.where("src IS NULL OR dst IS NULL OR t IS NULL")
    good = batch.where("src IS NOT NULL AND dst IS NOT NULL AND t IS NOT NULL AND src != dst").select("src", "dst", "t").persist()
    try:
        seen, reach = (None, None) if fired is None else (fired * cfg.beta, (fired + 1) * cfg.beta - cfg.tau)
        late = good.limit(0) if fired is None else good.where((F.col("t") <= seen) & (F.col("t") > reach))
        lost = good.limit(0) if fired is None else good.where((F.col("t") <= seen) & (F.col("t") <= reach))
        bad.select("src", "dst", "t").write.mode("overwrite").parquet(f"{sink}/bad_arrivals/batch={batch_id}")
        late.write.mode("overwrite").parquet(f"{sink}/late_applied/batch={batch_id}")
        lost.write.mode("overwrite").parquet(f"{sink}/late_arrivals/batch={batch_id}")
        fresh = good if fired is None else good.where((F.col("t") > seen) | (F.col("t") > reach))
        held = fresh if old is None else old.unionByName(fresh)
        held = held.groupBy("src", "dst", "t").agg(F.count("*").alias("n")).select("src", "dst", "t")
        low, top = held.agg(F.min("t"), F.max("t")).first()
        last = fired if top is None else max((top - cfg.lateness - 1) // cfg.beta, fired if fired is not None else -1)
        first = (fired + 1) if fired is not None else (None if low is None else -(-low // cfg.beta))
        kept = None
        if top is not None and first is not None and first <= last:
            kept = _fire(held, late, batch_id, first, last, cfg, state_dir, sink)
        elif fired is None:
            last = None if first is None else min(last, first - 1)
        alive = held if last is None else held.where(F.col("t") > last * cfg.beta - cfg.tau)
        alive.write.mode("overwrite").parquet(f"{state_dir}/arrivals/v={batch_id}")
        if kept is None and fired is not None:
            kept = {n: t for n in Monitor.KEPT if (t := _version(spark, state_dir, n, batch_id - 1)) is not None}
        for name, table in (kept or {}).items():
            table.write.mode("overwrite").parquet(f"{state_dir}/{name}/v={batch_id}")
        spark.createDataFrame([(last,)], "fired long").write.mode("overwrite").parquet(f"{state_dir}/meta/v={batch_id}")
    finally:
        good.unpersist()


def _fire(held: DataFrame, late: DataFrame, batch_id: int, first: int, last: int, cfg: Config, state_dir: str, sink: str) -> dict[str, DataFrame]:
    """Write the communities of the slides; the method's tables after the last one.

    Where a window fits in a task its arrivals are all the state that is needed; else the method's tables go from batch to batch.
    """
    spark = held.sparkSession
    if live.fits(live.segmented(held, cfg.tau, cfg.beta, first, last)):
        found, kept = community.monitor(held, cfg.tau, cfg.beta, cfg.kc, cfg.kf, first, last, method=cfg.method, opts=cfg.opts), {}
    else:
        m = Monitor(held, cfg.tau, cfg.beta, cfg.kc, cfg.kf, cfg.method, cfg.opts)
        kept = {n: t for n in Monitor.KEPT if (t := _version(spark, state_dir, n, batch_id - 1)) is not None}
        if kept:
            m.restore(kept, first - 1)
            m.late = late
        found = None
        for i in range(first, last + 1):
            one = cut(m.step(i), "slide").select(F.lit(i).cast("long").alias("slide_id"), "src", "dst")
            found = one if found is None else found.unionByName(one)
        kept = m.tables()
    found.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("slide_id").parquet(f"{sink}/community")
    return kept


class Progress(StreamingQueryListener):
    """Measures of a running stream by batch: arrivals, arrivals a second, milliseconds."""

    def __init__(self):
        self.batches: list[dict] = []

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        p = event.progress
        self.batches.append({"batch": p.batchId, "arrivals": p.numInputRows, "per_second": p.processedRowsPerSecond, "ms": p.batchDuration})

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass


def newest_arrivals(stream: DataFrame, time_col: str, lateness: str, window: str) -> DataFrame:
    """(window, src, dst, t_last): the newest arrival of every edge in tumbling windows, by watermark; a streaming aggregate."""
    return stream.withWatermark(time_col, lateness).groupBy(F.window(time_col, window), "src", "dst").agg(F.max(time_col).alias("t_last"))


def enriched(stream: DataFrame, vertices: DataFrame, key: str = "src") -> DataFrame:
    """Stream-static join: arrivals with what a table (v, ...) says of one end; vertices without a row keep nulls."""
    return stream.join(vertices.withColumnRenamed("v", key), key, "left")


def wedges_within(stream: DataFrame, other: DataFrame, time_col: str, tau: str, lateness: str) -> DataFrame:
    """Stream-stream interval join: (src, via, dst, t_first, t_second) of u -> v followed by v -> w within tau.

    Watermarks on both sides bound what is kept.
    """
    a = stream.select("src", F.col("dst").alias("via"), F.col(time_col).alias("t_first")).withWatermark("t_first", lateness)
    b = other.select(F.col("src").alias("via_"), F.col("dst"), F.col(time_col).alias("t_second")).withWatermark("t_second", lateness)
    within = F.expr(f"via = via_ AND t_second > t_first AND t_second <= t_first + INTERVAL {tau}")
    return a.join(b, within).select("src", "via", "dst", "t_first", "t_second")


def start(stream: DataFrame, cfg: Config, state_dir: str, sink: str, **trigger):
    """A StreamingQuery over a stream of (src, dst, t); trigger as of DataStreamWriter.trigger, availableNow by default."""
    writer = stream.writeStream.foreachBatch(lambda df, i: process(df, i, cfg, state_dir, sink))
    return writer.option("checkpointLocation", f"{state_dir}/offsets").trigger(**(trigger or {"availableNow": True})).start()
