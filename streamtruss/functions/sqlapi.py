"""SQL surface: functions for queries, views of communities, and a table function for small windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from streamtruss.operators.peel import truss


def register(spark: SparkSession) -> None:
    """h_index(array), kth_largest(array, k) as SQL functions; truss_of(arrays of src and dst, kc, kf) as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION h_index(v ARRAY<BIGINT>) RETURNS BIGINT RETURN coalesce(aggregate(transform(sort_array(v, false), (x, i) -> IF(x > i, 1, 0)), 0, (a, b) -> a + b), 0)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION kth_largest(v ARRAY<BIGINT>, k INT) RETURNS BIGINT RETURN IF(size(v) < k, 0, element_at(sort_array(v, false), k))")
    spark.udtf.register("truss_of", TrussOf)


def sql_truss(spark: SparkSession, view: str, kc: int, kf: int, name: str = "truss") -> DataFrame:
    """Makes a view of the maximal truss of another view's (src, dst). The peel runs now; the view reads its result."""
    found = truss(spark.table(view).select("src", "dst").distinct(), kc, kf)
    found.createOrReplaceTempView(name)
    return found


@udtf(returnType="src: bigint, dst: bigint")
class TrussOf:
    """Maximal truss of one small graph given as two arrays."""

    def eval(self, src, dst, kc: int, kf: int):
        import numpy as np

        from streamtruss.operators.kernel import Graph
        from streamtruss.schema import FOREVER

        pairs = np.array(sorted({(s, d) for s, d in zip(src, dst, strict=True) if s != d}), dtype=np.int64).reshape(-1, 2)
        g = Graph(pairs[:, 0], pairs[:, 1])
        n = np.zeros(g.m, dtype=np.int64)
        kept = g.fixpoint("layers", n + FOREVER, n + kc, n + kf) == FOREVER
        yield from map(tuple, pairs[kept].tolist())
