"""Order statistics of small sets of integers, as expressions that stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from streamtruss.schema import FOREVER


def h_index(values: Column) -> Column:
    """Largest h such that h of the array's values are h or more; 0 for an empty array."""
    down = F.sort_array(values, asc=False)
    ranked = F.transform(down, lambda v, i: F.when(v > i, F.lit(1)).otherwise(F.lit(0)))
    return F.coalesce(F.aggregate(ranked, F.lit(0), lambda a, b: a + b), F.lit(0)).cast("long")


def kth_largest(values: Column, k: Column | int, missing: int = 0) -> Column:
    """k-th largest value; FOREVER for k = 0, missing where there are fewer."""
    k = F.lit(k) if isinstance(k, int) else k
    return F.when(k <= 0, F.lit(FOREVER)).when(F.size(values) < k, F.lit(missing)).otherwise(F.get(F.sort_array(values, asc=False), k.cast("int") - 1))
