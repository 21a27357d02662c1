"""Declared schemas, and the values that stand for "no edge" and "for ever"."""

from pyspark.sql import types as T


def _longs(*names: str) -> list[T.StructField]:
    return [T.StructField(n, T.LongType()) for n in names]


ARRIVALS = T.StructType(_longs("src", "dst", "t", "ord"))
SNAPSHOT = T.StructType(_longs("src", "dst", "t_last"))
QUERIES = T.StructType([*_longs("qid", "kc", "kf"), T.StructField("q", T.ArrayType(T.LongType()))])
EVENTS = T.StructType([*_longs("event_id"), T.StructField("ts", T.TimestampNTZType()), *_longs("user_id"), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])

#: Value of a missing edge: below every value, so that least() of a pattern with a missing edge is missing too.
ABSENT = -(2**63)
#: Value of what is never dropped: the layer of survivors, the 0-th largest of anything.
FOREVER = 2**62
