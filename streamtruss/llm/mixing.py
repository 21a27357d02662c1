"""Mixing sources to target weights by Pareto order sampling, in DataFrame operations alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamtruss.llm.common import cut, free_name, maybe_broadcast

#: A document is taken this many times at most.
MOST_COPIES = 3
#: By how much of the least expectation each doubling of a document's size raises its own.
PER_DOUBLING = 0.125
#: Odds of inclusion are held between these probabilities.
LEAST_P, MOST_P = 0.01, 0.99
#: Documents to a bucket of ranks; running sums go over buckets, then over the rows of one bucket a source.
BUCKET_ROWS = 1_000


def word_count(text: str = "text"):
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def targets(sources: DataFrame, cycle: int = 3) -> DataFrame:
    """sources (source, source_size, ...) with target: all words shared by weight, none above MOST_COPIES times its size.

    Weights are 1 to cycle in turn, sources taken by code point, null last. A source is capped if its cap by weight is
    below the level at which the rest, without all sources of lower caps by weight, is shared. One row a source.
    """
    order = Window.orderBy(F.col("source").isNull(), "source")
    w = sources.withColumn("weight", ((F.row_number().over(order) - 1) % cycle + 1).cast("double")).withColumn("cap", F.col("source_size") * float(MOST_COPIES)).withColumn("ratio", F.col("cap") / F.col("weight"))
    below = Window.orderBy("ratio", F.col("source").isNull(), "source").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum(F.col("source_size").cast("double")).over(whole) - F.coalesce(F.sum("cap").over(below), F.lit(0.0))
    w = w.withColumn("level", left / (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(below), F.lit(0.0))))
    w = w.withColumn("share", F.min(F.when(F.col("ratio") > F.col("level"), F.struct("ratio", F.col("source").isNull().alias("none"), "source", "level"))).over(whole)["level"])
    return w.withColumn("target", F.when(F.col("share").isNull() | (F.col("ratio") <= F.col("share")), F.col("cap")).otherwise(F.col("share") * F.col("weight"))).drop("cap", "ratio", "level", "share", "weight")


def expectations(classes: DataFrame) -> DataFrame:
    """classes (source, k, words, docs, source_size, target) with copies that a document of the class is expected to be taken.

    Longer documents are wanted more: a class weighs 1 + PER_DOUBLING * k. Copies are a multiple of the weight, MOST_COPIES at
    most, such that the words of the source expected are its target. At most 64 classes a source.
    """
    w = classes.withColumn("weight", 1 + F.lit(PER_DOUBLING) * F.col("k"))
    above = Window.partitionBy("source").orderBy(F.desc("k")).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("source")
    capped = F.coalesce(F.sum("words").over(above), F.lit(0)) * float(MOST_COPIES)
    open_ = F.sum(F.col("weight") * F.col("words")).over(whole) - F.coalesce(F.sum(F.col("weight") * F.col("words")).over(above), F.lit(0.0))
    w = w.withColumn("level", F.when(open_ > 0, (F.col("target") - capped) / open_))
    w = w.withColumn("share", F.max_by("level", F.when(F.col("level") * F.col("weight") <= MOST_COPIES + 1e-9, F.col("k"))).over(whole))
    every = F.when(F.col("source_size") > 0, F.lit(float(MOST_COPIES))).otherwise(F.lit(0.0))
    return w.withColumn("copies", F.coalesce(F.least(F.lit(float(MOST_COPIES)), F.greatest(F.lit(0.0), F.col("share") * F.col("weight"))), every)).drop("weight", "level", "share")


def decide(docs: DataFrame, seed: int = 11, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(id, source, size, rows, source_size, target, copies): how often each document is taken.

    Size is the number of words, 0 for null text. Rows that agree in id, source and size are decided together (rows
    counts them); null ids and sources are values like others. Every document has an expected number of copies, by the
    source's target and by its size (expectations). It is first allocated the whole part; the fraction is its
    probability of inclusion in a sample of fixed size: documents of a source are ranked by the odds of a uniform
    number, fixed by the id, over the odds of inclusion, and taken in that order while the words still missing allow,
    near the end past documents that don't fit; one last document closes the gap if it brings the words nearer to the
    target. Reruns agree. Running sums go over buckets of ranks, so that no task holds a source.
    """
    sized = docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), word_count(text_col).alias("size"))
    sized = cut(sized.groupBy("id", "source", "size").agg(F.count("*").alias("rows")).withColumn("k", F.floor(F.log2(F.greatest(F.lit(1.0), F.col("size"))))), "sizes")
    words = F.col("size") * F.col("rows")
    classes = cut(sized.groupBy("source", "k").agg(F.sum(words).alias("words"), F.count("*").alias("docs")), "classes")
    by = targets(classes.groupBy("source").agg(F.sum("words").alias("source_size")))
    classes = classes.join(by.withColumnRenamed("source", "source_"), F.col("source").eqNullSafe(F.col("source_"))).drop("source_")
    classes = expectations(classes).withColumn("whole", F.floor(F.col("copies") + F.lit(1e-9))).withColumn("p", F.least(F.lit(MOST_P), F.greatest(F.lit(LEAST_P), F.col("copies") - F.col("whole"))))
    whole = Window.partitionBy("source")
    mean = F.sum(F.col("p") * F.col("docs")).over(whole) / F.sum("docs").over(whole)
    classes = classes.withColumns({"rest": F.greatest(F.lit(0.0), F.col("target") - F.sum(F.col("whole") * F.col("words")).over(whole)), "buckets": F.ceil(F.sum("docs").over(whole) / BUCKET_ROWS), "mean_p": mean})
    classes = cut(classes, "sources")
    n_classes = classes.count()

    def with_source(df: DataFrame, table: DataFrame, *names: str, on: tuple = ()) -> DataFrame:
        other = table.select(F.col("source").alias("source_"), *[F.col(c).alias(f"{c}_") for c in on], *names)
        same = F.col("source").eqNullSafe(F.col("source_"))
        for c in on:
            same = same & (F.col(c) == F.col(f"{c}_"))
        return df.join(maybe_broadcast(other, n_classes), same).drop("source_", *[f"{c}_" for c in on])

    u = (F.shiftrightunsigned(F.xxhash64("id", F.lit(seed)), 11) + F.lit(0.5)) / F.lit(float(2**53))
    ranked = with_source(sized, classes, "source_size", "target", "whole", "rest", "p", "buckets", "mean_p", on=("k",)).withColumn("u", u)

    def log_odds(p):
        return F.log(p / (1 - p))

    # the rank, and its place between 0 and 1 as it would be for the source's mean probability
    ranked = ranked.withColumn("z", log_odds(F.col("u")) - log_odds(F.col("p")))
    place = 1 / (1 + F.exp(-(F.col("z") + log_odds(F.col("mean_p")))))
    ranked = ranked.withColumn("bucket", F.least(F.floor(place * F.col("buckets")), F.col("buckets") - 1))
    sums = ranked.groupBy("source", "bucket").agg(F.sum(words).alias("words"), F.first("rest").alias("rest"))
    upto = F.sum("words").over(Window.partitionBy("source").orderBy("bucket"))
    # the last bucket of which something may fit, and the words before it
    last = sums.withColumn("before", upto - F.col("words")).where("before <= rest").groupBy("source").agg(F.max("bucket").alias("last"), F.max_by("before", "bucket").alias("before"))
    placed = with_source(ranked, last, "last", "before")
    inside = Window.partitionBy("source", "bucket").orderBy("z", "id", "size")
    edge = placed.where("bucket = last").withColumn("fits", F.col("before") + F.sum(words).over(inside) <= F.col("rest"))
    placed = placed.where("bucket != last").withColumn("fits", F.col("bucket") < F.col("last")).withColumn("near", F.lit(False)).unionByName(edge.withColumn("near", F.lit(True)))
    placed = cut(placed.drop("last", "before", "bucket", "buckets", "u", "p", "mean_p", "k"), "ranks")

    def gaps(df: DataFrame) -> DataFrame:
        return df.groupBy("source").agg((F.first("rest") - F.coalesce(F.sum(F.when(F.col("fits"), words)), F.lit(0))).alias("gap"))

    # of the last bucket, what still fits behind a document that didn't
    more = with_source(placed, gaps(placed), "gap")
    later = Window.partitionBy("source").orderBy("z", "id", "size")
    small = F.col("near") & ~F.col("fits") & (words <= F.col("gap"))
    placed = more.where(~small).unionByName(more.where(small).withColumn("fits", F.sum(words).over(later) <= F.col("gap"))).drop("gap")
    placed = cut(placed, "ranks")
    off = F.abs(words - F.col("gap"))
    closing = with_source(placed.where(~F.col("fits") & (F.col("whole") < MOST_COPIES)), gaps(placed), "gap").where(off < F.col("gap")).groupBy("source").agg(F.min(F.struct(off.alias("off"), "z", "id", "size")).alias("c"))
    closing = closing.select(F.col("source").alias("source_"), F.col("c.id").alias("id_"), F.col("c.size").alias("size_"))
    same = F.col("source").eqNullSafe(F.col("source_")) & F.col("id").eqNullSafe(F.col("id_")) & (F.col("size") == F.col("size_"))
    taken = placed.join(maybe_broadcast(closing, n_classes), same, "left").withColumn("copies", F.col("whole") + F.when(F.col("fits") | F.col("size_").isNotNull(), 1).otherwise(0))
    return taken.select(F.col("id").alias(id_col), F.col("source").alias(source_col), "size", "rows", "source_size", "target", F.least(F.col("copies"), F.lit(MOST_COPIES)).alias("copies"))


def report(docs: DataFrame, **how) -> DataFrame:
    """(id, size, source_size, target, taken) of every row."""
    d = decide(docs, **how)
    return d.withColumn("i", F.explode(F.sequence(F.lit(1), F.col("rows").cast("int")))).select(d.columns[0], "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **how) -> DataFrame:
    """The rows of docs, each as often as it is taken; all columns stay, whatever their names."""
    d = decide(docs, id_col=id_col, text_col=text_col, source_col=source_col, **how).where("copies > 0")
    own = {n: free_name(docs, f"_{n}") for n in ("id", "source", "size", "copies", "i")}
    d = d.select(F.col(id_col).alias(own["id"]), F.col(source_col).alias(own["source"]), F.col("size").alias(own["size"]), F.sequence(F.lit(1), F.col("copies").cast("int")).alias(own["copies"]))
    same = F.col(id_col).eqNullSafe(F.col(own["id"])) & F.col(source_col).eqNullSafe(F.col(own["source"])) & (word_count(text_col) == F.col(own["size"]))
    return docs.join(d, same).withColumn(own["i"], F.explode(own["copies"])).select(*docs.columns)
