"""Service times: when a finite processor finishes each arrival, in order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def completion_times(arrivals: DataFrame, order: tuple[str, ...] = ("arr_us",), work: str = "work", bucket_us: int = 1_000_000) -> DataFrame:
    """Adds completion and backlog of a first-in-first-out server.

    completion(q) = S(q) + max over p <= q of (arr(p) - S(p - 1)), S the running work. Time
    buckets are solved on their own; a prefix over bucket summaries carries the server's
    state across, so no task sees all arrivals.
    """
    rows = arrivals.withColumn("__b", F.floor(F.col("arr_us") / bucket_us))
    upto = Window.partitionBy("__b").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("__s", F.sum(work).over(upto))
    rows = rows.withColumn("__c", F.col("__s") + F.max(F.col("arr_us") - F.col("__s") + F.col(work)).over(upto))
    ends = rows.groupBy("__b").agg(F.sum(work).alias("w"), F.max("__c").alias("c"))
    seq = Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, 0)
    carried = ends.withColumn("sw", F.sum("w").over(seq)).withColumn("end", F.col("sw") + F.max(F.col("c") - F.col("sw")).over(seq))
    carried = carried.select("__b", F.lag("end").over(Window.orderBy("__b")).alias("__e"))
    done = rows.join(carried, "__b", "left").withColumn("completion", F.greatest("__c", F.coalesce(F.col("__e"), F.lit(0)) + F.col("__s")))
    return done.withColumn("backlog", F.col("completion") - F.col("arr_us")).drop("__b", "__s", "__c", "__e")


def backlog(done: DataFrame, bucket_us: int) -> DataFrame:
    """(input, bucket_us, waiting): longest wait of the arrivals of each bucket."""
    return done.groupBy("input", (F.floor(F.col("arr_us") / bucket_us) * bucket_us).cast("long").alias("bucket_us")).agg(F.max("backlog").alias("waiting"))


def tree_completion(levels: list[DataFrame], bucket_us: int = 1_000_000) -> DataFrame:
    """Per-operator processors: a level's completions are the arrivals of the next.

    levels: for each level rows (id, parent_id, work), the first with arr_us as well.
    """
    done = completion_times(levels[0], ("arr_us", "id"), bucket_us=bucket_us)
    for level in levels[1:]:
        fed = level.join(done.select(F.col("id").alias("parent_id"), F.col("completion").alias("arr_us")), "parent_id")
        done = completion_times(fed, ("arr_us", "id"), bucket_us=bucket_us)
    return done
