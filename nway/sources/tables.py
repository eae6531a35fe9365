"""Given tables as streams; arrival stamps in closed form where possible."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def with_timestamps(df: DataFrame) -> DataFrame:
    """Zone-less timestamps as instants (UTC sessions), as watermarks need them."""
    return df.select(*[F.col(c).cast("timestamp").alias(c) if t == "timestamp_ntz" else F.col(c) for c, t in df.dtypes])


def fixed(seq: Column, gap_us: int) -> Column:
    return (F.lit(gap_us) * (seq + 1)).cast("long")


def phased(seq: Column, n: int, gaps_us: tuple[int, int, int]) -> Column:
    """Three rate phases over thirds of n arrivals, in closed form."""
    t, (a, b, c) = n // 3, gaps_us
    return (
        F.when(seq < t, a * (seq + 1)).when(seq < 2 * t, a * t + b * (seq + 1 - t)).otherwise(a * t + b * t + c * (seq + 1 - 2 * t))
    ).cast("long")


def recovered(df: DataFrame) -> DataFrame:
    """df, checkpointed now: later readers see the very rows and partitions that were written.

    The folder is the cluster's (spark.checkpoint.dir); one beside the warehouse only where none is set.
    """
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or df.sparkSession.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/.recovery")
    return df.checkpoint()


def numbered(df: DataFrame, *order: Column | str, name: str = "seq") -> DataFrame:
    """Global row numbers from 0 without a single-task window: range partitions, then offsets.

    The ranges come from a sample, so two runs of the exchange may cut differently; the
    ranged rows are checkpointed once, and both sizes and rows are read from there.
    """
    tagged = recovered(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__id", F.monotonically_increasing_id()))
    part, local = F.shiftrightunsigned("__id", 33), F.col("__id").bitwiseAND((1 << 33) - 1)
    sizes = tagged.groupBy(part.alias("__part")).agg(F.count("*").alias("__n"))
    before = F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")
    offsets = sizes.select("__part", before.alias("__before"))  # one row a partition
    return tagged.withColumn("__part", part).join(F.broadcast(offsets), "__part").withColumn(name, (local + F.col("__before")).cast("long")).drop("__id", "__part", "__before")


def carried(df: DataFrame, order: str, folds: dict) -> DataFrame:
    """Adds name: fold (F.sum or F.max) of value up to the row, for each {name: (fold, value)}, without a single-task window.

    Range partitions are folded on their own and what the earlier ones come to is added; as
    in `numbered` they are checkpointed once. No two rows may share their place in the order.
    """
    ranged = recovered(df.repartitionByRange(order).withColumn("__part", F.spark_partition_id()))
    upto, before = Window.partitionBy("__part").orderBy(order), Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    wholes = ranged.groupBy("__part").agg(*[fold(value).alias(f"__{name}") for name, (fold, value) in folds.items()])
    ahead = wholes.select("__part", *[fold(f"__{name}").over(before).alias(f"__{name}") for name, (fold, _) in folds.items()])  # one row a partition
    here = {name: fold(value).over(upto) for name, (fold, value) in folds.items()}
    both = {name: F.greatest(here[name], f"__{name}") if fold is F.max else here[name] + F.coalesce(f"__{name}", F.lit(0)) for name, (fold, _) in folds.items()}
    return ranged.join(F.broadcast(ahead), "__part").withColumns(both).drop("__part", *[f"__{name}" for name in folds])


def running_sum(df: DataFrame, value: str, seq: str = "seq", block: int = 4096, name: str = "total", levels: int = 2) -> DataFrame:
    """Prefix sums along a contiguous seq by blocks: sums inside a block, plus the totals of earlier blocks.

    The totals are summed up the same way, `levels` times in all; only the last level's
    one row for block ** levels rows meet in one window.
    """
    b = F.floor(F.col(seq) / block)
    totals = df.groupBy(b.alias("__b")).agg(F.sum(value).alias("__t"))
    if levels > 1:
        ahead = running_sum(totals.withColumnRenamed("__b", "__c"), "__t", "__c", block, "__u", levels - 1).withColumnRenamed("__c", "__b")
    else:
        ahead = totals.withColumn("__u", F.sum("__t").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, 0)))
    ahead = ahead.select("__b", (F.col("__u") - F.coalesce("__t", F.lit(0))).alias("__a"))
    local = F.sum(value).over(Window.partitionBy("__b").orderBy(seq).rowsBetween(Window.unboundedPreceding, 0))
    return df.withColumn("__b", b).withColumn(name, local).join(ahead, "__b").withColumn(name, F.col(name) + F.col("__a")).drop("__b", "__a")


def arrivals(df: DataFrame, mean_us: int, mode: str = "fixed", seed: int = 1, n: int | None = None, gaps_us: tuple[int, int, int] | None = None) -> DataFrame:
    """Adds arr_us to a stream with contiguous seq.

    fixed: multiples of the mean; phased: thirds with their own gaps; jitter: integer gaps
    in [mean/2, 3*mean/2) from a congruence of seq; exponential: Poisson process with the
    uniform taken from a congruence of (seed, seq).
    """
    seq = F.col("seq")
    if mode == "fixed":
        return df.withColumn("arr_us", fixed(seq, mean_us))
    if mode == "phased":
        return df.withColumn("arr_us", phased(seq, n, gaps_us))
    if mode == "jitter":
        gap = (mean_us // 2 + F.pmod(seq * 48271 + 11 * seed, F.lit(max(mean_us, 1)))).cast("long")
    elif mode == "exponential":
        u = (F.pmod(F.xxhash64(F.lit(seed), seq), F.lit(2**31 - 1)) + 1) / F.lit(float(2**31))
        gap = F.round(-mean_us * F.log(u)).cast("long")
    else:
        raise ValueError(mode)
    return running_sum(df.withColumn("__gap", gap), "__gap", name="arr_us").drop("__gap")
