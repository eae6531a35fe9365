"""Output curves and what is read off them; exactness reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nway.sources.tables import carried


def output_curve(rows: DataFrame, bucket_us: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(bucket_us, emitted, cumulative) of results with emit_us, optionally by phase or plan."""
    per = rows.groupBy(*by, (F.floor(F.col("emit_us") / bucket_us) * bucket_us).cast("long").alias("bucket_us")).agg(F.count("*").alias("emitted"))
    return per.withColumn("cumulative", F.sum("emitted").over(Window.partitionBy(*by).orderBy("bucket_us")))


def curve_of_effects(effects: DataFrame, bucket_us: int) -> DataFrame:
    """The same curve from the counting form, without any result row."""
    per = effects.filter("outputs > 0").groupBy((F.floor(F.col("arr_us") / bucket_us) * bucket_us).cast("long").alias("bucket_us")).agg(F.sum("outputs").cast("long").alias("emitted"))
    return per.withColumn("cumulative", F.sum("emitted").over(Window.orderBy("bucket_us")))


def output_rate(curve: DataFrame, bucket_us: int) -> DataFrame:
    return curve.withColumn("per_second", F.round(F.col("emitted") * 1e6 / bucket_us, 6)).withColumn("change", F.col("emitted") - F.coalesce(F.lag("emitted").over(Window.orderBy("bucket_us")), F.lit(0)))


def time_to(curve: DataFrame, wanted: list[int]) -> DataFrame:
    """(k, reached_us): first bucket by whose end k results have appeared."""
    ks = F.explode(F.array(*[F.lit(k).cast("long") for k in wanted])).alias("k")
    return curve.select("bucket_us", "cumulative", ks).filter(F.col("cumulative") >= F.col("k")).groupBy("k").agg(F.min("bucket_us").alias("reached_us"))


def dominance(a: DataFrame, b: DataFrame) -> DataFrame:
    """(points, a_at_least, b_at_least, crossings) of two curves over their common buckets."""
    both = a.select("bucket_us", F.col("cumulative").alias("a")).join(b.select("bucket_us", F.col("cumulative").alias("b")), "bucket_us", "full")
    upto = Window.orderBy("bucket_us")
    both = carried(both, "bucket_us", {c: (F.max, c) for c in "ab"}).na.fill(0, ["a", "b"])  # cumulative: the last is the largest
    sign = both.withColumn("s", F.signum(F.col("a") - F.col("b")).cast("int"))
    moved = sign.withColumn("p", F.last(F.when(F.col("s") != 0, F.col("s")), ignorenulls=True).over(upto.rowsBetween(Window.unboundedPreceding, -1)))
    return moved.agg(F.count("*").alias("points"), F.count_if(F.col("a") >= F.col("b")).alias("a_at_least"), F.count_if(F.col("b") >= F.col("a")).alias("b_at_least"), F.count_if((F.col("s") != 0) & (F.col("p") == -F.col("s"))).alias("crossings"))


def rank_by_phase(curves: DataFrame, phase_us: list[int]) -> DataFrame:
    """(phase, plan, emitted, rank): plans ranked by what they emitted in each rate phase."""
    phase = sum((F.when(F.col("bucket_us") >= t, 1).otherwise(0) for t in phase_us), F.lit(0))
    per = curves.groupBy(phase.alias("phase"), "plan").agg(F.sum("emitted").alias("emitted"))
    return per.withColumn("rank", F.rank().over(Window.partitionBy("phase").orderBy(F.desc("emitted"))))


def phase_shares(rows: DataFrame) -> DataFrame:
    per = rows.groupBy("phase").agg(F.count("*").alias("n"))
    return per.select("phase", "n", F.round(F.col("n") / F.sum("n").over(Window.partitionBy()), 6).alias("share"))


def exactness(found: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """(n_found, n_exact, missing, surplus, completeness) of two result sets, as multisets of keys."""
    a, b = found.groupBy(*keys).agg(F.count("*").alias("x")), exact.groupBy(*keys).agg(F.count("*").alias("y"))
    both = a.join(b, keys, "full").na.fill(0, ["x", "y"])
    return both.agg(
        F.coalesce(F.sum("x"), F.lit(0)).alias("n_found"), F.coalesce(F.sum("y"), F.lit(0)).alias("n_exact"),
        F.coalesce(F.sum(F.greatest(F.col("y") - F.col("x"), F.lit(0))), F.lit(0)).alias("missing"),
        F.coalesce(F.sum(F.greatest(F.col("x") - F.col("y"), F.lit(0))), F.lit(0)).alias("surplus"),
    ).withColumn("completeness", F.round((F.col("n_exact") - F.col("missing")) / F.greatest("n_exact", F.lit(1)), 6))
