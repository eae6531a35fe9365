"""Window joins over rows or time, bounded state, and band joins without an equality."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nway.operators.exact import prefixed, symmetric_join
from nway.plans.spec import JoinSpec, WindowPred


def window_join(spec: JoinSpec) -> DataFrame:
    """Equi-join with the spec's window predicates; emission at the last arrival."""
    return symmetric_join(spec)


def band_join(left: DataFrame, right: DataFrame, names: tuple[str, str], h: int, column: str = "seq") -> DataFrame:
    """abs difference at most h without an equality: buckets of width h, neighbours replicated."""
    a, b = names
    width = max(h, 1)
    x = prefixed(left, a).withColumn("__b", F.floor(F.col(f"{a}_{column}") / width))
    y = prefixed(right, b).withColumn("__b", F.explode(F.array(*[F.floor(F.col(f"{b}_{column}") / width) + d for d in (-1, 0, 1)])))
    return x.join(y, "__b").filter(F.abs(F.col(f"{a}_{column}") - F.col(f"{b}_{column}")) <= h).drop("__b")


def window_state(spec: JoinSpec, bucket: int) -> DataFrame:
    """(bucket, state, peak) on the window's own axis: members that a future arrival may still meet."""
    w = spec.windows[0]
    horizon = {n: max(x.h for x in spec.windows if n in (x.a, x.b)) for n in spec.names if any(n in (x.a, x.b) for x in spec.windows)}
    steps = []
    for n, df in spec.inputs.items():
        steps.append(df.select(F.col(w.column).alias("t"), F.lit(1).alias("d")))
        if n in horizon:
            steps.append(df.select((F.col(w.column) + horizon[n] + 1).alias("t"), F.lit(-1).alias("d")))
    per = reduce(DataFrame.unionByName, steps).groupBy(F.floor(F.col("t") / bucket).alias("bucket")).agg(F.sum("d").alias("d"))
    upto = Window.orderBy("bucket")
    return per.select("bucket", F.sum("d").over(upto).cast("long").alias("state")).withColumn("peak", F.max("state").over(upto))


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """For each left row the value of the latest right row of its key at or before its time."""
    both = left.select(key, time, F.lit(None).cast(dict(right.dtypes)[value]).alias(value), F.lit(1).alias("side"), *[c for c in left.columns if c not in (key, time)]).unionByName(
        right.select(key, time, value, F.lit(0).alias("side")), allowMissingColumns=True
    )
    order = Window.partitionBy(key).orderBy(time, "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("as_of", F.last(value, ignorenulls=True).over(order)).filter("side = 1").drop("side", value)


__all__ = ["WindowPred", "as_of", "band_join", "window_join", "window_state"]
