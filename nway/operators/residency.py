"""Residency: when each tuple is in memory, [arr_us, dep_us); null dep_us: to the end."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nway.plans.spec import JoinSpec


def part_of(key: Column, parts: int) -> Column:
    """Hash partition of an integer key by a fixed congruence; other keys by hash."""
    return F.pmod(key.cast("long") * 48271 + 11, F.lit(parts)).cast("int")


def fifo(df: DataFrame, quota: int) -> DataFrame:
    """The oldest tuple leaves when more than `quota` are in: on the arrival `quota` numbers later.

    seq is contiguous, so that is an equi-join and not a global window.
    """
    later = df.select((F.col("seq") - quota).alias("seq"), F.col("arr_us").alias("dep_us"))
    return df.join(later, "seq", "left")


def partition_full(df: DataFrame, key: str, parts: int, quota: int) -> DataFrame:
    """A full memory part goes to disk as a whole when the next tuple of it arrives."""
    within = Window.partitionBy("part").orderBy("seq")
    rows = df.withColumn("part", part_of(F.col(key), parts)).withColumn("batch", F.floor((F.row_number().over(within) - 1) / quota))
    heads = rows.groupBy("part", "batch").agg(F.min("arr_us").alias("dep_us")).withColumn("batch", F.col("batch") - 1)
    return rows.join(heads, ["part", "batch"], "left").drop("batch")


def blind(df: DataFrame, resident_fraction: float) -> DataFrame:
    """A fixed share stays, chosen by number only; the others leave as they arrive."""
    stays = F.pmod(F.col("seq") * 48271 + 11, F.lit(1000)) < int(round(1000 * resident_fraction))
    return df.withColumn("dep_us", F.when(~stays, F.col("arr_us")))


def arrival_histogram(spec: JoinSpec, parts: int, bucket_us: int) -> DataFrame:
    """(part, bucket, input, n): its size depends on partitions and time only."""
    per = [
        df.groupBy(part_of(F.col(spec.star_attribute(n)), parts).alias("part"), F.floor(F.col("arr_us") / bucket_us).alias("bucket")).agg(F.count("*").alias("n")).withColumn("input", F.lit(n))
        for n, df in spec.inputs.items()
    ]
    return reduce(DataFrame.unionByName, per)


def aligned_schedule(spec: JoinSpec, parts: int, budget: int, bucket_us: int, victim: str = "round_robin", lazy: bool = False) -> DataFrame:
    """(part, flush_us), or (part, input, flush_us) if lazy: when a hash partition leaves memory.

    Partitions go one after another; a flushed one takes no memory any more, so partition p
    must go at the first bucket end at which partitions p, p + 1, ... exceed the budget.
    With `largest` the next victim is the one with most tuples; that walk over the small
    histogram runs on the driver.
    """
    hist = arrival_histogram(spec, parts, bucket_us)
    if victim == "largest" and not lazy:
        return _walk_largest(hist, budget, bucket_us)
    side = ["input"] if lazy else []
    share = budget // len(spec.names) if lazy else budget
    cells = hist.groupBy("part", "bucket", *side).agg(F.sum("n").alias("n"))
    grid = hist.select("bucket").distinct().crossJoin(hist.select("part", *side).distinct())  # partitions times buckets
    full = grid.join(cells, ["part", "bucket", *side], "left").na.fill(0, ["n"])
    so_far = full.withColumn("held", F.sum("n").over(Window.partitionBy("part", *side).orderBy("bucket")))
    behind = so_far.withColumn("all", F.sum("held").over(Window.partitionBy("bucket", *side).orderBy(F.col("part").desc())))
    return behind.filter(F.col("all") > share).groupBy("part", *side).agg(((F.min("bucket") + 1) * bucket_us).cast("long").alias("flush_us"))


def _walk_largest(hist: DataFrame, budget: int, bucket_us: int) -> DataFrame:
    cells = hist.groupBy("bucket", "part").agg(F.sum("n").alias("n")).orderBy("bucket").collect()
    held: dict[int, int] = {}
    gone: dict[int, int] = {}
    bucket = None
    rows = [*((r["bucket"], r["part"], r["n"]) for r in cells), (None, None, None)]
    for b, p, n in rows:
        if bucket is not None and b != bucket:
            while sum(held.values()) > budget:
                worst = max(held, key=lambda x: (held[x], -x))
                gone[worst] = (bucket + 1) * bucket_us
                del held[worst]
        bucket = b
        if p is not None and p not in gone:
            held[p] = held.get(p, 0) + n
    return hist.sparkSession.createDataFrame(sorted(gone.items()), "part int, flush_us long")


def aligned(spec: JoinSpec, parts: int, budget: int, bucket_us: int, victim: str = "round_robin", lazy: bool = False) -> JoinSpec:
    """Inputs with part and dep_us under the schedule; arrivals of a flushed partition bypass memory."""
    schedule = aligned_schedule(spec, parts, budget, bucket_us, victim, lazy)
    out = {}
    for n, df in spec.inputs.items():
        mine = schedule.filter(F.col("input") == n).drop("input") if lazy else schedule
        rows = df.withColumn("part", part_of(F.col(spec.star_attribute(n)), parts)).join(F.broadcast(mine), "part", "left")
        out[n] = rows.withColumn("dep_us", F.greatest("flush_us", F.when(F.col("flush_us").isNotNull(), F.col("arr_us")))).drop("flush_us")
    return JoinSpec(out, spec.equi, spec.windows)


def residency(spec: JoinSpec, policy: str = "none", quota: dict[str, int] | int | None = None, parts: int = 16, budget: int | None = None, resident_fraction: float = 0.5, bucket_us: int = 1_000_000, victim: str = "round_robin") -> JoinSpec:
    """The spec with part and dep_us on every input, under a policy of the memory.

    policy: none, fifo, partition_full, blind, aligned, aligned_lazy, or auto (aligned for a
    star, else blind).
    """
    if policy == "auto":
        policy = "aligned" if spec.is_star else "blind"
    if policy.startswith("aligned"):
        return aligned(spec, parts, budget, bucket_us, victim, policy == "aligned_lazy")
    own = quota if isinstance(quota, dict) else {n: quota for n in spec.names}
    out = {}
    for n, df in spec.inputs.items():
        key = spec.star_attribute(n) if spec.is_star else next(s.partition(".")[2] for c in spec.classes() for s in sorted(c) if s.startswith(n + "."))
        if policy == "partition_full":
            out[n] = partition_full(df, key, parts, own[n])
            continue
        rows = {"none": lambda d: d.withColumn("dep_us", F.lit(None).cast("long")), "fifo": lambda d, n=n: fifo(d, own[n]), "blind": lambda d: blind(d, resident_fraction)}[policy](df)
        out[n] = rows.withColumn("part", part_of(F.col(key), parts))
    return JoinSpec(out, spec.equi, spec.windows)


def by_star(spec: JoinSpec, stars: tuple[tuple[str, ...], ...], **options) -> JoinSpec:
    """Each star of a many-star join under its own policy run; parts and budgets are per star."""
    held = {n: df for star in stars for n, df in residency(spec.part(star), **options).inputs.items()}
    return JoinSpec({n: held[n] for n in spec.names}, spec.equi, spec.windows)


def resident_results(spec: JoinSpec, ks: tuple[int, ...], shares: tuple[float, ...], policy: str, parts: int = 10) -> DataFrame:
    """(k, w, n): results among the resident tuples of the first k inputs of a star if a share w stays.

    blind: a share of each input, by number; aligned: the same share of hash partitions of
    all inputs. From one count a key and input; no result is built.
    """
    per, names = None, spec.names[: max(ks)]
    for n in names:
        key = F.col(spec.star_attribute(n))
        stays = [F.pmod(F.col("seq") * 48271 + 11, F.lit(1000)) < round(1000 * w) if policy == "blind" else part_of(key, parts) < round(parts * w) for w in shares]
        counts = spec.inputs[n].groupBy(key.alias("key")).agg(*[F.count_if(s).cast("double").alias(f"{n}_{i}") for i, s in enumerate(stays)])
        per = counts if per is None else per.join(counts, "key", "left").na.fill(0.0)
    met = lambda k, i: reduce(lambda a, b: a * b, [F.col(f"{n}_{i}") for n in names[:k]])
    cells = [F.struct(F.lit(k).alias("k"), F.lit(w).alias("w"), F.coalesce(F.sum(met(k, i)), F.lit(0.0)).alias("n")) for k in ks for i, w in enumerate(shares)]
    return per.agg(F.array(*cells).alias("x")).select(F.explode("x").alias("x")).select("x.*")


def memory_curve(spec: JoinSpec, bucket_us: int) -> DataFrame:
    """(bucket, resident, peak): tuples in memory at bucket ends, and the most so far."""
    steps = []
    for df in spec.inputs.values():
        steps += [df.select(F.col("arr_us").alias("t"), F.lit(1).alias("d")), df.filter("dep_us is not null").select(F.col("dep_us").alias("t"), F.lit(-1).alias("d"))]
    per = reduce(DataFrame.unionByName, steps).groupBy(F.floor(F.col("t") / bucket_us).alias("bucket")).agg(F.sum("d").alias("d"))
    upto = Window.orderBy("bucket")
    return per.select("bucket", F.sum("d").over(upto).cast("long").alias("resident")).withColumn("peak", F.max("resident").over(upto))
