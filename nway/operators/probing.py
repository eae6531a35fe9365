"""Selectivities, probe orders, and the counting form of what every arrival causes."""

from __future__ import annotations

from functools import reduce
from itertools import permutations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nway.plans.spec import JoinSpec


def selectivities(spec: JoinSpec, mode: str = "exact", fraction: float = 0.1, seed: int = 3) -> DataFrame:
    """(left_input, right_input, matches, sigma) of every linked pair of inputs."""
    out = None
    for i, a in enumerate(spec.names):
        for b in spec.names[i + 1 :]:
            on = spec.between({a}, b)
            if not on:
                continue
            x, y = on[0][0].partition(".")[2], on[0][1].partition(".")[2]
            left, right = spec.inputs[a], spec.inputs[b]
            if mode == "sample":
                left, right = left.sample(fraction, seed), right.sample(fraction, seed + 1)
            if mode == "ndv":
                n = lambda df, c: df.agg(F.count("*").alias("n"), F.approx_count_distinct(c).alias("d"))
                row = n(left, x).crossJoin(n(right, y).withColumnsRenamed({"n": "n2", "d": "d2"}))
                row = row.select(F.round(F.col("n") * F.col("n2") / F.greatest("d", "d2")).cast("long").alias("matches"), (1 / F.greatest("d", "d2")).alias("sigma"))
            else:
                cl, cr = left.groupBy(F.col(x).alias("k")).agg(F.count("*").alias("n1")), right.groupBy(F.col(y).alias("k")).agg(F.count("*").alias("n2"))
                pairs = cl.join(cr, "k", "full").agg(
                    F.coalesce(F.sum(F.col("n1") * F.col("n2")), F.lit(0)).cast("long").alias("matches"), F.sum("n1").alias("a"), F.sum("n2").alias("b")
                )
                row = pairs.select("matches", (F.col("matches") / (F.col("a") * F.col("b"))).alias("sigma"))
            row = row.select(F.lit(a).alias("left_input"), F.lit(b).alias("right_input"), "matches", "sigma")
            out = row if out is None else out.unionByName(row)
    return out


def selectivity_over_time(spec: JoinSpec, a: str, b: str, bucket_us: int) -> DataFrame:
    """(bucket, matches, sigma) of two inputs of a star, over what has arrived by the bucket's end."""
    pair = spec.part((a, b))
    effects = arrival_effects(pair).withColumn("bucket", F.floor(F.col("arr_us") / bucket_us))
    per = effects.groupBy("bucket").agg(F.sum("outputs").alias("m"), F.count_if(F.col("input") == a).alias("na"), F.count_if(F.col("input") == b).alias("nb"))
    upto = Window.orderBy("bucket")  # one row a bucket
    run = lambda c: F.sum(c).over(upto)
    return per.select("bucket", run("m").cast("long").alias("matches"), (run("m") / (run("na") * run("nb"))).alias("sigma")).filter("sigma is not null")


def probe_orders(sel: DataFrame, kind: str = "static", counts: dict[str, int] | None = None) -> DataFrame:
    """(input, rank, target): other inputs by ascending sigma ('static'), descending ('worst'), or
    ascending expected matches sigma * resident count ('adaptive')."""
    both = sel.select(F.col("left_input").alias("input"), F.col("right_input").alias("target"), "sigma").unionByName(
        sel.select(F.col("right_input").alias("input"), F.col("left_input").alias("target"), "sigma")
    )
    weight = F.col("sigma")
    if kind == "adaptive":
        n = reduce(lambda c, kv: c.when(F.col("target") == kv[0], F.lit(kv[1])), counts.items(), F.when(F.lit(False), F.lit(0)))
        weight = weight * n
    order = Window.partitionBy("input").orderBy(weight.desc() if kind == "worst" else weight, "target")
    return both.select("input", F.row_number().over(order).alias("rank"), "target")


def orders_of(rows: DataFrame) -> dict[str, tuple[str, ...]]:
    found: dict[str, list] = {}
    for r in rows.orderBy("input", "rank").collect():  # m * (m - 1) rows
        found.setdefault(r["input"], []).append(r["target"])
    return {k: tuple(v) for k, v in found.items()}


def tagged(spec: JoinSpec) -> DataFrame:
    """All arrivals of a star as one stream (input, rank, seq, arr_us, key)."""
    parts = [df.select(F.lit(n).alias("input"), F.lit(i).alias("rank"), F.col("seq").cast("long").alias("seq"), F.col("arr_us").cast("long").alias("arr_us"), F.col(spec.star_attribute(n)).alias("key")) for i, (n, df) in enumerate(spec.inputs.items())]
    return reduce(DataFrame.unionByName, parts)


def arrival_effects(spec: JoinSpec, wide: bool = False, chunk_us: int = 60_000_000) -> DataFrame:
    """For each arrival of a star: earlier members of every input with its key, and the results it completes.

    Prefix counts per key; no result is built. A key's time line is cut into chunks that are
    counted on their own, and a prefix over its chunks' totals is added, so a hot key is
    spread over tasks; null keys meet nothing. `wide` counts in decimals beyond 2**63.
    """
    kind = "decimal(38,0)" if wide else "long"
    rows = tagged(spec).withColumn("__c", F.floor(F.col("arr_us") / chunk_us))
    is_of = lambda n: F.when(F.col("input") == n, 1).otherwise(0)
    totals = rows.filter("key is not null").groupBy("key", "__c").agg(*[F.sum(is_of(n)).alias(f"__n_{n}") for n in spec.names])
    chunks = Window.partitionBy("key").orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)
    ahead = totals.select("key", "__c", *[F.coalesce(F.sum(f"__n_{n}").over(chunks), F.lit(0)).alias(f"__a_{n}") for n in spec.names])
    before = Window.partitionBy("key", "__c").orderBy("arr_us", "rank", "seq").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.join(ahead, ["key", "__c"], "left")
    counted = {
        f"seen_{n}": F.when(F.col("key").isNull(), F.lit(0)).otherwise(F.coalesce(F.sum(is_of(n)).over(before), F.lit(0)) + F.col(f"__a_{n}")).cast(kind)
        for n in spec.names
    }
    product = reduce(lambda a, b: a * b, [F.when(F.col("input") == n, F.lit(1)).otherwise(F.col(f"seen_{n}")) for n in spec.names])
    rows = rows.withColumns(counted).withColumn("outputs", product.cast(kind))
    return rows.select("input", "rank", "seq", "arr_us", "key", *counted, "outputs")


def bucket_comparisons(spec: JoinSpec, order: dict[str, tuple[str, ...]], buckets: int) -> DataFrame:
    """(input, comparisons, matches): a look-up compares with every earlier member of the key's hash bucket.

    Each partial result so far meets the whole bucket of the next input; members of equal
    key go on. Counted from prefix counts by key and by bucket.
    """
    coarse = JoinSpec({n: df.withColumn(spec.star_attribute(n), F.pmod(F.col(spec.star_attribute(n)), F.lit(buckets))) for n, df in spec.inputs.items()}, spec.equi)
    wide = arrival_effects(coarse).select("input", "seq", *[F.col(f"seen_{n}").alias(f"met_{n}") for n in spec.names])
    rows = arrival_effects(spec).join(wide, ["input", "seq"])
    case, total = F.when(F.lit(False), F.lit(0)), F.when(F.lit(False), F.lit(0))
    for n in spec.names:
        tuples, met = F.lit(1), F.lit(0)
        for other in order[n]:
            met, tuples = met + tuples * F.col(f"met_{other}"), tuples * F.col(f"seen_{other}")
        case, total = case.when(F.col("input") == n, met), total.when(F.col("input") == n, tuples)
    return rows.groupBy("input").agg(F.sum(case).cast("long").alias("comparisons"), F.sum(total).cast("long").alias("matches"))


def probe_trace(spec: JoinSpec, order: dict[str, tuple[str, ...]]) -> DataFrame:
    """Look-ups of each arrival in its order, stopping at the first miss.

    lookups; temp: partial results built before the last look-up; candidates: members met;
    discarded: partial results thrown away by a miss; missed_at: place of the miss or null.
    """
    rows = arrival_effects(spec)
    out: dict[str, Column] = {}
    cases = {c: F.lit(None).cast("long") for c in ("lookups", "temp", "candidates", "discarded", "missed_at")}
    for n in spec.names:
        chain = [F.col(f"seen_{t}") for t in order[n]]
        hits = [F.lit(1)]
        for c in chain:
            hits.append(hits[-1] * c)
        lookups = reduce(lambda a, b: a + b, [F.when(h > 0, 1).otherwise(0) for h in hits[:-1]])
        temp = reduce(lambda a, b: a + b, hits[1:-1], F.lit(0))
        met = reduce(lambda a, b: a + b, hits[1:])
        missed = F.lit(None).cast("long")
        for i in range(len(chain), 0, -1):
            missed = F.when(hits[i] == 0, F.lit(i)).otherwise(missed)
        here = {"lookups": lookups, "temp": temp, "candidates": met, "discarded": F.when(hits[-1] == 0, temp).otherwise(0), "missed_at": missed}
        cases = {c: F.when(F.col("input") == n, here[c].cast("long")).otherwise(v) for c, v in cases.items()}
    out |= cases
    return rows.withColumns(out)


def recomputation(spec: JoinSpec, order: dict[str, tuple[str, ...]]) -> DataFrame:
    """Per input: partial results built, thrown away, and rebuilt for a pair that was built before."""
    trace = probe_trace(spec, order)
    again = F.when(F.row_number().over(Window.partitionBy("input", "key").orderBy("arr_us", "seq")) > 1, F.col("temp")).otherwise(0)
    return trace.withColumn("again", again).groupBy("input").agg(F.sum("temp").alias("built"), F.sum("discarded").alias("discarded"), F.sum("again").alias("rebuilt"))


def all_orders(spec: JoinSpec) -> list[dict[str, tuple[str, ...]]]:
    """Every assignment of the same permutation of the others, for small m."""
    return [{n: tuple(x for x in p if x != n) for n in spec.names} for p in permutations(spec.names)]
