"""Phases of delivery under overflow: memory (M), idle-time disk probes (D), clean-up (C)."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nway.operators.exact import joined
from nway.plans.spec import JoinSpec
from nway.sources.tables import numbered

_NEVER = 2**62
LOG = "input string, part int, probe_us long, last_dep_us long"
_ENTRIES = "array<struct<probe_us:long,last_dep_us:long,first_dep_us:long>>"


def idle_periods(spec: JoinSpec, threshold_us: int | None = None, bucket_us: int = 10_000_000) -> DataFrame:
    """(begin_us, end_us): gaps of the merged arrivals longer than the threshold.

    Default threshold: the mean gap of the slowest input. Gaps are found inside time
    buckets and between the summaries of neighbouring buckets, so no task sees all rows.
    """
    if threshold_us is None:
        means = [df.agg(((F.max("arr_us") - F.min("arr_us")) / F.greatest(F.count("*") - 1, F.lit(1))).alias("g")).first()["g"] for df in spec.inputs.values()]
        threshold_us = int(max(m or 0 for m in means))
    times = reduce(DataFrame.unionByName, [df.select("arr_us") for df in spec.inputs.values()]).withColumn("b", F.floor(F.col("arr_us") / bucket_us))
    inside = times.select(F.col("arr_us").alias("begin_us"), F.lead("arr_us").over(Window.partitionBy("b").orderBy("arr_us")).alias("end_us")).filter("end_us is not null")
    ends = times.groupBy("b").agg(F.min("arr_us").alias("lo"), F.max("arr_us").alias("hi"))
    across = ends.select(F.col("hi").alias("begin_us"), F.lead("lo").over(Window.orderBy("b")).alias("end_us")).filter("end_us is not null")
    return inside.unionByName(across).filter(F.col("end_us") - F.col("begin_us") > threshold_us)


def _upto(rows: DataFrame, by: list[str], time: str, fold, value: str, name: str, chunk_us: int = 60_000_000) -> DataFrame:
    """rows with fold (F.sum or F.max) of value over the rows of the same `by` up to this row's time, equal times included.

    The time line is cut into chunks that are folded on their own; what earlier chunks come
    to is added, so neither a long time line nor few groups meet in one task.
    """
    rows = rows.withColumn("__c", F.floor(F.col(time) / chunk_us))
    chunks = Window.partitionBy(*by).orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)  # one row a chunk
    ahead = rows.groupBy(*by, "__c").agg(fold(value).alias("__h")).select(*[F.col(x).alias(f"__{x}") for x in [*by, "__c"]], fold("__h").over(chunks).alias("__a"))
    same = reduce(lambda a, b: a & b, [F.col(x).eqNullSafe(F.col(f"__{x}")) for x in [*by, "__c"]])
    here = fold(value).over(Window.partitionBy(*by, "__c").orderBy(time))
    both = F.greatest(here, "__a") if fold is F.max else here + F.coalesce("__a", F.lit(0))
    return rows.join(ahead, same).withColumn(name, both).drop("__c", "__a", *[f"__{x}" for x in [*by, "__c"]])


def disk_probes(spec: JoinSpec, idle: DataFrame, threshold_us: int, parts: int = 16, choice: str = "round_robin", max_rows_per_idle: int | None = None) -> DataFrame:
    """Probe log (input, part, probe_us, last_dep_us): one disk part of one input an idle period.

    round_robin: input and part advance with the period's number; largest: the part with
    most tuples on disk. last_dep_us is the latest departure that the probe reads; periods
    in which nothing is on disk log nothing.

    With `max_rows_per_idle` (round robin) a period reads so many rows at most, though all
    of one departure: the part's rows are taken slice by slice, in order of departure, one
    slice a visit. The log then has first_dep_us too, below which the probe read nothing.

    Departures and periods are merged in order of time, so no period meets all departures
    before it. A part on disk only grows: the largest one is that of the greatest size
    that any part had reached by then.
    """
    m = len(spec.names)
    at = (F.col("begin_us") + threshold_us).alias("probe_us")
    gone = reduce(DataFrame.unionByName, [df.filter("dep_us is not null").groupBy(F.lit(n).alias("input"), "part", "dep_us").agg(F.count("*").alias("n")) for n, df in spec.inputs.items()])
    if choice == "round_robin":
        periods, names = numbered(idle.select(at), "probe_us", name="k"), F.array(*[F.lit(n) for n in spec.names])
        turn = periods.withColumn("input", names[(F.col("k") % m).cast("int")]).withColumn("part", (F.floor(F.col("k") / m) % parts).cast("int"))
        if max_rows_per_idle:
            upto = F.sum("n").over(Window.partitionBy("input", "part").orderBy("dep_us"))
            slices = gone.withColumn("visit", F.floor((upto - 1) / max_rows_per_idle))
            found = turn.withColumn("visit", F.floor(F.col("k") / (m * parts))).join(slices, ["input", "part", "visit"]).filter(F.col("dep_us") <= F.col("probe_us"))
            return found.groupBy("input", "part", "probe_us").agg(F.max("dep_us").alias("last_dep_us"), (F.min("dep_us") - 1).alias("first_dep_us"))
        none = F.lit(None).cast("long")
        merged = gone.select("input", "part", F.col("dep_us").alias("t"), "dep_us", none.alias("probe_us")).unionByName(turn.select("input", "part", F.col("probe_us").alias("t"), none.alias("dep_us"), "probe_us"))
        found = _upto(merged, ["input", "part"], "t", F.max, "dep_us", "last_dep_us").filter("probe_us is not null and last_dep_us is not null")
        return found.select("input", "part", "probe_us", "last_dep_us").distinct()
    place = reduce(lambda c, x: c.when(F.col("input") == x[1], -x[0]), enumerate(sorted(spec.names)), F.when(F.lit(False), 0))
    grown = _upto(gone, ["input", "part"], "dep_us", F.sum, "n", "size")
    lead = F.struct("size", place.alias("place"), F.col("part").isNull().alias("no_part"), (-F.col("part")).alias("turned"), "input", "part", F.col("dep_us").alias("last_dep_us"))
    sizes = grown.select(F.col("dep_us").alias("t"), lead.alias("lead"), F.lit(None).cast("long").alias("probe_us"))
    probes = idle.select(at).distinct().select(F.col("probe_us").alias("t"), F.lit(None).cast(sizes.schema["lead"].dataType).alias("lead"), "probe_us")
    found = _upto(sizes.unionByName(probes), [], "t", F.max, "lead", "largest").filter("probe_us is not null and largest is not null")
    return found.select("largest.input", "largest.part", "probe_us", "largest.last_dep_us")


def kept_log(log: DataFrame, kind: str = "full") -> DataFrame:
    """'last' keeps one stamp a (input, part), which is known to repeat results of earlier probes."""
    if kind == "full":
        return log
    return log.groupBy("input", "part").agg(F.max(F.struct(*[c for c in log.columns if c.endswith("_us")])).alias("x")).select("input", "part", "x.*")


def _dep(n: str) -> Column:
    return F.coalesce(F.col(f"{n}_dep_us"), F.lit(_NEVER))


def in_memory(names: tuple[str, ...]) -> Column:
    return F.greatest(*[F.col(f"{n}_arr_us") for n in names]) < F.least(*[_dep(n) for n in names])


def probe_times(names: tuple[str, ...], i: str) -> Column:
    """Probes of input i's partition that emitted the combination: T_i read from disk, the rest resident."""
    others = [n for n in names if n != i]
    return F.transform(
        F.filter(
            F.coalesce(F.col(f"__log_{i}"), F.array().cast(_ENTRIES)),
            lambda e: (_dep(i) > e["first_dep_us"]) & (_dep(i) <= e["last_dep_us"]) & reduce(lambda a, b: a & b, [(F.col(f"{j}_arr_us") < e["probe_us"]) & (e["probe_us"] < _dep(j)) for j in others]),
        ),
        lambda e: e["probe_us"],
    )


def pair_covered(a: str, b: str) -> Column:
    """The pairwise test: the two members met in memory, or a probe of one saw the other."""
    together = (F.col(f"{a}_arr_us") < _dep(b)) & (F.col(f"{b}_arr_us") < _dep(a))
    seen = lambda i, j: F.exists(F.coalesce(F.col(f"__log_{i}"), F.array().cast(_ENTRIES)), lambda e: (_dep(i) > e["first_dep_us"]) & (_dep(i) <= e["last_dep_us"]) & (F.col(f"{j}_arr_us") < e["probe_us"]) & (e["probe_us"] < _dep(j)))
    return together | seen(a, b) | seen(b, a)


def with_logs(rows: DataFrame, names: tuple[str, ...], log: DataFrame) -> DataFrame:
    """Attaches each member's partition log; the log has a few rows an idle period."""
    first = F.col("first_dep_us") if "first_dep_us" in log.columns else F.lit(-1).cast("long")
    small = log.groupBy("input", "part").agg(F.sort_array(F.collect_list(F.struct("probe_us", "last_dep_us", first.alias("first_dep_us")))).alias("entries"))
    for n in names:
        mine = small.filter(F.col("input") == n).select(F.col("part").alias(f"{n}_part"), F.col("entries").alias(f"__log_{n}"))
        rows = rows.join(F.broadcast(mine), f"{n}_part", "left")
    return rows


def _first(log: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], dep: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """For each combination, the first probe after `low` and before `high` that read a departure `dep`, or never.

    log: probes in order of time, the last and first departures read, and the last ones so
    far. Probes up to `low`, and those before any has read as far as `dep`, are skipped by
    binary search; from there on probes are tried one after another.
    """
    probe, last, first, reach = log
    out = np.full(len(dep), _NEVER)
    at = np.maximum(np.searchsorted(probe, low, "right"), np.searchsorted(reach, dep))
    left = np.flatnonzero(at < len(probe))
    while len(left):
        left = left[probe[at[left]] < high[left]]
        here = at[left]
        read = (first[here] < dep[left]) & (dep[left] <= last[here])
        out[left[read]] = probe[here[read]]
        left = left[~read]
        at[left] += 1
        left = left[at[left] < len(probe)]
    return out


def first_probes(rows: DataFrame, names: tuple[str, ...], log: DataFrame) -> Column:
    """The first probe that emitted the combination as one event, or null; the log is broadcast once, sorted."""
    first = F.col("first_dep_us") if "first_dep_us" in log.columns else F.lit(-1)
    whole = log.filter("part is not null").select("input", "part", "probe_us", "last_dep_us", first.cast("long").alias("first_dep_us")).toArrow().to_pandas()
    sorted_ = {}
    for key, x in whole.groupby(["input", "part"]):
        probe, last, low = (x.sort_values("probe_us")[c].to_numpy(np.int64) for c in ("probe_us", "last_dep_us", "first_dep_us"))
        sorted_[key] = probe, last, low, np.maximum.accumulate(last)
    known = rows.sparkSession.sparkContext.broadcast(sorted_)

    @F.pandas_udf("long")
    def search(*columns: pd.Series) -> pd.Series:
        out = np.full(len(columns[0]), _NEVER)
        for i, n in enumerate(names):
            part, dep, low, high = (c.to_numpy(np.int64) for c in columns[4 * i : 4 * i + 4])
            for p in np.unique(part):
                if (n, p) in known.value:
                    mine = part == p
                    out[mine] = np.minimum(out[mine], _first(known.value[n, p], dep[mine], low[mine], high[mine]))
        return pd.Series(pd.arrays.IntegerArray(out, out == _NEVER))

    given = []
    for n in names:
        others = [x for x in names if x != n]
        given += [F.coalesce(f"{n}_part", F.lit(-1)), _dep(n), reduce(lambda a, b: F.greatest(a, b), [F.col(f"{x}_arr_us") for x in others]), reduce(lambda a, b: F.least(a, b), [_dep(x) for x in others])]
    return search(*[c.cast("long") for c in given])


def three_phase(spec: JoinSpec, log: DataFrame | None = None, rule: str = "single_event", log_kind: str = "full") -> DataFrame:
    """Every exact result with the phase and time of its emission.

    M at the last arrival if all members were resident then; D at the first probe that
    emitted the combination as one event; otherwise C, partition by partition after the end
    of all inputs. rule='pairwise' is the documented lossy variant: a result whose pairs
    were each covered by some event counts as emitted and gets phase 'lost' if it was not.
    """
    names = spec.names
    end = max(df.agg(F.max("arr_us")).first()[0] or 0 for df in spec.inputs.values())
    rows = joined(spec)
    log = None if log is None else kept_log(log, log_kind)
    probed = F.lit(None).cast("long") if log is None else first_probes(rows, names, log)
    clean = (F.lit(end + 1) + F.col(f"{names[0]}_part")).cast("long")
    rows = rows.withColumn("__m", in_memory(names)).withColumn("__d", probed)
    phase = F.when(F.col("__m"), "M").when(F.col("__d").isNotNull(), "D")
    if rule == "pairwise":
        rows = with_logs(rows, names, log if log is not None else rows.sparkSession.createDataFrame([], LOG))
        every = reduce(lambda a, b: a & b, [pair_covered(a, b) for i, a in enumerate(names) for b in names[i + 1 :]])
        phase = phase.when(every, "lost")
    rows = rows.withColumn("phase", phase.otherwise("C"))
    emit = F.when(F.col("__m"), F.greatest(*[F.col(f"{n}_arr_us") for n in names])).when(F.col("phase") == "D", F.col("__d")).when(F.col("phase") == "C", clean)
    return rows.withColumn("emit_us", emit).drop("__m", "__d", *[f"__log_{n}" for n in names])


def reemitted(spec: JoinSpec, log: DataFrame, log_kind: str = "full") -> DataFrame:
    """What an operator emits that generates M, D and C candidates separately, each filtered by the test.

    Must equal three_phase as a multiset under the full log; with log_kind='last' the
    candidates of D are all probes' but the test knows the last one only, so results repeat.
    """
    names = spec.names
    full = with_logs(joined(spec), names, log)
    probes = F.array_sort(F.array_distinct(F.concat(*[probe_times(names, n) for n in names])))
    cand = full.withColumn("__m", in_memory(names)).withColumn("__p", probes)
    memory = cand.filter("__m").withColumn("phase", F.lit("M"))
    if log_kind == "full":
        disk = cand.filter("not __m and size(__p) > 0").withColumn("phase", F.lit("D"))
    else:
        disk = cand.filter("not __m").withColumn("__p", F.explode("__p")).withColumn("phase", F.lit("D"))
    known = with_logs(joined(spec), names, kept_log(log, log_kind)).withColumn("__m", in_memory(names)).withColumn("__p", F.concat(*[probe_times(names, n) for n in names]))
    rest = known.filter("not __m and size(__p) = 0").withColumn("phase", F.lit("C"))
    keep = ["phase", *[f"{n}_seq" for n in names]]
    return memory.select(keep).unionByName(disk.select(keep)).unionByName(rest.select(keep))


def redundancy_checks(m: int) -> dict[str, int]:
    """Pair tests a result needs: in one m-way operator, and summed over a binary tree's nodes."""
    return {"flat": m * (m - 1) // 2, "tree": sum(range(1, m))}


def redundancy_checks_column(m: Column) -> dict[str, Column]:
    """The same of a column: members of a result that meet in one operator, and node by node."""
    return {"flat": (m * (m - 1) / 2).cast("long"), "tree": F.aggregate(F.filter(F.sequence(F.lit(0).cast("long"), m - 1), lambda i: i > 0), F.lit(0).cast("long"), lambda a, i: a + i)}
