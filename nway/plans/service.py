"""Output curves of plans on a finite processor: every arrival's work by plan, served first in, first out."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nway.functions.costs import CostConstants
from nway.operators.probing import arrival_effects
from nway.plans.spec import JoinSpec
from nway.plans.timing import completion_times
from nway.plans.tree import PlanNode
from nway.sources.tables import carried


def whole_ns(costs: CostConstants, scale: int = 1) -> tuple[int, int, int]:
    """Hash, move and comparison in whole nanoseconds on a processor `scale` times slower."""
    return tuple(scale * round(1e9 * x) for x in (costs.hash, costs.move, costs.comp))


def caused(plan: PlanNode, name: str, costs: tuple[int, int, int]) -> tuple[Column, Column, Column]:
    """(work, results, intermediate tuples) of an arrival of an input of a star, from the earlier members seen_*.

    What enters an operator is hashed and moved once, then meets the tuples stored at the
    other children in their order; each member met is a comparison. What a child stores
    for a key is the product of its inputs' members.
    """
    hash_, move, comp = costs
    stored = lambda child: reduce(lambda a, b: a * b, [F.col(f"seen_{x}") for x in child.leaves()])
    tuples, work, between, at = F.lit(1), F.lit(0), F.lit(0), plan
    path = []
    while not at.name:
        path.append(at)
        at = next(c for c in at.children if name in c.leaves())
    for node in reversed(path):
        if node is not path[-1]:
            between = between + tuples
        work = work + tuples * (hash_ + move)
        for other in (c for c in node.children if name not in c.leaves()):
            tuples = tuples * stored(other)
            work = work + tuples * comp
    return work, tuples, between


def served(spec: JoinSpec, plan: PlanNode, costs: tuple[int, int, int], chunk_us: int = 60_000_000) -> DataFrame:
    """The arrivals of a star with work and completion (ns), results and intermediate tuples under the plan.

    One processor serves all of the plan's operators. No result is built, so the cost is
    linear in the arrivals whatever the results. Nanoseconds of work are summed up in
    decimals: an overloaded processor is done after 2**63 of them.
    """
    rows = arrival_effects(spec, chunk_us=chunk_us)
    case = lambda i: reduce(lambda c, n: c.when(F.col("input") == n, caused(plan, n, costs)[i]), spec.names, F.when(F.lit(False), F.lit(0))).cast("long")
    rows = rows.select("input", "rank", "seq", (F.col("arr_us") * 1000).alias("arr_us"), case(0).cast("decimal(20,0)").alias("work"), case(1).alias("results"), case(2).alias("between"))
    return completion_times(rows, ("arr_us", "rank", "seq"), bucket_us=1_000_000_000)


def served_curve(done: DataFrame, bucket_us: int = 1_000_000) -> DataFrame:
    """(bucket_us, emitted, cumulative): an arrival's results appear when its service ends."""
    per = done.filter("results > 0").groupBy((F.expr(f"completion div {1000 * bucket_us}") * bucket_us).alias("bucket_us")).agg(F.sum("results").cast("long").alias("emitted"))
    return carried(per, "bucket_us", {"cumulative": (F.sum, "emitted")})


def longest_wait(done: DataFrame, bucket_us: int = 1_000_000) -> DataFrame:
    """(bucket_us, waiting_ns): the longest time from arrival to the end of service, by time of arrival."""
    return done.groupBy((F.floor(F.col("arr_us") / (1000 * bucket_us)) * bucket_us).cast("long").alias("bucket_us")).agg(F.max("backlog").cast("long").alias("waiting_ns"))


def in_flight(done: DataFrame) -> DataFrame:
    """(hashes, results, intermediate): totals of a plan; each intermediate tuple is hashed and moved once more."""
    return done.agg((F.count("*") + F.sum("between")).cast("long").alias("hashes"), F.sum("results").cast("long").alias("results"), F.sum("between").cast("long").alias("intermediate"))
