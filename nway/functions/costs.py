"""Cost formulas as column expressions and plain numbers."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class CostConstants:
    """Seconds of one hash, one move of a tuple into a table, one comparison."""

    hash: float
    move: float
    comp: float

    @classmethod
    def published(cls) -> CostConstants:
        """Clock ticks measured on a 1 GHz processor."""
        return cls(175.008e-9, 426.518e-9, 49.133e-9)

    @classmethod
    def calibrate(cls, spark: SparkSession, n: int = 2_000_000) -> CostConstants:
        """Wall seconds a row of three small jobs on this session; a scale, not a law."""

        def spent(df: DataFrame) -> float:
            began = time.perf_counter()
            df.write.format("noop").mode("overwrite").save()
            return (time.perf_counter() - began) / n

        rows = spark.range(n)
        empty = spent(rows)
        return cls(*(max(spent(d) - empty, 1e-12) for d in (rows.select(F.xxhash64("id")), rows.repartition(8, "id"), rows.filter((F.col("id") % 7) == 3))))


def product(xs) -> float:
    return math.prod(xs)


def expected_outputs(n: float, sigma: float, k: int, w: float = 1.0, policy: str = "none") -> float:
    """Results one arrival completes among k equal inputs: (n sigma)^(k-1), less what has been flushed."""
    return (n * sigma) ** (k - 1) * {"none": 1.0, "blind": w ** (k - 1), "aligned": w}[policy]


def transmitted(t: int, n: int, variant: str = "telescoped") -> int:
    """Results of second t for unit rates and selectivities and n inputs.

    telescoped: t^n - (t-1)^n; as_printed: t^n less the plain sum of u^n over earlier u.
    """
    return t**n - (t - 1) ** n if variant == "telescoped" else t**n - sum(u**n for u in range(1, t))


def transmitted_column(t: Column, n: Column, variant: str = "telescoped") -> Column:
    power = lambda x: F.pow(x.cast("double"), n.cast("double"))
    if variant == "telescoped":
        return (power(t) - power(t - 1)).cast("long")
    earlier = F.aggregate(F.filter(F.sequence(F.lit(0), t - 1), lambda u: u > 0), F.lit(0.0), lambda a, u: a + power(u))
    return (power(t) - earlier).cast("long")


def cumulative(t: float, rates, sigmas) -> float:
    return product(sigmas) * product(r * t for r in rates)


def lookups(sigmas, model: str = "full_chain") -> float:
    """Expected look-ups of an arrival: 1 + product of all but the last sigma, or the chain 1 + s1 + s1 s2 + ..."""
    head = list(sigmas)[:-1]
    if model == "full_chain":
        return 1 + (product(head) if head else 0)
    return 1 + sum(product(head[: i + 1]) for i in range(len(head)))


def hit_probability(sigma: float, n: int) -> float:
    return 1 - (1 - sigma) ** n


def arrival_cost(sigmas, c: CostConstants, model: str = "full_chain") -> float:
    return c.hash + c.move + c.comp * lookups(sigmas, model)


def output_rate(t: int, rates, sigmas, c: CostConstants, model: str = "full_chain", variant: str = "telescoped") -> float:
    """Results of second t over the busy seconds a second of arrivals costs (at least one second)."""
    made = product(sigmas) * product(rates) * transmitted(t, len(list(rates)), variant)
    return made / max(utilisation(rates, sigmas, c, model), 1.0)


def utilisation(rates, sigmas, c: CostConstants, model: str = "full_chain") -> float:
    """Busy seconds a second: saturated above 1."""
    return sum(rates) * arrival_cost(sigmas, c, model)


def saturation(rates, sigmas, c: CostConstants, model: str = "full_chain") -> dict[str, float | bool]:
    u = utilisation(rates, sigmas, c, model)
    return {"utilisation": u, "saturated": u > 1, "gap_ratio": u * max(rates), "per_arrival": arrival_cost(sigmas, c, model)}


def intermediate_size(sizes, sigmas) -> float:
    return product(sigmas) * product(sizes)


def store_cost(left, left_sigmas, right, right_sigmas, c: CostConstants) -> float:
    """Hash and move of the two intermediate sets of a split."""
    return (c.hash + c.move) * (intermediate_size(left, left_sigmas) + intermediate_size(right, right_sigmas))


def discard_cost(left, left_sigmas, right, right_sigmas, c: CostConstants, variant: str = "as_printed") -> float:
    """Partial matches built and thrown away in one operator: one side's size times the other's chance to fail."""
    fails = (lambda s: sum(1 - x for x in s)) if variant == "as_printed" else (lambda s: 1 - product(s))
    return c.comp * (intermediate_size(left, left_sigmas) * fails(right_sigmas) + intermediate_size(right, right_sigmas) * fails(left_sigmas)) * max(1, len(left) + len(right) - 2)


def should_split(left, left_sigmas, right, right_sigmas, c: CostConstants, variant: str = "as_printed") -> bool:
    return discard_cost(left, left_sigmas, right, right_sigmas, c, variant) > store_cost(left, left_sigmas, right, right_sigmas, c)


def column_product(columns) -> Column:
    return reduce(lambda a, b: a * b, columns)
