"""The engine from SQL: registered functions, a table function and joins given as a JSON specification."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nway.operators import exact
from nway.plans.spec import JoinSpec


class ArrivalProcess:
    """Rows (seq, arr_us) of one stream whose gaps are 1 to 2 * mean - 1, from an integer congruence."""

    def eval(self, n: int, mean_us: int, seed: int):
        at = 0
        for seq in range(n):
            at += 1 + (seq * 48271 + seed) % (2 * mean_us - 1)
            yield seq, at


def star_outputs(*seen: pd.Series) -> pd.Series:
    """Results that an arrival completes: the product of the other inputs' members of its key."""
    out = seen[0].astype("int64")
    for s in seen[1:]:
        out = out * s
    return out


def register(spark: SparkSession) -> None:
    """Registers star_outputs(a, b) and arrival_process(n, mean_us, seed) for SQL."""
    spark.udtf.register("arrival_process", F.udtf(ArrivalProcess, returnType="seq long, arr_us long"))

    @F.pandas_udf("long")
    def outputs(a: pd.Series, b: pd.Series) -> pd.Series:
        return star_outputs(a, b)

    spark.udf.register("star_outputs", outputs)


def sql_join(spark: SparkSession, spec: str) -> DataFrame:
    """Joins views by {"inputs": {name: "SELECT seq, arr_us, ..."}, "equi": [["a.k", "b.k"], ...]}."""
    asked = json.loads(spec)
    return exact.joined(JoinSpec({n: spark.sql(q) for n, q in asked["inputs"].items()}, tuple(tuple(p) for p in asked["equi"])))
