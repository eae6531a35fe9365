"""Queries of plans on a finite processor; registered beside the catalogue's. Their SQL spells each plan's work out."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from nway import workloads as w
from nway.catalogue import _SEEN, FLUX, INFLATE, SECOND, query
from nway.functions import measures
from nway.functions.costs import CostConstants
from nway.live_catalogue import ORACLES, QUERIES
from nway.plans import service, tree

_COSTS = CostConstants.published()


def _curve(spark, d, spec, plan, scale: int):
    return service.served_curve(service.served(spec(spark, d), plan, service.whole_ns(_COSTS, scale)))


def _sql(inputs: str, work: dict[str, str], scale: int) -> str:
    """Served arrivals s(input, arr, results, completion), work in units of (entering, comparisons)."""
    cases = " ".join(f"WHEN '{n}' THEN {w}" for n, w in work.items())
    work_sql = f"(CASE input {cases} END)"
    return f"""WITH {inputs}, {_SEEN},
o AS (SELECT row_number() OVER (ORDER BY arr, r, seq) AS i, input, arr * 1000 AS arr, outputs AS results, {work_sql} AS work FROM f),
q AS (SELECT *, sum(work) OVER (ORDER BY i) AS sw FROM o),
s AS (SELECT *, (sw + max(arr - sw + work) OVER (ORDER BY i))::BIGINT AS completion FROM q),
y AS (SELECT completion // 1000000000 * 1000000 AS bucket_us, sum(results)::BIGINT AS emitted FROM s WHERE results > 0 GROUP BY 1)"""


_READ = " SELECT bucket_us, emitted, sum(emitted) OVER (ORDER BY bucket_us)::BIGINT AS cumulative FROM y"
#: The star a, b, c with c fast: work of each input by plan, in nanoseconds of 602 (hash and move) and 49 (comparison).
_SLOW_2 = 2000
_IN, _CMP = 602 * _SLOW_2, 49 * _SLOW_2
_INFLATING = {
    "right": (tree.flat("abc"), {"a": f"{_IN} + {_CMP} * (s_b + s_b * s_c)", "b": f"{_IN} + {_CMP} * (s_a + s_a * s_c)", "c": f"{_IN} + {_CMP} * (s_a + s_a * s_b)"}),
    "wrong": (tree.flat("cba"), {"a": f"{_IN} + {_CMP} * (s_c + s_c * s_b)", "b": f"{_IN} + {_CMP} * (s_c + s_c * s_a)", "c": f"{_IN} + {_CMP} * (s_b + s_b * s_a)"}),
    "deep": (tree.left_deep("abc"), {"a": f"{_IN} * (1 + s_b) + {_CMP} * (s_b + s_b * s_c)", "b": f"{_IN} * (1 + s_a) + {_CMP} * (s_a + s_a * s_c)", "c": f"{_IN} + {_CMP} * s_a * s_b"}),
    "deep_fast_first": (tree.left_deep("cab"), {"c": f"{_IN} * (1 + s_a) + {_CMP} * (s_a + s_a * s_b)", "a": f"{_IN} * (1 + s_c) + {_CMP} * (s_c + s_c * s_b)", "b": f"{_IN} + {_CMP} * s_c * s_a"}),
}
_SLOW_1 = 1000
_KEYED = {
    name: (plan, {n: x.replace(str(_IN), str(602 * _SLOW_1)).replace(str(_CMP), str(49 * _SLOW_1)) for n, x in _INFLATING[like][1].items()})
    for name, plan, like in (("flat", tree.flat("abc"), "right"), ("high", tree.placed("abc", "c", "high"), "deep"), ("low", tree.placed("abc", "c", "low"), "deep_fast_first"))
}

for _name, (_plan, _work) in _INFLATING.items():

    @query(f"w02_served_{_name}", _sql(INFLATE, _work, _SLOW_2) + _READ)
    def _(spark, d, plan=_plan):
        """Output curve of the inflating join, one slow processor."""
        return _curve(spark, d, w.inflating, plan, _SLOW_2)


for _name, (_plan, _work) in _KEYED.items():

    @query(f"w01_served_{_name}", _sql(FLUX, _work, _SLOW_1) + _READ)
    def _(spark, d, plan=_plan):
        """Output curve of the key-to-key join with a fluctuating input, one slow processor."""
        return _curve(spark, d, w.fluctuating, plan, _SLOW_1)

    @query(f"c14_served_wait_{_name}", _sql(FLUX, _work, _SLOW_1) + " SELECT arr // 1000000000 * 1000000 AS bucket_us, max(completion - arr)::BIGINT AS waiting_ns FROM s GROUP BY 1")
    def _(spark, d, plan=_plan):
        """Backlog by time of arrival, with work from what each arrival meets."""
        return service.longest_wait(service.served(w.fluctuating(spark, d), plan, service.whole_ns(_COSTS, _SLOW_1)))


def _both(work: dict[str, dict[str, str]], inputs: str, scale: int) -> str:
    """The curves of several plans as one table z(plan, bucket_us, emitted, cumulative)."""
    each = " UNION ALL ".join(f"SELECT '{n}' AS plan, * FROM ({_sql(inputs, x, scale)}{_READ})" for n, x in work.items())
    return f"z AS ({each})"


@query(
    "c05_dominance_served",
    "WITH " + _both({n: _INFLATING[n][1] for n in ("right", "deep")}, INFLATE, _SLOW_2) + """,
b AS (SELECT bucket_us, max(cumulative) FILTER (plan = 'right') AS x, max(cumulative) FILTER (plan = 'deep') AS y FROM z GROUP BY bucket_us),
c AS (SELECT bucket_us, coalesce(max(x) OVER (ORDER BY bucket_us), 0) AS x, coalesce(max(y) OVER (ORDER BY bucket_us), 0) AS y FROM b)
SELECT count(*) AS points, count(*) FILTER (x >= y) AS a_at_least, count(*) FILTER (y >= x) AS b_at_least FROM c""",
)
def _(spark, d):
    """The flat operator against the symmetric tree: how many points of time each is ahead at."""
    flat, deep = (_curve(spark, d, w.inflating, _INFLATING[n][0], _SLOW_2) for n in ("right", "deep"))
    return measures.dominance(flat, deep).drop("crossings")


@query(
    "c05_rank_served",
    "WITH " + _both({n: x[1] for n, x in _KEYED.items()}, FLUX, _SLOW_1) + """,
p AS (SELECT (SELECT count(*) FROM orders) // 3 AS t),
m AS (SELECT plan, (CASE WHEN bucket_us >= 1000 * t THEN 1 ELSE 0 END + CASE WHEN bucket_us >= 6500 * t THEN 1 ELSE 0 END) AS phase, sum(emitted)::BIGINT AS emitted FROM z, p GROUP BY ALL)
SELECT phase, plan, emitted, rank() OVER (PARTITION BY phase ORDER BY emitted DESC)::INT AS rank FROM m""",
)
def _(spark, d):
    """Symmetric plans ranked by what they emit while the third input is fast, slow and fast."""
    t = w._rows(spark, d, "orders") // 3
    curves = reduce(lambda a, b: a.unionByName(b), [_curve(spark, d, w.fluctuating, p, _SLOW_1).withColumn("plan", F.lit(n)) for n, (p, _) in _KEYED.items()])
    return measures.rank_by_phase(curves, [1000 * t, 6500 * t]).select("phase", "plan", "emitted", "rank")


for _name, (_plan, _work) in _INFLATING.items():
    _between = {"right": "0", "wrong": "0", "deep": "CASE input WHEN 'a' THEN s_b WHEN 'b' THEN s_a ELSE 0 END", "deep_fast_first": "CASE input WHEN 'c' THEN s_a WHEN 'a' THEN s_c ELSE 0 END"}[_name]

    @query(f"c04_in_flight_{_name}", f"WITH {INFLATE}, {_SEEN} SELECT (count(*) + sum({_between}))::BIGINT AS hashes, sum(outputs)::BIGINT AS results, sum({_between})::BIGINT AS intermediate FROM f")
    def _(spark, d, plan=_plan):
        """Tuples that enter the plan's operators, and those in flight between them."""
        return service.in_flight(service.served(w.inflating(spark, d), plan, service.whole_ns(_COSTS)))


__all__ = ["ORACLES", "QUERIES", "SECOND"]
