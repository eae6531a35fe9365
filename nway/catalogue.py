"""Queries of the engine and their oracle SQL; each oracle states the definition, each query the scalable form."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nway import workloads as w
from nway.functions import costs, measures
from nway.operators import exact, phases, probing, residency, windows
from nway.plans import optimize, timing, tree
from nway.plans.spec import JoinSpec, WindowPred
from nway.sources.tables import load

QUERIES: dict = {}
ORACLES: dict = {}
SECOND = 1_000_000

# ---- streams of the workloads in SQL ----
_N = "(SELECT count(*) FROM orders)"
FLUX = f"""a AS (SELECT o_orderkey AS seq, 5000 * (o_orderkey + 1) AS arr, o_orderkey AS k FROM orders WHERE o_orderkey < {_N} // 2),
b AS (SELECT seq, 5000 * (seq + 1) AS arr, k FROM (SELECT row_number() OVER (ORDER BY k) - 1 AS seq, k FROM (SELECT DISTINCT l_orderkey AS k FROM lineitem WHERE l_orderkey < {_N} // 2))),
c AS (SELECT seq, CASE WHEN seq < t THEN 1000 * (seq + 1) WHEN seq < 2 * t THEN 1000 * t + 5500 * (seq + 1 - t) ELSE 6500 * t + 1000 * (seq + 1 - 2 * t) END AS arr, k
  FROM (SELECT (o_orderkey * 7919) % {_N} AS seq, o_orderkey AS k, {_N} // 3 AS t FROM orders))"""


def inflated(g: tuple[int, int, int] = (20000, 20000, 5000), values: int = 1000) -> str:
    n = "(SELECT count(*) FROM events)"
    return f"""a AS (SELECT event_id AS seq, {g[0]} * (event_id + 1) AS arr, event_id % {values} AS k FROM events),
b AS (SELECT o_orderkey AS seq, {g[1]} * (o_orderkey + 1) AS arr, o_orderkey % {values} AS k FROM orders),
c AS (SELECT (event_id * 7919) % {n} AS seq, {g[2]} * ((event_id * 7919) % {n} + 1) AS arr, event_id % {values} AS k FROM events)"""


INFLATE = inflated()
_TAGGED = "t AS (SELECT 'a' AS input, 0 AS r, seq, arr, k FROM a UNION ALL SELECT 'b', 1, seq, arr, k FROM b UNION ALL SELECT 'c', 2, seq, arr, k FROM c)"
#: Earlier members of each input with the arrival's key, counted in a window over the merged order.
_SEEN = _TAGGED + """, e AS (SELECT *, """ + ", ".join(
    f"coalesce(sum(CASE WHEN input = '{n}' THEN 1 ELSE 0 END) OVER (PARTITION BY k ORDER BY arr, r, seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS s_{n}" for n in "abc"
) + " FROM t), f AS (SELECT *, CASE input WHEN 'a' THEN s_b * s_c WHEN 'b' THEN s_a * s_c ELSE s_a * s_b END AS outputs FROM e)"
_STAR = "j AS (SELECT a.seq AS a_seq, b.seq AS b_seq, c.seq AS c_seq, greatest(a.arr, b.arr, c.arr) AS emit_us, a.arr AS a_arr, b.arr AS b_arr, c.arr AS c_arr, a.k AS k FROM a JOIN b ON a.k = b.k JOIN c ON b.k = c.k)"
_CURVE = "SELECT emit_us // 1000000 * 1000000 AS bucket_us, count(*) AS emitted, sum(count(*)) OVER (ORDER BY emit_us // 1000000)::BIGINT AS cumulative FROM j GROUP BY emit_us // 1000000"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _seqs(rows: DataFrame, names, *more) -> DataFrame:
    return rows.select(*[F.col(f"{n}_seq").cast("long").alias(f"{n}_seq") for n in names], *more)


# ---- M1: exact joins ----


@query("m01_star_join", f"WITH {FLUX}, {_STAR} SELECT a_seq, b_seq, c_seq, emit_us, CASE WHEN c_arr = emit_us THEN 'c' WHEN b_arr = emit_us THEN 'b' ELSE 'a' END AS last_input FROM j")
def _(spark, d):
    return _seqs(exact.symmetric_join(w.fluctuating(spark, d)), "abc", "emit_us", "last_input")


@query("m01_two_way", f"WITH {FLUX} SELECT a.seq AS a_seq, c.seq AS c_seq, greatest(a.arr, c.arr) AS emit_us FROM a JOIN c ON a.k = c.k")
def _(spark, d):
    return _seqs(exact.symmetric_join(w.fluctuating(spark, d).part(("a", "c"))), "ac", "emit_us")


_SIX = """li AS (SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS seq, * FROM lineitem),
j AS (SELECT li.seq AS l_seq, o_orderkey, p_partkey, s_suppkey, c_custkey, n_nationkey::BIGINT AS n_nationkey,
  greatest(1000 * (li.seq + 1), 4000 * (o_orderkey + 1), 20000 * (p_partkey + 1), 50000 * (s_suppkey + 1), 30000 * (c_custkey + 1), 100000 * (n_nationkey + 1)) AS emit_us
  FROM li JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)"""


@query("m01_chain_join", "SELECT o_orderkey AS orders_seq, c_custkey AS customer_seq, n_nationkey::BIGINT AS nation_seq, greatest(4000 * (o_orderkey + 1), 30000 * (c_custkey + 1), 100000 * (n_nationkey + 1)) AS emit_us FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey")
def _(spark, d):
    return _seqs(exact.symmetric_join(w.six_way(spark, d).part(("orders", "customer", "nation"))), ("orders", "customer", "nation"), "emit_us")


_BRIDGED = """a AS (SELECT c_custkey AS seq, 1000 * (c_custkey + 1) AS arr, c_custkey AS k FROM customer),
b AS (SELECT o_orderkey AS seq, 5000 * (o_orderkey + 1) AS arr, o_custkey AS k, o_orderkey AS bridge FROM orders),
c AS (SELECT (o_orderkey * 7919) % (SELECT count(*) FROM orders) AS seq, 5000 * ((o_orderkey * 7919) % (SELECT count(*) FROM orders) + 1) AS arr, o_orderkey % (SELECT count(*) FROM customer) AS k FROM orders),
d AS (SELECT p_partkey AS seq, 1000 * (p_partkey + 1) AS arr, p_partkey AS k FROM part),
""" + ",\n".join(
    f"{n} AS (SELECT row_number() OVER (ORDER BY l_orderkey) - 1 AS seq, 5000 * row_number() OVER (ORDER BY l_orderkey) AS arr, l_partkey AS k, l_orderkey AS bridge FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {', '.join(x + s for x in ('l_linenumber', 'l_partkey', 'l_suppkey', 'l_quantity', 'l_extendedprice', 'l_discount', 'l_tax', 'l_returnflag', 'l_linestatus', 'l_shipdate'))}) AS r FROM lineitem) WHERE r = 1)"
    for n, s in (("e", ""), ("f", " DESC"))
) + """, j AS (SELECT b.seq AS b_seq, greatest(a.arr, b.arr, c.arr, d.arr, e.arr, f.arr) AS emit_us FROM a JOIN b ON a.k = b.k JOIN c ON b.k = c.k JOIN e ON b.bridge = e.bridge JOIN d ON d.k = e.k JOIN f ON e.k = f.k)"""


@query("m01_bridged", f"WITH {_BRIDGED} SELECT b_seq, count(*) AS n, max(emit_us) AS last_us FROM j GROUP BY b_seq")
def _(spark, d):
    return exact.symmetric_join(w.bridged_stars(spark, d), ("a", "b", "c", "e", "d", "f")).groupBy("b_seq").agg(F.count("*").alias("n"), F.max("emit_us").alias("last_us"))


@query("m01_cyclic", "SELECT l_orderkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey GROUP BY l_orderkey")
def _(spark, d):
    one = lambda t, *c: load(spark, d, t).select(F.lit(0).cast("long").alias("seq"), F.lit(0).cast("long").alias("arr_us"), *c)
    spec = JoinSpec(
        {"l": one("lineitem", "l_orderkey", "l_suppkey"), "o": one("orders", "o_orderkey", "o_custkey"), "c": one("customer", "c_custkey", "c_nationkey"), "s": one("supplier", "s_suppkey", "s_nationkey")},
        (("l.l_orderkey", "o.o_orderkey"), ("o.o_custkey", "c.c_custkey"), ("l.l_suppkey", "s.s_suppkey"), ("c.c_nationkey", "s.s_nationkey")),
    )
    return exact.joined(spec).groupBy("l_l_orderkey").agg(F.count("*").alias("n")).withColumnRenamed("l_l_orderkey", "l_orderkey")


@query("m01_string_key", "SELECT x.doc_id AS x_seq, y.doc_id AS y_seq FROM documents x JOIN documents y ON x.text = y.text WHERE x.doc_id < y.doc_id")
def _(spark, d):
    return _seqs(exact.joined(w.copies(spark, d)), "xy").filter("x_seq < y_seq")


@query("m01_null_key", "WITH x AS (SELECT event_id AS seq, CASE WHEN event_id % 3 > 0 THEN event_id % 50 END AS k FROM events WHERE event_id < 500) SELECT x.seq AS x_seq, y.seq AS y_seq FROM x JOIN x y ON x.k = y.k")
def _(spark, d):
    e = load(spark, d, "events").filter("event_id < 500").select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"), F.when(F.col("event_id") % 3 > 0, F.col("event_id") % 50).alias("k"))
    return _seqs(exact.joined(JoinSpec({"x": e, "y": e}, (("x.k", "y.k"),))), "xy")


@query("m01_composite_key", "SELECT x.event_id AS x_seq, y.event_id AS y_seq FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = y.event_type WHERE x.event_id % 10 = 0 AND y.event_id % 10 = 1")
def _(spark, d):
    part = lambda r: load(spark, d, "events").filter(F.col("event_id") % 10 == r).select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"), F.struct("user_id", "event_type").alias("k"))
    return _seqs(exact.joined(JoinSpec({"x": part(0), "y": part(1)}, (("x.k", "y.k"),))), "xy")


@query("m01_null_key_counts", "SELECT k, count(*) * count(*) AS n FROM (SELECT CASE WHEN event_id % 3 > 0 THEN event_id % 50 END AS k FROM events) WHERE k IS NOT NULL GROUP BY k")
def _(spark, d):
    e = load(spark, d, "events").select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"), F.when(F.col("event_id") % 3 > 0, F.col("event_id") % 50).alias("k"))
    return probing.arrival_effects(JoinSpec({"x": e, "y": e}, (("x.k", "y.k"),))).filter("key is not null").groupBy(F.col("key").alias("k")).agg(F.sum("outputs").cast("long").alias("n"))


@query("m01_composite_key_counts", "SELECT user_id, event_type, count(*) * count(*) AS n FROM events GROUP BY user_id, event_type")
def _(spark, d):
    e = load(spark, d, "events").select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"), F.struct("user_id", "event_type").alias("k"))
    made = probing.arrival_effects(JoinSpec({"x": e, "y": e}, (("x.k", "y.k"),)))
    return made.groupBy("key").agg(F.sum("outputs").cast("long").alias("n")).select("key.user_id", "key.event_type", "n")


@query("m01_salted_star", f"WITH {FLUX}, {_STAR} SELECT a_seq, b_seq, c_seq, emit_us FROM j")
def _(spark, d):
    return _seqs(exact.salted_star(w.fluctuating(spark, d), "c", 4), "abc", "emit_us")


# ---- M2..M6: counting form, probe orders, selectivities ----
_W, _R = {"a": ("b", "c"), "b": ("a", "c"), "c": ("a", "b")}, {"a": ("c", "b"), "b": ("c", "a"), "c": ("b", "a")}


@query("m02_arrival_effects", f"WITH {INFLATE}, {_SEEN} SELECT input, seq, arr AS arr_us, s_a AS seen_a, s_b AS seen_b, s_c AS seen_c, outputs FROM f")
def _(spark, d):
    return probing.arrival_effects(w.inflating(spark, d)).drop("rank", "key")


def _trace_sql(order: dict) -> str:
    arms = []
    for n, (x, y) in order.items():
        arms.append(f"SELECT input, seq, CASE WHEN s_{x} > 0 THEN 2 ELSE 1 END::BIGINT AS lookups, s_{x}::BIGINT AS temp, (s_{x} + s_{x} * s_{y})::BIGINT AS candidates, CASE WHEN s_{x} * s_{y} = 0 THEN s_{x} ELSE 0 END::BIGINT AS discarded, CASE WHEN s_{x} = 0 THEN 1 WHEN s_{y} = 0 THEN 2 END::BIGINT AS missed_at FROM f WHERE input = '{n}'")
    return " UNION ALL ".join(arms)


for _name, _order in (("right", _R), ("wrong", _W)):

    @query(f"m03_probe_trace_{_name}", f"WITH {INFLATE}, {_SEEN} {_trace_sql(_order)}")
    def _(spark, d, order=_order):
        return probing.probe_trace(w.inflating(spark, d), order).select("input", "seq", "lookups", "temp", "candidates", "discarded", "missed_at")


_SIGMA = "SELECT {0} AS left_input, {1} AS right_input, (SELECT count(*) FROM {2} x JOIN {3} y ON x.k = y.k)::BIGINT AS matches, round((SELECT count(*) FROM {2} x JOIN {3} y ON x.k = y.k) / ((SELECT count(*) FROM {2})::DOUBLE * (SELECT count(*) FROM {3})), 9) AS sigma"
_PAIRS = " UNION ALL ".join(_SIGMA.format(f"'{x}'", f"'{y}'", x, y) for x, y in ("ab", "ac", "bc"))


@query("m05_selectivity_exact", f"WITH {FLUX} {_PAIRS}")
def _(spark, d):
    return probing.selectivities(w.fluctuating(spark, d)).withColumn("sigma", F.round("sigma", 9))


def _order_sql(weight: str, direction: str = "") -> str:
    return f"WITH {FLUX}, p AS ({_PAIRS}), q AS (SELECT left_input AS input, right_input AS target, sigma FROM p UNION ALL SELECT right_input, left_input, sigma FROM p) SELECT input, row_number() OVER (PARTITION BY input ORDER BY {weight} {direction}, target)::INT AS rank, target FROM q"


for _name, _kind, _weight, _direction in (("static", "static", "sigma", ""), ("declared_worst", "worst", "sigma", "DESC"), ("adaptive", "adaptive", "sigma * CASE target WHEN 'a' THEN 10 WHEN 'b' THEN 4000 ELSE 300 END", "")):

    @query(f"m04_orders_{_name}", _order_sql(_weight, _direction))
    def _(spark, d, kind=_kind):
        sel = probing.selectivities(w.fluctuating(spark, d)).withColumn("sigma", F.round("sigma", 9))
        return probing.probe_orders(sel, kind, {"a": 10, "b": 4000, "c": 300})


@query("m05_selectivity_over_time", f"""WITH {FLUX}, b5 AS (SELECT DISTINCT arr // 5000000 AS bucket FROM (SELECT arr FROM a UNION ALL SELECT arr FROM b)),
x AS (SELECT bucket, (SELECT count(*) FROM a WHERE arr // 5000000 <= bucket) AS na, (SELECT count(*) FROM b WHERE arr // 5000000 <= bucket) AS nb, (SELECT count(*) FROM a JOIN b ON a.k = b.k WHERE greatest(a.arr, b.arr) // 5000000 <= bucket) AS m FROM b5)
SELECT bucket, m::BIGINT AS matches, round(m / (na::DOUBLE * nb), 9) AS sigma FROM x""")
def _(spark, d):
    return probing.selectivity_over_time(w.fluctuating(spark, d), "a", "b", 5 * SECOND).withColumn("sigma", F.round("sigma", 9))


@query("m06_recomputation", f"WITH {INFLATE}, {_SEEN}, t2 AS ({_trace_sql(_R)}), x AS (SELECT t2.*, row_number() OVER (PARTITION BY f.input, f.k ORDER BY f.arr, f.seq) AS nth FROM t2 JOIN f USING (input, seq)) SELECT input, sum(temp)::BIGINT AS built, sum(discarded)::BIGINT AS discarded, sum(CASE WHEN nth > 1 THEN temp ELSE 0 END)::BIGINT AS rebuilt FROM x GROUP BY input")
def _(spark, d):
    return probing.recomputation(w.inflating(spark, d), _R)


@query("w06_rebuild_case", "SELECT input, built * n AS built, discarded * n AS discarded, rebuilt * n AS rebuilt FROM (VALUES ('a', 6::BIGINT, 6::BIGINT, 6::BIGINT), ('b', 10::BIGINT, 10::BIGINT, 9::BIGINT), ('c', 4::BIGINT, 0::BIGINT, 0::BIGINT)) AS t(input, built, discarded, rebuilt), (SELECT count(c_custkey) AS n FROM customer)")
def _(spark, d):
    """The case of every customer, all at the same times."""
    return probing.recomputation(w.rebuild_case(spark, load(spark, d, "customer").select(F.col("c_custkey").alias("key"))), _W)


# ---- M7..M12, M19: overflow ----
_PART = lambda k, p: f"(({k}) * 48271 + 11) % {p}"
_INF = 2**62


def _resident_sql(policy: str) -> str:
    if policy == "fifo":
        return ", ".join(f"r{n} AS (SELECT x.*, coalesce(y.arr, {_INF}) AS dep FROM {n} x LEFT JOIN {n} y ON y.seq = x.seq + 2000)" for n in "abc")
    if policy == "blind":
        return ", ".join(f"r{n} AS (SELECT *, CASE WHEN (seq * 48271 + 11) % 1000 < 500 THEN {_INF} ELSE arr END AS dep FROM {n})" for n in "abc")
    return ", ".join(
        f"b{n} AS (SELECT *, {_PART('k', 16)} AS part, (row_number() OVER (PARTITION BY {_PART('k', 16)} ORDER BY seq) - 1) // 100 AS batch FROM {n}), "
        f"r{n} AS (SELECT x.seq, x.arr, x.k, coalesce(y.dep, {_INF}) AS dep FROM b{n} x LEFT JOIN (SELECT part, batch - 1 AS batch, min(arr) AS dep FROM b{n} GROUP BY ALL) y USING (part, batch))"
        for n in "abc"
    )


_MEMORY = "m AS (SELECT a.seq AS a_seq, b.seq AS b_seq, c.seq AS c_seq, greatest(a.arr, b.arr, c.arr) AS emit_us FROM ra a JOIN rb b ON a.k = b.k JOIN rc c ON b.k = c.k WHERE greatest(a.arr, b.arr, c.arr) < least(a.dep, b.dep, c.dep))"
_QUOTAS = {"fifo": {"policy": "fifo", "quota": 2000}, "partition_full": {"policy": "partition_full", "quota": 100}, "blind": {"policy": "blind", "resident_fraction": 0.5}}
for _policy, _options in _QUOTAS.items():

    @query(f"m07_{_policy}", f"WITH {FLUX}, {_resident_sql(_policy)}, {_MEMORY} SELECT * FROM m")
    def _(spark, d, options=_options):
        rows = phases.three_phase(residency.residency(w.fluctuating(spark, d), **options))
        return _seqs(rows.filter("phase = 'M'"), "abc", "emit_us")


_GRID = "h AS (SELECT {0} AS part, arr // 1000000 AS bucket, input, count(*) AS n FROM t GROUP BY ALL), g AS (SELECT p.part, q.bucket{1} FROM (SELECT DISTINCT part{1} FROM h) p, (SELECT DISTINCT bucket FROM h) q)"


def _schedule_sql(lazy: bool, budget: int, parts: int = 16) -> str:
    side = ", input" if lazy else ""
    same = " AND h.input = g.input" if lazy else ""
    keys = "part, input" if lazy else "part"
    held = f"held AS (SELECT g.part, g.bucket{', g.input' if lazy else ''}, (SELECT coalesce(sum(n), 0) FROM h WHERE h.part = g.part AND h.bucket <= g.bucket{same}) AS n FROM g)"
    match = " AND y.input = x.input" if lazy else ""
    every = f"total AS (SELECT x.*, (SELECT sum(n) FROM held y WHERE y.bucket = x.bucket AND y.part >= x.part{match}) AS total FROM held x)"
    return f"{_TAGGED}, {_GRID.format(_PART('k', parts), side)}, {held}, {every}, s AS (SELECT {keys}, (min(bucket) + 1) * 1000000 AS flush_us FROM total WHERE total > {budget} GROUP BY ALL)"


@query("m07_aligned_schedule", f"WITH {FLUX}, {_schedule_sql(False, 12000)} SELECT part::INT AS part, flush_us::BIGINT AS flush_us FROM s")
def _(spark, d):
    return residency.aligned_schedule(w.fluctuating(spark, d), 16, 12000, SECOND)


@query("m07_aligned_lazy_schedule", f"WITH {FLUX}, {_schedule_sql(True, 4000)} SELECT part::INT AS part, input, flush_us::BIGINT AS flush_us FROM s")
def _(spark, d):
    return residency.aligned_schedule(w.fluctuating(spark, d), 16, 12000, SECOND, lazy=True)


@query("m07_aligned_phase", f"WITH {FLUX}, {_STAR}, {_schedule_sql(False, 12000)} SELECT a_seq, b_seq, c_seq, CASE WHEN flush_us IS NULL OR emit_us < flush_us THEN 'M' ELSE 'C' END AS phase FROM j LEFT JOIN s ON s.part = {_PART('j.k', 16)}")
def _(spark, d):
    spec = residency.residency(w.fluctuating(spark, d), "aligned", budget=12000)
    return _seqs(phases.three_phase(spec), "abc", "phase")


@query("m07_aligned_largest")
def _(spark, d):
    return residency.aligned_schedule(w.fluctuating(spark, d), 16, 12000, SECOND, victim="largest")


@query("m09_idle", f"WITH {FLUX}, {_TAGGED}, g AS (SELECT arr AS begin_us, lead(arr) OVER (ORDER BY arr) AS end_us FROM t) SELECT begin_us, end_us FROM g WHERE end_us - begin_us > 4999")
def _(spark, d):
    return phases.idle_periods(w.fluctuating(spark, d), 4999)


_PROBES = [("a", 3, 9_000_000, 8_000_000), ("b", 5, 15_000_000, 15_000_000), ("c", 7, 20_000_000, 19_500_000), ("a", 3, 26_000_000, 25_000_000), ("b", 7, 30_000_000, 29_000_000), ("c", 3, 33_000_000, 33_000_000)]
_LOG = "lg AS (SELECT * FROM (VALUES " + ", ".join(str(x) for x in _PROBES) + ") AS t(input, part, probed, last))"
_EVENT = {i: " AND ".join([f"lg.input = '{i}' AND lg.part = {_PART('a.k', 16)} AND {i}.dep <= lg.last", *[f"{x}.arr < lg.probed AND lg.probed < {x}.dep" for x in "abc" if x != i]]) for i in "abc"}
_PHASES = f"""ph AS (SELECT a.seq AS a_seq, b.seq AS b_seq, c.seq AS c_seq, {_PART('a.k', 16)} AS part, greatest(a.arr, b.arr, c.arr) AS top, least(a.dep, b.dep, c.dep) AS low,
  least(""" + ", ".join(f"coalesce((SELECT min(lg.probed) FROM lg WHERE {_EVENT[i]}), {_INF})" for i in "abc") + f""") AS probe FROM ra a JOIN rb b ON a.k = b.k JOIN rc c ON b.k = c.k),
pf AS (SELECT *, CASE WHEN top < low THEN 'M' WHEN probe < {_INF} THEN 'D' ELSE 'C' END AS phase, (SELECT max(arr) FROM (SELECT arr FROM a UNION ALL SELECT arr FROM b UNION ALL SELECT arr FROM c)) AS fin FROM ph)"""


def _fifo_with_log(spark, d):
    spec = residency.residency(w.fluctuating(spark, d), "fifo", quota=2000, parts=16)
    return spec, spark.createDataFrame(_PROBES, phases.LOG)


_PHASED = f"WITH {FLUX}, {_resident_sql('fifo')}, {_LOG}, {_PHASES} "


@query("m08_phase_m", _PHASED + "SELECT a_seq, b_seq, c_seq, top AS emit_us FROM pf WHERE phase = 'M'")
def _(spark, d):
    return _seqs(phases.three_phase(*_fifo_with_log(spark, d)).filter("phase = 'M'"), "abc", "emit_us")


@query("m10_phase_d", _PHASED + "SELECT a_seq, b_seq, c_seq, probe AS emit_us FROM pf WHERE phase = 'D'")
def _(spark, d):
    return _seqs(phases.three_phase(*_fifo_with_log(spark, d)).filter("phase = 'D'"), "abc", "emit_us")


@query("m11_cleanup", _PHASED + "SELECT a_seq, b_seq, c_seq, (fin + 1 + part)::BIGINT AS emit_us FROM pf WHERE phase = 'C'")
def _(spark, d):
    return _seqs(phases.three_phase(*_fifo_with_log(spark, d)).filter("phase = 'C'"), "abc", "emit_us")


@query("m12_exactly_once", _PHASED + "SELECT phase, count(*) AS n, count(DISTINCT a_seq) AS n_distinct FROM pf GROUP BY phase")
def _(spark, d):
    return phases.reemitted(*_fifo_with_log(spark, d)).groupBy("phase").agg(F.count("*").alias("n"), F.countDistinct("a_seq").alias("n_distinct"))


@query("m12_pairwise_loss", """WITH x AS (SELECT o_custkey % 2 = 1 AS apart FROM orders) SELECT 'single_event' AS rule, 'C' AS phase, count(*) AS n FROM x
UNION ALL SELECT 'pairwise', CASE WHEN apart THEN 'C' ELSE 'lost' END, count(*) FROM x GROUP BY ALL""")
def _(spark, d):
    """A triple an order: every pair is covered by some event, yet it was never emitted; orders of odd customers miss one pair."""
    o = load(spark, d, "orders").select(F.col("o_orderkey").alias("seq"), F.col("o_orderkey").alias("k"), F.lit(0).alias("part"), (F.col("o_custkey") % 2 == 1).alias("apart"))
    row = lambda arr, dep: o.withColumns({"arr_us": F.lit(arr).cast("long") if isinstance(arr, int) else arr.cast("long"), "dep_us": F.lit(dep).cast("long")}).drop("apart")
    spec = JoinSpec({"a": row(1, 4), "b": row(F.when(F.col("apart"), 5).otherwise(3), 8), "c": row(6, None)}, (("a.k", "b.k"), ("b.k", "c.k")))
    log = spark.createDataFrame([("a", 0, 9, 4)], phases.LOG)
    counts = lambda rule: phases.three_phase(spec, log, rule).groupBy("phase").agg(F.count("*").alias("n")).select(F.lit(rule).alias("rule"), "phase", "n")
    return counts("single_event").unionByName(counts("pairwise"))


@query("m12_redundancy_checks", """WITH l AS (SELECT l_orderkey, row_number() OVER (PARTITION BY l_orderkey) AS r FROM lineitem), m AS (SELECT l_orderkey, count(*) AS m, sum(r - 1)::BIGINT AS pairs FROM l GROUP BY l_orderkey)
SELECT m::BIGINT AS m, count(*) AS results, sum(pairs)::BIGINT AS flat, sum(pairs)::BIGINT AS tree FROM m GROUP BY m""")
def _(spark, d):
    """An order's lines as the members of one result."""
    m = load(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("m")).groupBy("m").agg(F.count("*").alias("results"))
    return m.select("m", "results", *[(F.col("results") * x).cast("long").alias(n) for n, x in phases.redundancy_checks_column(F.col("m")).items()])


@query("m10_disk_probes")
def _(spark, d):
    spec = residency.residency(w.fluctuating(spark, d), "fifo", quota=2000, parts=16)
    return phases.disk_probes(spec, phases.idle_periods(spec, 4999), 4999, 16, "largest")


@query("m19_example", "SELECT t.*, (SELECT count(c_custkey) FROM customer) AS n FROM (VALUES ('M', 2::BIGINT, 2::BIGINT, 2::BIGINT, 16::BIGINT), ('D', 3::BIGINT, 0::BIGINT, 3::BIGINT, 18::BIGINT), ('C', 0::BIGINT, 0::BIGINT, 3::BIGINT, 18::BIGINT)) AS t(phase, s1_seq, s2_seq, s3_seq, emit_us)")
def _(spark, d):
    """The worked example of every customer, all at the same times."""
    keys = load(spark, d, "customer").select(F.col("c_custkey").alias("key"))
    places = [F.expr(f"{n}_seq div {n}_many").alias(f"{n}_seq") for n in ("s1", "s2", "s3")]
    rows = phases.three_phase(w.example(spark, keys), spark.createDataFrame(w.EXAMPLE_LOG, phases.LOG)).select("phase", *places, "emit_us")
    return rows.groupBy(*rows.columns).agg(F.count("*").alias("n"))


# ---- M13, M15, M16 ----
_ROWS = "z AS (SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS seq, l_partkey AS k, l_returnflag AS f, (SELECT count(*) FROM lineitem) // 100 AS h FROM lineitem), j AS (SELECT a.seq AS a_seq, b.seq AS b_seq, c.seq AS c_seq, 1000 * (greatest(a.seq, b.seq, c.seq) + 1) AS emit_us FROM z a JOIN z b ON a.k = b.k AND abs(a.seq - b.seq) <= a.h JOIN z c ON b.k = c.k AND abs(b.seq - c.seq) <= b.h WHERE a.f = 'A' AND b.f = 'R' AND c.f = 'N')"
_TIME = "e AS (SELECT event_id AS seq, epoch_us(ts) AS t, user_id AS k, event_type AS y FROM events), j AS (SELECT a.seq AS click_seq, b.seq AS view_seq, c.seq AS purchase_seq, greatest(a.t, b.t, c.t) AS emit_us FROM e a JOIN e b ON a.k = b.k AND abs(a.t - b.t) <= 21600000000 JOIN e c ON b.k = c.k AND abs(b.t - c.t) <= 21600000000 WHERE a.y = 'click' AND b.y = 'view' AND c.y = 'purchase')"


@query("m13_rows_window", f"WITH {_ROWS} SELECT * FROM j")
def _(spark, d):
    return _seqs(windows.window_join(w.windowed(spark, d)), "abc", "emit_us")


@query("m13_time_window", f"WITH {_TIME} SELECT * FROM j")
def _(spark, d):
    return _seqs(windows.window_join(w.clicks(spark, d)), ("click", "view", "purchase"), "emit_us")


@query("m13_window_state", "WITH z AS (SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS seq, (SELECT count(*) FROM lineitem) // 100 AS h FROM lineitem), s AS (SELECT seq AS t, 1 AS d FROM z UNION ALL SELECT seq + h + 1, -1 FROM z), g AS (SELECT t // 1000 AS bucket, sum(d) AS d FROM s GROUP BY 1), r AS (SELECT bucket, (sum(d) OVER (ORDER BY bucket))::BIGINT AS state FROM g) SELECT *, max(state) OVER (ORDER BY bucket) AS peak FROM r")
def _(spark, d):
    return windows.window_state(w.windowed(spark, d), 1000)


@query("m13_band_join", "SELECT x.event_id AS x_seq, y.event_id AS y_seq FROM events x JOIN events y ON abs(x.event_id - y.event_id) <= 3 WHERE x.event_type = 'click' AND y.event_type = 'purchase'")
def _(spark, d):
    part = lambda kind: load(spark, d, "events").filter(F.col("event_type") == kind).select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"))
    return windows.band_join(part("click"), part("purchase"), ("x", "y"), 3).select("x_seq", "y_seq")


@query("m15_hypercube", f"WITH {_SIX} SELECT l_seq, emit_us FROM j")
def _(spark, d):
    spec = w.six_way(spark, d)
    shares = {i: (2 if any(s in ("lineitem.l_orderkey", "lineitem.l_partkey", "orders.o_custkey") for s in c) else 1) for i, c in enumerate(spec.classes())}
    return exact.hypercube_join(spec, shares).select(F.col("lineitem_seq").alias("l_seq"), "emit_us")


@query("m16_first_k", f"WITH {INFLATE}, {_STAR} SELECT a_seq, b_seq, c_seq, emit_us FROM j ORDER BY emit_us, a_seq, b_seq, c_seq LIMIT 1000")
def _(spark, d):
    return _seqs(exact.first_results(w.inflating(spark, d), 1000), "abc", "emit_us")


# ---- baselines ----


@query("b01_blocking", f"WITH {FLUX} SELECT a.seq AS a_seq, b.seq AS b_seq, c.seq AS c_seq, greatest(c.arr, (SELECT max(arr) FROM a), (SELECT max(arr) FROM b)) AS emit_us FROM a JOIN b ON a.k = b.k JOIN c ON b.k = c.k")
def _(spark, d):
    return _seqs(tree.blocking_tree(w.fluctuating(spark, d), ("c", "a", "b")), "abc", "emit_us")


for _name, _plan in (("deep", tree.left_deep("abc")), ("right_deep", tree.right_deep("abc")), ("high", tree.placed("abc", "c", "high")), ("low", tree.placed("abc", "c", "low"))):

    @query(f"b02_sym_{_name}", f"WITH {FLUX}, {_STAR} SELECT a_seq, b_seq, c_seq, emit_us FROM j")
    def _(spark, d, plan=_plan):
        return _seqs(tree.symmetric_tree(w.fluctuating(spark, d), plan), "abc", "emit_us")


@query("b02_sym_bushy", f"WITH {_SIX} SELECT l_seq, emit_us FROM j")
def _(spark, d):
    return tree.execute(w.six_way(spark, d), w.six_way_plans()["bushy"]).select(F.col("lineitem_seq").alias("l_seq"), "emit_us")


@query("b03_spill", f"WITH {FLUX}, {_STAR} SELECT a_seq, b_seq, c_seq FROM j")
def _(spark, d):
    m = F.col("members")
    return tree.spill_tree(w.fluctuating(spark, d), ("a", "b", "c"), 2000).select(m[0].alias("a_seq"), m[1].alias("b_seq"), m[2].alias("c_seq"))


@query("b04_hybrid", f"WITH {FLUX} SELECT a.seq AS a_seq, c.seq AS c_seq, CASE WHEN {_PART('a.k', 16)} < 5 THEN 'M' ELSE 'C' END AS phase, CASE WHEN {_PART('a.k', 16)} < 5 THEN greatest(c.arr, (SELECT max(arr) FROM a)) ELSE greatest((SELECT max(arr) FROM a), (SELECT max(arr) FROM c)) + 1 + {_PART('a.k', 16)} END::BIGINT AS emit_us FROM a JOIN c ON a.k = c.k")
def _(spark, d):
    return _seqs(tree.hybrid_hash(w.fluctuating(spark, d).part(("a", "c")), 16, 5), "ac", "phase", "emit_us")


@query("b06_brute", "SELECT n_nationkey::BIGINT AS n_seq, s_suppkey AS s_seq FROM nation JOIN supplier ON n_nationkey = s_nationkey")
def _(spark, d):
    own = lambda t, k, key: load(spark, d, t).select(F.col(k).cast("long").alias("seq"), F.col(k).cast("long").alias("arr_us"), F.col(key).alias("k"))
    return exact.brute_force(JoinSpec({"n": own("nation", "n_nationkey", "n_nationkey"), "s": own("supplier", "s_suppkey", "s_nationkey")}, (("n.k", "s.k"),))).select("n_seq", "s_seq")


# ---- measures ----
for _name, _plan, _total in (("flat", tree.flat("abc"), "na + nb + nc"), ("deep", tree.left_deep("abc"), "na + nb + nc + ab"), ("deep_ac", tree.left_deep("acb"), "na + nb + nc + ac")):
    _sql = f"WITH {INFLATE}, x AS (SELECT (SELECT count(*) FROM a) AS na, (SELECT count(*) FROM b) AS nb, (SELECT count(*) FROM c) AS nc, (SELECT count(*) FROM a JOIN b ON a.k = b.k) AS ab, (SELECT count(*) FROM a JOIN c ON a.k = c.k) AS ac) SELECT '{_plan}' AS plan, ({_total})::BIGINT AS hashes, ({_total})::BIGINT AS moves FROM x"

    @query(f"c01_ops_{_name}", _sql)
    def _(spark, d, plan=_plan):
        return tree.star_counts(w.inflating(spark, d), plan)


for _workload, _gaps in (("w02", (20000, 20000, 5000)), ("w02b", (30000, 20000, 30000))):
    _sum = lambda o: f"(SELECT sum(candidates) FROM ({_trace_sql(o)}))"
    _sql = f"WITH {inflated(_gaps)}, {_SEEN}, x AS (SELECT {_sum(_R)} AS r, {_sum(_W)} AS v) SELECT r::BIGINT AS via_second, v::BIGINT AS via_first, round((v - r) / r::DOUBLE, 6) AS overhead FROM x"

    @query(f"c03_overhead_{_workload}", _sql)
    def _(spark, d, gaps=_gaps):
        spec = w.inflating(spark, d, gaps)
        total = lambda o, n: probing.probe_trace(spec, o).agg(F.sum("candidates").alias(n))
        both = total(_R, "via_second").crossJoin(total(_W, "via_first"))
        return both.withColumn("overhead", F.round((F.col("via_first") - F.col("via_second")) / F.col("via_second"), 6))


@query("c04_temp", f"WITH {INFLATE}, {_SEEN} SELECT input, sum(temp)::BIGINT AS temp FROM ({_trace_sql(_R)}) GROUP BY input")
def _(spark, d):
    return probing.probe_trace(w.inflating(spark, d), _R).groupBy("input").agg(F.sum("temp").alias("temp"))


@query("c05_curve", f"WITH {FLUX}, {_STAR} {_CURVE}")
def _(spark, d):
    return measures.output_curve(exact.symmetric_join(w.fluctuating(spark, d)), SECOND)


@query("c05_rate", f"WITH {FLUX}, {_STAR}, q AS ({_CURVE}) SELECT *, emitted::DOUBLE AS per_second, emitted - coalesce(lag(emitted) OVER (ORDER BY bucket_us), 0) AS change FROM q")
def _(spark, d):
    return measures.output_rate(measures.output_curve(exact.symmetric_join(w.fluctuating(spark, d)), SECOND), SECOND)


@query("c05_time_to_k", f"WITH {FLUX}, {_STAR}, q AS ({_CURVE}) SELECT k::BIGINT AS k, (SELECT min(bucket_us) FROM q WHERE cumulative >= k) AS reached_us FROM (VALUES (1), (100), (5000)) t(k)")
def _(spark, d):
    return measures.time_to(measures.output_curve(exact.symmetric_join(w.fluctuating(spark, d)), SECOND), [1, 100, 5000])


@query("c05_dominance")
def _(spark, d):
    spec = w.fluctuating(spark, d)
    return measures.dominance(measures.output_curve(exact.symmetric_join(spec), SECOND), measures.output_curve(tree.blocking_tree(spec, ("c", "a", "b")), SECOND))


@query("c05_rank_by_phase")
def _(spark, d):
    spec = w.fluctuating(spark, d)
    plans = {"flat": exact.symmetric_join(spec), "blocking_high": tree.blocking_tree(spec, ("c", "a", "b")), "blocking_low": tree.blocking_tree(spec, ("a", "c", "b"))}
    curves = None
    for n, rows in plans.items():
        c = measures.output_curve(rows, SECOND).withColumn("plan", F.lit(n))
        curves = c if curves is None else curves.unionByName(c)
    return measures.rank_by_phase(curves, [5 * SECOND, 32 * SECOND])


@query("c13_memory", f"WITH {FLUX}, {_resident_sql('fifo')}, s AS (" + " UNION ALL ".join(f"SELECT arr AS t, 1 AS d FROM r{n} UNION ALL SELECT dep, -1 FROM r{n} WHERE dep < {_INF}" for n in "abc") + "), g AS (SELECT t // 1000000 AS bucket, sum(d) AS d FROM s GROUP BY 1), r AS (SELECT bucket, (sum(d) OVER (ORDER BY bucket))::BIGINT AS resident FROM g) SELECT *, max(resident) OVER (ORDER BY bucket) AS peak FROM r")
def _(spark, d):
    return residency.memory_curve(residency.residency(w.fluctuating(spark, d), "fifo", quota=2000), SECOND)


@query("c15_completeness", f"WITH {FLUX}, {_STAR}, {_resident_sql('fifo')}, {_MEMORY} SELECT (SELECT count(*) FROM m)::BIGINT AS n_found, (SELECT count(*) FROM j)::BIGINT AS n_exact, ((SELECT count(*) FROM j) - (SELECT count(*) FROM m))::BIGINT AS missing, 0::BIGINT AS surplus, round((SELECT count(*) FROM m)::DOUBLE / (SELECT count(*) FROM j), 6) AS completeness")
def _(spark, d):
    spec = residency.residency(w.fluctuating(spark, d), "fifo", quota=2000)
    rows = phases.three_phase(spec)
    keys = ["a_seq", "b_seq", "c_seq"]
    return measures.exactness(rows.filter("phase = 'M'").select(keys), exact.joined(w.fluctuating(spark, d)).select(keys), keys)


@query("c16_flush_gain", f"WITH {FLUX}, {_STAR}, {_resident_sql('blind')}, {_MEMORY}, {_schedule_sql(False, 12000)}, al AS (SELECT count(*) AS n FROM j LEFT JOIN s ON s.part = {_PART('j.k', 16)} WHERE flush_us IS NULL OR emit_us < flush_us) SELECT 'blind' AS policy, (SELECT count(*) FROM m)::BIGINT AS n, round((SELECT count(*) FROM m)::DOUBLE / (SELECT count(*) FROM j), 6) AS share UNION ALL SELECT 'aligned', n::BIGINT, round(n::DOUBLE / (SELECT count(*) FROM j), 6) FROM al")
def _(spark, d):
    out = None
    for policy, options in (("blind", {"resident_fraction": 0.5}), ("aligned", {"budget": 12000})):
        rows = measures.phase_shares(phases.three_phase(residency.residency(w.fluctuating(spark, d), policy, **options))).filter("phase = 'M'").select(F.lit(policy).alias("policy"), "n", "share")
        out = rows if out is None else out.unionByName(rows)
    return out


# ---- models ----
_C = costs.CostConstants.published()


_T = "(SELECT user_id, count(*) AS t FROM events GROUP BY user_id)"


def _per_user(spark, d) -> DataFrame:
    """(user_id, t): the events of every user, the size the models below are taken at."""
    return load(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("t"))


@query("c06_expected", f"WITH s AS (SELECT sum(t)::DOUBLE * (sum(t * t)::DOUBLE / (sum(t)::DOUBLE * sum(t)::DOUBLE)) AS m FROM {_T}) SELECT k::INT AS k, w10::INT AS w10, round(pow(m, k - 1), 3) AS whole, round(pow(m, k - 1) * pow(w10 / 10.0::DOUBLE, k - 1), 3) AS blind, round(pow(m, k - 1) * (w10 / 10.0::DOUBLE), 3) AS aligned FROM s, range(2, 7) a(k), range(1, 11) b(w10)")
def _(spark, d):
    """Streams as large as the events, with the selectivity of a join on the user."""
    s = _per_user(spark, d).agg(F.sum("t").cast("double").alias("n"), F.sum(F.col("t") * F.col("t")).cast("double").alias("pairs")).select("n", (F.col("pairs") / (F.col("n") * F.col("n"))).alias("sigma"))
    cell = lambda k, x: F.struct(F.lit(k).alias("k"), F.lit(x).alias("w10"), *[F.round(costs.expected_outputs(F.col("n"), F.col("sigma"), k, x / 10, p), 3).alias(v) for v, p in (("whole", "none"), ("blind", "blind"), ("aligned", "aligned"))])
    return s.select(F.explode(F.array(*[cell(k, x) for k in range(2, 7) for x in range(1, 11)])).alias("x")).select("x.*")


@query("c07_transmitted", f"SELECT user_id, n::INT AS n, t, (pow(t, n) - pow(t - 1, n))::BIGINT AS telescoped, (pow(t, n) - coalesce(list_sum(list_transform(range(1, t), lambda u: pow(u, n))), 0))::BIGINT AS as_printed FROM {_T}, (VALUES (2), (3), (6)) a(n)")
def _(spark, d):
    """As many seconds as a user has events."""
    grid = _per_user(spark, d).select("user_id", F.explode(F.array(F.lit(2), F.lit(3), F.lit(6))).alias("n"), "t")
    return grid.withColumns({v: costs.transmitted_column(F.col("t"), F.col("n"), v) for v in ("telescoped", "as_printed")})


@query("c08_cost", f"WITH s AS (SELECT count(*) FILTER (event_type = 'click') / count(*)::DOUBLE AS s FROM events) SELECT m::INT AS m, round(1e9::DOUBLE * ({_C.hash}::DOUBLE + {_C.move}::DOUBLE + {_C.comp}::DOUBLE * (1 + pow(s, m - 1))), 3) AS full_chain_ns, round(1e9::DOUBLE * ({_C.hash}::DOUBLE + {_C.move}::DOUBLE + {_C.comp}::DOUBLE * ((1 - pow(s, m)) / (1 - s))), 3) AS prefix_sum_ns FROM s, range(2, 9) t(m)")
def _(spark, d):
    """Every look-up succeeds as often as an event is a click."""
    s = load(spark, d, "events").agg((F.count_if(F.col("event_type") == "click") / F.count("*")).alias("s"))
    cell = lambda m: F.struct(F.lit(m).alias("m"), *[F.round(1e9 * costs.arrival_cost([F.col("s")] * m, _C, x), 3).alias(f"{x}_ns") for x in ("full_chain", "prefix_sum")])
    return s.select(F.explode(F.array(*[cell(m) for m in range(2, 9)])).alias("x")).select("x.*")


@query("c09_rate", f"SELECT user_id, t, round(1e-6::DOUBLE * 8e9::DOUBLE * (pow(t, 3) - pow(t - 1, 3)) / greatest(1.0, 6000 * ({_C.hash + _C.move}::DOUBLE + {_C.comp}::DOUBLE * (1 + 1e-6::DOUBLE))), 3) AS rate FROM {_T}")
def _(spark, d):
    """The rate of the second that a user's number of events names."""
    return _per_user(spark, d).select("user_id", "t", F.round(costs.output_rate(F.col("t"), [2000.0] * 3, [1e-3, 1e-3, 1.0], _C), 3).alias("rate"))


_U = f"6 * (4000 * t) * ({_C.hash}::DOUBLE + {_C.move}::DOUBLE + {_C.comp}::DOUBLE * (1 + pow(0.001::DOUBLE, 5)))"


@query("c10_saturation", f"SELECT user_id, 4000 * t AS rate, round({_U}, 9) AS utilisation, {_U} > 1 AS saturated FROM {_T}")
def _(spark, d):
    """Six inputs, each 4,000 times as fast as a user's events are many."""
    rate = 4000 * F.col("t")
    used = costs.utilisation([rate] * 6, [0.001] * 6, _C)
    return _per_user(spark, d).select("user_id", rate.alias("rate"), F.round(used, 9).alias("utilisation"), (used > 1).alias("saturated"))


@query("c12_store_discard", f"SELECT user_id, t AS n, round({_C.hash + _C.move}::DOUBLE * 2 * 0.01::DOUBLE * t * t * 1e6::DOUBLE, 6) AS store_us, round({_C.comp}::DOUBLE * 2 * 0.01::DOUBLE * t * t * 0.99::DOUBLE * 2 * 1e6::DOUBLE, 6) AS discard_us FROM {_T}")
def _(spark, d):
    """Inputs of as many tuples as a user has events."""
    n = F.col("t")
    args = ([n, n], [0.01], [n, n], [0.01], _C)
    return _per_user(spark, d).select("user_id", n.alias("n"), F.round(1e6 * costs.store_cost(*args), 6).alias("store_us"), F.round(1e6 * costs.discard_cost(*args), 6).alias("discard_us"))


@query("m14_split_grid")
def _(spark, d):
    return optimize.split_grid(spark, optimize.Statistics.of(w.six_way(spark, d)), _C)


@query("m14_best_plan")
def _(spark, d):
    stats = optimize.Statistics.of(w.six_way(spark, d))
    rows = [(target or 0, str(p), len(p.nodes()), cost) for target in (None, 100, 10000) for p, cost in [optimize.best_plan(stats, _C, target_outputs=target)]]
    return spark.createDataFrame(rows, "target_outputs long, plan string, operators int, seconds double")


_SERVED = f"WITH RECURSIVE {FLUX}, {_TAGGED}, o AS (SELECT row_number() OVER (ORDER BY arr, r, seq) AS i, *, 900 + 300 * r AS work FROM t), s AS (SELECT *, sum(work) OVER (ORDER BY i) AS sw FROM o)"


@query("m17_completion_shared", _SERVED + " SELECT input, seq, (sw + max(arr - sw + work) OVER (ORDER BY i))::BIGINT AS completion FROM s")
def _(spark, d):
    rows = probing.tagged(w.fluctuating(spark, d)).withColumn("work", (900 + 300 * F.col("rank")).cast("long"))
    return timing.completion_times(rows, ("arr_us", "rank", "seq")).select("input", "seq", "completion")


@query("c14_backlog", _SERVED + ", x AS (SELECT input, arr, (sw + max(arr - sw + work) OVER (ORDER BY i))::BIGINT AS completion FROM s) SELECT input, arr // 1000000 * 1000000 AS bucket_us, max(completion - arr)::BIGINT AS waiting FROM x GROUP BY 1, 2")
def _(spark, d):
    rows = probing.tagged(w.fluctuating(spark, d)).withColumn("work", (900 + 300 * F.col("rank")).cast("long"))
    return timing.backlog(timing.completion_times(rows, ("arr_us", "rank", "seq")), SECOND)


# ---- workloads ----


@query("w02_inflating_flat_curve", f"WITH {INFLATE}, {_STAR} {_CURVE}")
def _(spark, d):
    """From the counting form: no result row is built."""
    return measures.curve_of_effects(probing.arrival_effects(w.inflating(spark, d)), SECOND)


@query("w02_inflating_deep_curve", f"WITH {INFLATE}, {_STAR} {_CURVE}")
def _(spark, d):
    """Counted node by node: the tree's intermediate tuples go on as numbers."""
    return measures.curve_of_effects(tree.counted(w.inflating(spark, d), tree.left_deep("abc")).withColumnRenamed("n", "outputs"), SECOND)


@query("w03_windowed_curve", f"WITH {_ROWS} {_CURVE}")
def _(spark, d):
    return measures.output_curve(windows.window_join(w.windowed(spark, d)), SECOND)


for _name in ("high", "low"):

    @query(f"w03_windowed_{_name}", f"WITH {_ROWS} {_CURVE}")
    def _(spark, d, name=_name):
        order = ("a", "b", "c") if name == "high" else ("c", "b", "a")
        return measures.output_curve(tree.execute(w.windowed(spark, d), tree.left_deep(order)), SECOND)


@query("w03b_clicks_curve", f"WITH {_TIME} SELECT emit_us // 3600000000 * 3600000000 AS bucket_us, count(*) AS emitted, sum(count(*)) OVER (ORDER BY emit_us // 3600000000)::BIGINT AS cumulative FROM j GROUP BY emit_us // 3600000000")
def _(spark, d):
    return measures.output_curve(windows.window_join(w.clicks(spark, d)), 3_600_000_000)


for _name, _plan in (("flat", None), ("stars", tree.stars_then_bridge(("a", "b", "c"), ("d", "e", "f")))):

    @query(f"w04_bridged_{_name}", f"WITH {_BRIDGED} {_CURVE}")
    def _(spark, d, plan=_plan):
        spec = w.bridged_stars(spark, d)
        rows = exact.symmetric_join(spec, ("a", "b", "c", "e", "d", "f")) if plan is None else tree.execute(spec, plan)
        return measures.output_curve(rows, SECOND)


for _policy in ("blind", "aligned", "aligned_lazy"):

    @query(f"w04_star_{_policy}")
    def _(spark, d, policy=_policy):
        spec = w.bridged_stars(spark, d).part(("a", "b", "c"))
        held = residency.residency(spec, policy, budget=16000, resident_fraction=0.5)
        return measures.output_curve(phases.three_phase(held), SECOND, ("phase",))


for _name in ("left_deep", "bushy", "two_threes", "four_two_two", "flat"):

    @query(f"w05_six_way_{_name}", f"WITH {_SIX} {_CURVE}")
    def _(spark, d, name=_name):
        return measures.output_curve(tree.execute(w.six_way(spark, d), w.six_way_plans()[name]), SECOND)


@query("w08_flush_sweep")
def _(spark, d):
    out = None
    for k in (2, 3):
        spec = w.twins(spark, d, k)
        for share in (0.25, 0.5, 0.75, 1.0):
            rows = residency.residency(spec, "blind", resident_fraction=share)
            alive = JoinSpec({n: df.filter("dep_us is null") for n, df in rows.inputs.items()}, spec.equi)
            made = probing.arrival_effects(alive).agg(F.sum("outputs").alias("n")).select(F.lit(k).alias("k"), F.lit(share).alias("w"), F.col("n").cast("long").alias("n"))
            out = made if out is None else out.unionByName(made)
    return out


@query("w10_documents_labels", "SELECT d.doc_id AS d_seq, quality AS g_quality, greatest(1000 * (d.doc_id + 1), 700 * (d.doc_id + 1)) AS emit_us FROM documents d JOIN labels USING (doc_id)")
def _(spark, d):
    return exact.symmetric_join(w.documents_star(spark, d)).select("d_seq", "g_quality", "emit_us")


@query("w10_conversations", "SELECT u.conv_id * 1000 + u.turn AS u_seq, v.conv_id * 1000 + v.turn AS v_seq, z.conv_id * 1000 + z.turn AS w_seq FROM conversations u JOIN conversations v USING (conv_id) JOIN conversations z USING (conv_id) WHERE u.role = 'user' AND v.role = 'assistant' AND z.role = 'system'")
def _(spark, d):
    return _seqs(exact.joined(w.conversations_star(spark, d)), "uvw")


# ---- relational operators around the methods ----


@query("o_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("o_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("o_outer", "SELECT n_name, count(s_suppkey) AS n FROM nation FULL JOIN supplier ON n_nationkey = s_nationkey GROUP BY n_name")
def _(spark, d):
    return load(spark, d, "nation").join(load(spark, d, "supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "full").groupBy("n_name").agg(F.count("s_suppkey").alias("n"))


@query("o_asof", "SELECT p.event_id, arg_max(c.event_id, c.ts) AS as_of FROM events p LEFT JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND c.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def _(spark, d):
    e = load(spark, d, "events")
    left = e.filter("event_type = 'purchase'").select("user_id", "ts", "event_id")
    right = e.filter("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("click"))
    return windows.as_of(left, right, "user_id", "ts", "click").select("event_id", "as_of")


for _kind, _sql_kind in (("cube", "CUBE"), ("rollup", "ROLLUP")):

    @query(f"o_{_kind}", f"SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem GROUP BY {_sql_kind} (l_returnflag, l_linestatus)")
    def _(spark, d, kind=_kind):
        return getattr(load(spark, d, "lineitem"), kind)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("o_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY user_id")
def _(spark, d):
    return load(spark, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("o_windows", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_orderpriority ORDER BY o_orderdate) AS rk, lag(o_orderkey) OVER w AS before FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(spark, d):
    own = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.row_number().over(own).alias("rn"), F.rank().over(Window.partitionBy("o_orderpriority").orderBy("o_orderdate")).alias("rk"), F.lag("o_orderkey").over(own).alias("before"))


@query("o_topk", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def _(spark, d):
    best = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return load(spark, d, "orders").withColumn("r", F.row_number().over(best)).filter("r <= 2").select("o_custkey", "o_orderkey")


@query("o_setops", "(SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer) EXCEPT SELECT p_partkey FROM part WHERE p_partkey % 2 = 0")
def _(spark, d):
    o, c, p = load(spark, d, "orders").select(F.col("o_custkey").alias("k")), load(spark, d, "customer").select(F.col("c_custkey").alias("k")), load(spark, d, "part").filter("p_partkey % 2 = 0").select(F.col("p_partkey").alias("k"))
    return o.intersect(c).subtract(p)


@query("o_setops_whole", "(SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer) EXCEPT SELECT s_suppkey FROM supplier")
def _(spark, d):
    keys = lambda t, c: load(spark, d, t).select(F.col(c).alias("k"))
    return keys("orders", "o_custkey").intersect(keys("customer", "c_custkey")).subtract(keys("supplier", "s_suppkey"))


@query("o_strings", "SELECT p_partkey, upper(p_name) AS u, length(p_type) AS n, regexp_extract(p_brand, '[0-9]+') AS digits, replace(p_type, ' ', '_') AS t FROM part")
def _(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_type").cast("long").alias("n"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.replace("p_type", F.lit(" "), F.lit("_")).alias("t"))


@query("o_dates", "SELECT date_trunc('month', o_orderdate) AS m, count(*) AS n, max(datediff('day', TIMESTAMP '1990-01-01', o_orderdate)) AS days FROM orders GROUP BY 1")
def _(spark, d):
    return load(spark, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1990-01-01"))).cast("long").alias("days"))


@query("o_arrays", "SELECT o_custkey, len(list(o_orderkey)) AS n, list_sum(list_transform(list(o_orderkey), lambda x: x % 7))::BIGINT AS s FROM orders GROUP BY o_custkey")
def _(spark, d):
    rows = load(spark, d, "orders").groupBy("o_custkey").agg(F.collect_list("o_orderkey").alias("a"))
    return rows.select("o_custkey", F.size("a").cast("long").alias("n"), F.aggregate(F.transform("a", lambda x: x % 7), F.lit(0).cast("long"), lambda s, x: s + x).alias("s"))


@query("o_json", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k FROM events")
def _(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("o_udaf", "SELECT s_nationkey, round(exp(sum(ln(1 + s_suppkey % 3))), 6) AS p FROM supplier GROUP BY s_nationkey")
def _(spark, d):
    return load(spark, d, "supplier").groupBy("s_nationkey").agg(F.round(F.product((1 + F.col("s_suppkey") % 3).cast("double")), 6).alias("p"))


@query("o_null_safe", "WITH x AS (SELECT event_id, CASE WHEN event_id % 4 > 0 THEN event_id % 40 END AS k FROM events WHERE event_id < 300) SELECT count(*) AS n FROM x JOIN x y ON x.k IS NOT DISTINCT FROM y.k")
def _(spark, d):
    e = load(spark, d, "events").filter("event_id < 300").select(F.col("event_id").alias("seq"), F.col("event_id").alias("arr_us"), F.when(F.col("event_id") % 4 > 0, F.col("event_id") % 40).alias("k"))
    return exact.joined(JoinSpec({"x": e, "y": e}, (("x.k", "y.k"),), null_safe=True)).agg(F.count("*").alias("n"))


@query("o_null_safe_counts", "WITH x AS (SELECT event_id, CASE WHEN event_id % 4 > 0 THEN event_id % 40 END AS k FROM events), n AS (SELECT k, count(*) AS c FROM x GROUP BY k) SELECT sum(n.c * m.c)::BIGINT AS n FROM n JOIN n m ON n.k IS NOT DISTINCT FROM m.k")
def _(spark, d):
    e = load(spark, d, "events").groupBy(F.when(F.col("event_id") % 4 > 0, F.col("event_id") % 40).alias("k")).agg(F.count("*").alias("c"))
    e = e.select(F.lit(0).cast("long").alias("seq"), F.lit(0).cast("long").alias("arr_us"), "k", "c")
    return exact.joined(JoinSpec({"x": e, "y": e}, (("x.k", "y.k"),), null_safe=True)).agg(F.sum(F.col("x_c") * F.col("y_c")).cast("long").alias("n"))


@query("o_cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY 1) SELECT c_mktsegment, count(*) AS n FROM customer JOIN big ON c_custkey = o_custkey WHERE t > (SELECT avg(t) FROM big) GROUP BY 1")
def _(spark, d):
    load(spark, d, "orders").createOrReplaceTempView("v_orders")
    load(spark, d, "customer").createOrReplaceTempView("v_customer")
    return spark.sql("WITH big AS (SELECT o_custkey, sum(o_totalprice) AS t FROM v_orders GROUP BY 1) SELECT c_mktsegment, count(*) AS n FROM v_customer JOIN big ON c_custkey = o_custkey WHERE t > (SELECT avg(t) FROM big) GROUP BY 1")


__all__ = ["ORACLES", "QUERIES", "SparkSession", "WindowPred", "partial"]
