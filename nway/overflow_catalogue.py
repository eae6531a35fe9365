"""Queries of the overflow experiments: two bridged stars, the spilling tree, partial disk reads, flush sweeps; and exchange formats."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from nway import workloads as w
from nway.catalogue import _BRIDGED, _INF, _PART, _PHASES, _SEEN, _TAGGED, FLUX, INFLATE, SECOND, _resident_sql, _schedule_sql, query
from nway.functions import measures
from nway.live_catalogue import _folder
from nway.operators import phases, probing, residency
from nway.plans import tree
from nway.served_catalogue import ORACLES, QUERIES
from nway.sources.exchange import exchanged
from nway.sources.tables import load

STARS = (("a", "b", "c"), ("d", "e", "f"))
_BUDGET = 16000
_BY_PHASE = "SELECT phase, emit_us // 1000000 * 1000000 AS bucket_us, count(*) AS emitted, sum(count(*)) OVER (PARTITION BY phase ORDER BY emit_us // 1000000)::BIGINT AS cumulative FROM p GROUP BY phase, emit_us // 1000000"
_FIN = "(SELECT max(arr) FROM (" + " UNION ALL ".join(f"SELECT arr FROM {n}" for n in "abcdef") + "))"


def _held_sql(policy: str) -> str:
    """r<input>(..., dep) of the six inputs."""
    if policy == "blind":
        return ", ".join(f"r{n} AS (SELECT *, CASE WHEN (seq * 48271 + 11) % 1000 < 500 THEN {_INF} ELSE arr END AS dep FROM {n})" for n in "abcdef")
    lazy, parts = policy == "aligned_lazy", []
    for i, star in enumerate(STARS):
        union = " UNION ALL ".join(f"SELECT '{n}' AS input, seq, arr, k FROM {n}" for n in star)
        schedule = _schedule_sql(lazy, _BUDGET // 3 if lazy else _BUDGET).replace(_TAGGED, f"t AS ({union})")
        parts.append(f"sch{i} AS (WITH {schedule} SELECT * FROM s)")
        for n in star:
            own = f" AND s.input = '{n}'" if lazy else ""
            parts.append(f"r{n} AS (SELECT x.*, CASE WHEN s.flush_us IS NULL THEN {_INF} ELSE greatest(s.flush_us, x.arr) END AS dep FROM {n} x LEFT JOIN sch{i} s ON s.part = {_PART('x.k', 16)}{own})")
    return ", ".join(parts)


_TOP, _LOW = (f"{f}({', '.join(f'{n}.{c}' for n in 'abcdef')})" for f, c in (("greatest", "arr"), ("least", "dep")))
_P = f"""p AS (SELECT CASE WHEN {_TOP} < {_LOW} THEN 'M' ELSE 'C' END AS phase, CASE WHEN {_TOP} < {_LOW} THEN {_TOP} ELSE {_FIN} + 1 + {_PART('a.k', 16)} END AS emit_us
FROM ra a JOIN rb b ON a.k = b.k JOIN rc c ON b.k = c.k JOIN re e ON b.bridge = e.bridge JOIN rd d ON d.k = e.k JOIN rf f ON e.k = f.k)"""

for _policy in ("blind", "aligned", "aligned_lazy"):

    @query(f"w04_overflow_{_policy}", f"WITH {_BRIDGED}, {_held_sql(_policy)}, {_P} {_BY_PHASE}")
    def _(spark, d, policy=_policy):
        """Output of the six-way operator by phase, both stars in bounded memory."""
        held = residency.by_star(w.bridged_stars(spark, d), STARS, policy=policy, budget=_BUDGET, resident_fraction=0.5)
        return measures.output_curve(phases.three_phase(held), SECOND, ("phase",))


def _spill_sql(order: str, links: dict[str, tuple[str, str]], attributes: dict[str, tuple[str, ...]], quota: int) -> str:
    """z(members, phase, emit_us) of the spilling tree; links: input -> (carried attribute, own attribute)."""
    own = lambda n, x: [f"{x}.{a} AS {n}_{a}" for a in attributes[n]]
    have = [f"{order[0]}_{a}" for a in attributes[order[0]]]
    parts = [f"l0 AS (SELECT seq, arr, [seq] AS members, {', '.join(own(order[0], 'x'))} FROM {order[0]} x)"]
    stay = lambda t: f"(SELECT x.*, coalesce(y.arr, {_INF}) AS dep FROM {t} x LEFT JOIN {t} y ON y.seq = x.seq + {quota})"
    for i, n in enumerate(order[1:]):
        left, right = links[n]
        parts += [f"u{i} AS {stay(f'l{i}')}", f"v{i} AS {stay(n)}", f"fin{i} AS (SELECT greatest((SELECT max(arr) FROM l{i}), (SELECT max(arr) FROM {n})) AS fin)"]
        both = "greatest(x.arr, y.arr) < least(x.dep, y.dep)"
        carried = ", ".join([*(f"x.{c}" for c in have), *own(n, "y")])
        parts.append(f"j{i} AS (SELECT list_concat(x.members, [y.seq]) AS members, CASE WHEN {both} THEN 'M' ELSE 'C' END AS phase, CASE WHEN {both} THEN greatest(x.arr, y.arr) ELSE fin + 1 + {_PART('x.' + left, 16)} END AS emit_us, {carried} FROM u{i} x JOIN v{i} y ON x.{left} = y.{right}, fin{i})")
        have += [f"{n}_{a}" for a in attributes[n]]
        parts.append(f"l{i + 1} AS (SELECT row_number() OVER (ORDER BY emit_us, members) - 1 AS seq, emit_us AS arr, members, {', '.join(have)} FROM j{i})")
    return ", ".join(parts[:-1]) + f", p AS (SELECT members, phase, emit_us FROM j{len(order) - 2})"


_ONE = {n: ("k",) for n in "abcdf"}


@query("b03_spill_phases", f"WITH {FLUX}, {_spill_sql('abc', {'b': ('a_k', 'k'), 'c': ('a_k', 'k')}, _ONE, 2000)} SELECT members[1] AS a_seq, members[2] AS b_seq, members[3] AS c_seq, phase, emit_us::BIGINT AS emit_us FROM p")
def _(spark, d):
    """The spilling tree's results with the phase and time of their emission by the top node."""
    m = F.col("members")
    return tree.spill_tree(w.fluctuating(spark, d), ("a", "b", "c"), 2000).select(*[m[i].alias(f"{n}_seq") for i, n in enumerate("abc")], "phase", "emit_us")


_LINKS = {"b": ("a_k", "k"), "c": ("a_k", "k"), "e": ("b_bridge", "bridge"), "d": ("e_k", "k"), "f": ("e_k", "k")}
_TWO = _ONE | {"b": ("k", "bridge"), "e": ("k", "bridge")}


@query("w04_overflow_spill_tree", f"WITH {_BRIDGED.partition(', j AS')[0]}, {_spill_sql('abcedf', _LINKS, _TWO, 3000)} {_BY_PHASE}")
def _(spark, d):
    """The baseline on both stars: five spilling binary operators, intermediates in memory too."""
    return measures.output_curve(tree.spill_tree(w.bridged_stars(spark, d), tuple("abcedf"), 3000), SECOND, ("phase",))


# ---- phase D: logs of round-robin probes, whole parts and slices ----
_WAIT, _SLICE = 2000, 40
_GONE = " UNION ALL ".join(f"SELECT '{n}' AS input, {_PART('k', 16)} AS part, dep, count(*) AS n FROM r{n} WHERE dep < {_INF} GROUP BY ALL" for n in "abc")
_TURNS = f"""i0 AS (SELECT arr AS begin_us, lead(arr) OVER (ORDER BY arr) AS end_us FROM (SELECT arr FROM a UNION ALL SELECT arr FROM b UNION ALL SELECT arr FROM c)),
i1 AS (SELECT begin_us + {_WAIT} AS probe_us, row_number() OVER (ORDER BY begin_us) - 1 AS k FROM i0 WHERE end_us - begin_us > {_WAIT}),
turn AS (SELECT probe_us, ['a', 'b', 'c'][1 + k % 3] AS input, k // 3 % 16 AS part, k // 48 AS visit FROM i1),
gone AS ({_GONE}), slices AS (SELECT *, (sum(n) OVER (PARTITION BY input, part ORDER BY dep) - 1) // {_SLICE} AS visit FROM gone)"""
_WHOLE_LOG = "SELECT input, part::INT AS part, probe_us::BIGINT AS probe_us, max(dep)::BIGINT AS last_dep_us FROM turn JOIN gone USING (input, part) WHERE dep <= probe_us GROUP BY ALL"
_SLICE_LOG = "SELECT input, part::INT AS part, probe_us::BIGINT AS probe_us, max(dep)::BIGINT AS last_dep_us, (min(dep) - 1)::BIGINT AS first_dep_us FROM turn JOIN slices USING (input, part, visit) WHERE dep <= probe_us GROUP BY ALL"


def _probed(spark, d, most: int | None):
    spec = residency.residency(w.fluctuating(spark, d), "fifo", quota=2000, parts=16)
    return spec, phases.disk_probes(spec, phases.idle_periods(spec, _WAIT), _WAIT, 16, max_rows_per_idle=most)


for _name, _most, _log in (("m10_round_robin", None, _WHOLE_LOG), ("m10a_partial_read", _SLICE, _SLICE_LOG)):

    @query(f"{_name}_log", f"WITH {FLUX}, {_resident_sql('fifo')}, {_TURNS} {_log}")
    def _(spark, d, most=_most):
        return _probed(spark, d, most)[1]

    _first = "first_dep_us" if _most else "-1"
    _sql = _PHASES.replace(".dep <= lg.last", ".dep <= lg.last AND lg.first < ANY_DEP")
    for _n in "abc":
        _sql = _sql.replace(f"{_n}.dep <= lg.last AND lg.first < ANY_DEP", f"{_n}.dep <= lg.last AND lg.first < {_n}.dep")

    @query(f"{_name}_phases", f"WITH {FLUX}, {_resident_sql('fifo')}, {_TURNS}, lg AS (SELECT input, part, probe_us AS probed, last_dep_us AS last, {_first} AS first FROM ({_log})), {_sql} SELECT phase, count(*) AS n, sum(CASE phase WHEN 'M' THEN top WHEN 'D' THEN probe ELSE fin + 1 + part END)::BIGINT AS emitted_us FROM pf GROUP BY phase")
    def _(spark, d, most=_most):
        """Results by phase, and the sum of their times."""
        return phases.three_phase(*_probed(spark, d, most)).groupBy("phase").agg(F.count("*").alias("n"), F.sum("emit_us").cast("long").alias("emitted_us"))


# ---- flush policies: results among resident tuples ----
_STAYS = {"blind": "((event_id * CASE i WHEN 0 THEN 1 ELSE 7919 END + 13 * i) % (SELECT count(*) FROM events) * 48271 + 11) % 1000 < 100 * s", "aligned": f"{_PART('event_id % 1000', 10)} < s"}
_SHARES = tuple(x / 10 for x in range(1, 11))


@query("w08_flush_policies", "WITH x AS (" + " UNION ALL ".join(f"SELECT '{p}' AS policy, i, s, event_id % 1000 AS key, count(*) FILTER ({c}) AS c FROM events, range(6) t(i), range(1, 11) u(s) GROUP BY ALL" for p, c in _STAYS.items()) + """),
y AS (SELECT policy, k, s, key, product(c) AS n FROM x JOIN (SELECT range AS k FROM range(2, 7)) ON i < k GROUP BY ALL), z AS (SELECT policy, k, s, sum(n) AS n FROM y GROUP BY ALL)
SELECT policy, k::INT AS k, s / 10.0::DOUBLE AS w, n::DOUBLE AS n, round(n / max(n) OVER (PARTITION BY policy, k), 6) AS share, round(pow(s / 10.0::DOUBLE, CASE policy WHEN 'blind' THEN k ELSE 1 END), 6) AS model FROM z""")
def _(spark, d):
    """Blind flushing keeps about w^k of the results, aligned flushing w of them."""
    from pyspark.sql import Window

    spec = w.twins(spark, d, 6, 1000)
    rows = reduce(lambda a, b: a.unionByName(b), [residency.resident_results(spec, (2, 3, 4, 5, 6), _SHARES, p).withColumn("policy", F.lit(p)) for p in _STAYS])
    power = F.when(F.col("policy") == "blind", F.col("k")).otherwise(1).cast("double")
    most = F.max("n").over(Window.partitionBy("policy", "k"))
    return rows.select("policy", "k", "w", "n", F.round(F.col("n") / most, 6).alias("share"), F.round(F.pow("w", power), 6).alias("model"))


@query("m07_auto_phases", f"WITH {FLUX}, {_schedule_sql(False, 12000)}, j AS (SELECT a.k, greatest(a.arr, b.arr, c.arr) AS emit_us FROM a JOIN b ON a.k = b.k JOIN c ON b.k = c.k) SELECT CASE WHEN flush_us IS NULL OR emit_us < flush_us THEN 'M' ELSE 'C' END AS phase, count(*) AS n FROM j LEFT JOIN s ON s.part = {_PART('j.k', 16)} GROUP BY 1")
def _(spark, d):
    """The automatic choice: aligned for a star."""
    return phases.three_phase(residency.residency(w.fluctuating(spark, d), "auto", budget=12000)).groupBy("phase").agg(F.count("*").alias("n"))


# ---- C3: comparisons if a look-up scans its hash bucket ----
_ORDERS = {"a": ("b", "c"), "b": ("a", "c"), "c": ("a", "b")}
_COARSE = _SEEN.replace("t AS (", "t2 AS (").replace(" FROM t)", " FROM t2)").replace("e AS (", "e2 AS (").replace("f AS (", "f2 AS (").replace("FROM e)", "FROM e2)").replace("PARTITION BY k", "PARTITION BY k % 64")
_MET = {n: f"g.s_{x} + f.s_{x} * g.s_{y}" for n, (x, y) in _ORDERS.items()}


@query("c03_bucket_comparisons", f"WITH {INFLATE}, {_SEEN}, {_COARSE} SELECT f.input, sum(CASE f.input WHEN 'a' THEN {_MET['a']} WHEN 'b' THEN {_MET['b']} ELSE {_MET['c']} END)::BIGINT AS comparisons, sum(f.outputs)::BIGINT AS matches FROM f JOIN f2 g USING (input, seq) GROUP BY f.input")
def _(spark, d):
    return probing.bucket_comparisons(w.inflating(spark, d), _ORDERS, 64)


for _kind in ("csv", "json", "orc"):

    @query(f"s_exchange_{_kind}", "SELECT * FROM part")
    def _(spark, d, kind=_kind):
        """A table through an exchange format and back, types and all."""
        return exchanged(load(spark, d, "part"), _folder(spark, f"exchange_{kind}"), kind)


__all__ = ["ORACLES", "QUERIES"]
