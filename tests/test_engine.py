"""The engine against an independent tuple-at-a-time replay, hand values and its own invariants."""

import random
from itertools import product

import pytest
from pyspark.sql import functions as F

from nway import overflow_catalogue as live_catalogue
from nway import workloads as w
from nway.functions import costs, sqlsurface
from nway.operators import exact, phases, probing, residency
from nway.plans import optimize, service, tree
from nway.plans.spec import JoinSpec
from nway.sources.tables import arrivals, numbered, running_sum

D = "/root/testdata/sf0.001"
INF = 2**62


def random_spec(spark, seed, m=3, n=12, keys=3):
    r = random.Random(seed)
    times = r.sample(range(1, 500), m * n)
    plain = {}
    for i in range(m):
        mine = sorted(times[i * n : (i + 1) * n])
        plain[f"s{i}"] = [(q, t, r.randrange(keys)) for q, t in enumerate(mine)]
    frames = {k: spark.createDataFrame(v, "seq long, arr_us long, k long") for k, v in plain.items()}
    return plain, JoinSpec(frames, tuple((f"s{i}.k", f"s{i + 1}.k") for i in range(m - 1)))


def replay(plain, deps, log):
    """Tuple at a time: memory matches on arrival, probes as single events, the rest at the end."""
    names, done, out = list(plain), set(), []
    combos = [c for c in product(*plain.values()) if len({x[2] for x in c}) == 1]
    events = sorted([(t, 0, n, q) for n, rows in plain.items() for q, t, _ in rows] + [(at, 1, n, last) for n, _, at, last in log])
    for t, kind, n, x in events:
        for c in combos:
            ident = tuple(v[0] for v in c)
            i = names.index(n)
            if ident in done:
                continue
            dep = [deps[m][v[0]] for m, v in zip(names, c, strict=True)]
            if kind == 0:
                ok = c[i][0] == x and all(v[1] <= t < d for v, d in zip(c, dep, strict=True))
            else:
                ok = dep[i] <= x and all(v[1] < t < d for j, (v, d) in enumerate(zip(c, dep, strict=True)) if j != i)
            if ok:
                done.add(ident)
                out.append((ident, "MD"[kind], t))
    return sorted(out + [(tuple(v[0] for v in c), "C", None) for c in combos if tuple(v[0] for v in c) not in done], key=str)


@pytest.mark.parametrize("seed", range(4))
def test_three_phases_equal_replay(spark, seed):
    plain, spec = random_spec(spark, seed)
    held = residency.residency(spec, "fifo", quota=4, parts=1)
    deps = {n: {r["seq"]: r["dep_us"] or INF for r in df.collect()} for n, df in held.inputs.items()}
    r = random.Random(seed + 99)
    log = [(f"s{r.randrange(3)}", 0, at, at - 1) for at in sorted(r.sample(range(100, 500), 4)) if all(at != t for rows in plain.values() for _, t, _ in rows)]
    rows = phases.three_phase(held, spark.createDataFrame(log, phases.LOG) if log else None).collect()
    got = sorted([((x["s0_seq"], x["s1_seq"], x["s2_seq"]), x["phase"], None if x["phase"] == "C" else x["emit_us"]) for x in rows], key=str)
    assert got == replay(plain, deps, log)
    again = phases.reemitted(held, spark.createDataFrame(log, phases.LOG)).groupBy("phase").count().collect()
    assert {(x[0], x[1]) for x in again} == {(p, sum(g[1] == p for g in got)) for p in {g[1] for g in got}}


@pytest.mark.parametrize("m", [2, 3, 4])
def test_every_plan_gives_the_exact_result(spark, m):
    plain, spec = random_spec(spark, 7 * m, m)
    keys = [f"{n}_seq" for n in spec.names]
    whole = sorted(tuple(r) for r in exact.brute_force(spec).select(*keys, "emit_us").collect())
    for plan in (tree.flat(spec.names), tree.left_deep(spec.names), tree.right_deep(spec.names)):
        assert sorted(tuple(r) for r in tree.execute(spec, plan).select(*keys, "emit_us").collect()) == whole
    assert sorted(tuple(r) for r in exact.hypercube_join(spec, {0: 3}).select(*keys, "emit_us").collect()) == whole
    assert probing.arrival_effects(spec).agg(F.sum("outputs")).first()[0] == len(whole)
    blocked = tree.blocking_tree(spec, spec.names).agg(F.sum("emit_us")).first()[0]
    assert blocked >= sum(r[-1] for r in whole)


def test_budget_extremes(spark):
    _, spec = random_spec(spark, 3)
    assert {r["phase"] for r in phases.three_phase(residency.residency(spec, "none", parts=1)).select("phase").collect()} == {"M"}
    assert {r["phase"] for r in phases.three_phase(residency.residency(spec, "blind", resident_fraction=0.0)).select("phase").collect()} == {"C"}


def test_aligned_leaves_disk_probes_nothing(spark):
    spec = residency.residency(w.fluctuating(spark, D), "aligned", budget=1200, bucket_us=100_000)
    log = phases.disk_probes(spec, phases.idle_periods(spec, 4000), 4000)
    assert phases.three_phase(spec, log).filter("phase = 'D'").count() == 0


def test_last_stamp_only_repeats_results(spark):
    row = lambda arr, dep: spark.createDataFrame([(0, arr, 1, 0, dep)], "seq long, arr_us long, k long, part int, dep_us long")
    spec = JoinSpec({"a": row(1, 4), "b": row(5, 8)}, (("a.k", "b.k"),))
    log = spark.createDataFrame([("a", 0, 6, 4), ("a", 0, 9, 4)], phases.LOG)
    assert phases.reemitted(spec, log).count() == 1
    assert phases.reemitted(spec, log, "last").count() == 2


def test_worked_example(spark):
    spec = w.example(spark)
    trace = {(r["input"], r["seq"]): r["temp"] for r in probing.probe_trace(spec, {"s1": ("s2", "s3"), "s2": ("s1", "s3"), "s3": ("s1", "s2")}).collect()}
    other = {(r["input"], r["seq"]): r["temp"] for r in probing.probe_trace(spec, {"s1": ("s3", "s2"), "s2": ("s3", "s1"), "s3": ("s2", "s1")}).collect()}
    assert trace["s3", 1] == 0 and other["s3", 1] == 1


def test_formulas():
    assert [costs.transmitted(t, 3) for t in range(1, 9)] == [1, 7, 19, 37, 61, 91, 127, 169]
    assert [costs.transmitted(t, 3, "as_printed") for t in range(1, 9)] == [1, 7, 18, 28, 25, -9, -98, -272]
    c = costs.CostConstants.published()
    assert abs(costs.arrival_cost([0.0] * 3, c) - 650.659e-9) < 1e-12
    for share in (0.1, 0.5, 1.0):
        assert costs.expected_outputs(50, 0.02, 2, share, "blind") == costs.expected_outputs(50, 0.02, 2, share, "aligned")


def test_operation_counts(spark):
    spec = w.inflating(spark, "/root/testdata/sf0.01")
    total = lambda plan: tree.star_counts(spec, plan).first()["hashes"]
    assert (total(tree.flat("abc")), total(tree.left_deep("abc")), total(tree.left_deep("acb"))) == (35_000, 185_000, 135_000)


def test_cross_products_are_refused(spark):
    one = spark.createDataFrame([(0, 0, 1)], "seq long, arr_us long, k long")
    with pytest.raises(ValueError):
        JoinSpec({"a": one, "b": one, "c": one}, (("a.k", "b.k"),))
    with pytest.raises(ValueError):
        JoinSpec({"a": one}, ())


def test_empty_input_and_poisson_gaps(spark):
    one = spark.createDataFrame([(0, 0, 1)], "seq long, arr_us long, k long")
    assert exact.symmetric_join(JoinSpec({"a": one, "b": one.filter("k > 1")}, (("a.k", "b.k"),))).count() == 0
    stream = arrivals(spark.range(20000).withColumnRenamed("id", "seq"), 1000, "exponential")
    assert abs(stream.agg(F.max("arr_us")).first()[0] / 20000 - 1000) < 30


def test_star_needs_one_exchange_an_input(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = exact.symmetric_join(w.inflating(spark, D))._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange hashpartitioning") == 3
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_search_prefers_decomposition_for_full_runs(spark):
    stats = optimize.Statistics.of(w.six_way(spark, D))
    plan, cost = optimize.best_plan(stats, costs.CostConstants.published())
    assert set(plan.leaves()) == set(stats.sizes) and cost <= optimize.plan_cost(stats, tree.flat(tuple(stats.sizes)), costs.CostConstants.published())


def test_live_star_equals_batch(spark, tmp_path):
    from nway.streaming.live import drained, live_star_join

    spec = w.conversations_star(spark, D)
    streams = []
    for n in spec.names:
        path = str(tmp_path / n)
        spec.inputs[n].withColumnRenamed("k", "key").write.parquet(path)
        streams.append(spark.readStream.schema("seq long, arr_us long, key long").parquet(path))
    got = drained(live_star_join(streams), "live_star", str(tmp_path / "ck"))
    expect = exact.symmetric_join(spec).select("u_seq", "v_seq", "w_seq", "emit_us")
    assert sorted(map(tuple, got.drop("key").collect())) == sorted(map(tuple, expect.collect()))


def test_table_function_and_sql_join(spark):
    sqlsurface.register(spark)
    rows = spark.sql("SELECT * FROM arrival_process(50, 10, 3)").orderBy("seq").collect()
    gaps = [b - a for a, b in zip([0, *[r.arr_us for r in rows]], [r.arr_us for r in rows], strict=False)]
    assert gaps == [1 + (i * 48271 + 3) % 19 for i in range(50)]
    spec = '{"inputs": {"a": "SELECT id AS seq, id AS arr_us, id % 3 AS k FROM range(9)", "b": "SELECT id AS seq, id AS arr_us, id AS k FROM range(5)"}, "equi": [["a.k", "b.k"]]}'
    assert sqlsurface.sql_join(spark, spec).count() == 9


def test_late_rows_are_dropped_and_sessions_close(spark):
    late = {r.start: r.n for r in live_catalogue.QUERIES["s_late"](spark, "/root/testdata/sf0.001").collect()}
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    assert sum(late.values()) == events.filter("event_id >= 500").count()


@pytest.mark.parametrize("name", ["m01_null_key_counts", "m01_composite_key_counts", "o_null_safe_counts", "o_setops_whole"])
def test_whole_tables_against_oracle(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con, d = duckdb.connect(), "/root/testdata/sf0.01"
    for table in ("events", "orders", "customer", "supplier"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{d}/{table}.parquet'")
    got = [tuple(r) for r in live_catalogue.QUERIES[name](spark, d).collect()]
    assert got and sorted(got) == sorted(con.execute(live_catalogue.ORACLES[name]).fetchall())


def test_numbers_of_many_rows_are_distinct(spark):
    """Sizes and rows of the ranges come from one exchange, also with columns that only the rows need."""
    n = 2_000_000
    rows = spark.range(n, numPartitions=16).select(F.pmod(F.col("id") * 7919, F.lit(n)).alias("k"), F.sha2(F.col("id").cast("string"), 256).alias("payload"))
    got = numbered(rows, "k")
    assert got.agg(F.count_distinct("seq"), F.min("seq"), F.max("seq"), F.sum((F.col("seq") == F.col("k")).cast("int"))).first()[0:] == (n, 0, n - 1, n)
    assert got.select("payload", "seq").agg(F.count_distinct("seq")).first()[0] == n


def test_prefix_sums_meet_in_one_task_for_a_row_a_million_only(spark):
    rows = spark.range(30_000).select(F.col("id").alias("seq"), (F.col("id") % 7).alias("v"))
    got = running_sum(rows, "v", block=16, levels=3)
    total, want = 0, {}
    for i in range(30_000):
        want[i] = total = total + i % 7
    assert dict(got.select("seq", "total").collect()) == want


@pytest.mark.parametrize("plan", [tree.flat(("s0", "s1", "s2")), tree.flat(("s2", "s1", "s0")), tree.left_deep(("s0", "s1", "s2")), tree.left_deep(("s2", "s0", "s1"))])
def test_work_of_plans_against_a_replay(spark, plan):
    """Tuples stored at every operator's children, one arrival after another, on one server."""
    plain, spec = random_spec(spark, 21, n=15)
    stored = {}  # (operator, child) -> keys of what it holds
    hash_, move, comp = 3, 5, 2
    clock, want = 0, {}
    for arr, name, seq, key in sorted((arr, name, seq, key) for name, rows in plain.items() for seq, arr, key in rows):
        path, at, work, tuples = [], plan, 0, 1
        while not at.name:
            path.append(at)
            at = next(c for c in at.children if name in c.leaves())
        for node in reversed(path):
            own = next(c for c in node.children if name in c.leaves())
            stored.setdefault((str(node), str(own)), []).extend([key] * tuples)
            work += tuples * (hash_ + move)
            for other in node.children:
                if other is not own:
                    tuples *= stored.get((str(node), str(other)), []).count(key)
                    work += comp * tuples
        clock = max(clock, 1000 * arr) + work
        want[name, seq] = (work, tuples, clock)
    for chunk_us in (7, 100, 10**9):  # however the time line is cut
        got = service.served(spec, plan, (hash_, move, comp), chunk_us=chunk_us)
        assert {(r["input"], r["seq"]): (r["work"], r["results"], r["completion"]) for r in got.collect()} == want


def test_exchange_formats_keep_values(spark, tmp_path):
    from nway.sources.exchange import exchanged

    rows = [(1, "a,b", 1.5), (2, None, None), (3, 'say "x"\nthen', -0.25), (4, "", 0.1)]
    df = spark.createDataFrame(rows, "k long, s string, x double")
    for kind in ("csv", "json", "orc", "parquet"):
        back = exchanged(df, str(tmp_path / kind), kind)
        assert back.schema == df.schema
        assert sorted(map(tuple, back.collect())) == sorted(rows), kind


def test_partial_reads_take_each_slice_once(spark):
    from nway.operators.phases import disk_probes

    df = lambda gone: spark.createDataFrame([(i, 10 * i, 1, 0, t) for i, t in enumerate(gone)], "seq long, arr_us long, k long, part int, dep_us long")
    spec = JoinSpec({"a": df([5, 6, 7, 7, 9, None]), "b": df([None])}, (("a.k", "b.k"),))
    idle = spark.createDataFrame([(100 * i, 100 * i + 50) for i in range(1, 9)], "begin_us long, end_us long")
    log = disk_probes(spec, idle, 10, parts=1, max_rows_per_idle=2)
    assert sorted((r["probe_us"], r["first_dep_us"], r["last_dep_us"]) for r in log.collect()) == [(110, 4, 6), (310, 6, 7), (510, 8, 9)]


def test_flush_policies_follow_the_model(spark):
    rows = live_catalogue.QUERIES["w08_flush_policies"](spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 100
    for r in rows:
        if r["policy"] == "aligned":
            assert abs(r["share"] - r["model"]) < 1e-6
    blind = {(r["k"], r["w"]): r["share"] for r in rows if r["policy"] == "blind"}
    assert all(blind[6, x] <= blind[2, x] for x in (0.2, 0.5, 0.8))


def _on_disk(spark, seed, n=60):
    r = random.Random(seed)
    df = lambda: spark.createDataFrame([(i, 10 * i, 1, r.randrange(3), r.choice([None, 50 * r.randrange(40)])) for i in range(n)], "seq long, arr_us long, k long, part int, dep_us long")
    spec = JoinSpec({"b": df(), "a": df()}, (("a.k", "b.k"),))
    idle = spark.createDataFrame([(25 * i, 25 * i + 25) for i in range(90)], "begin_us long, end_us long")
    gone = [(n, x["part"], x["dep_us"]) for n, rows in spec.inputs.items() for x in rows.filter("dep_us is not null").collect()]
    return spec, idle, gone


def test_probes_meet_departures_in_order_of_time(spark):
    """The log of whole parts equals the definition, and no period meets all departures before it."""
    spec, idle, gone = _on_disk(spark, 1)
    log = phases.disk_probes(spec, idle, 25, parts=3)
    want = set()
    for k in range(90):
        at, i, p = 25 * k + 25, ("b", "a")[k % 2], k // 2 % 3
        read = [t for x, q, t in gone if (x, q) == (i, p) and t <= at]
        want |= {(i, p, at, max(read))} if read else set()
    assert {tuple(r) for r in log.collect()} == want and log.count() == len(want)
    assert "<= probe_us" not in log._jdf.queryExecution().optimizedPlan().toString().replace("#", " ")


def test_largest_part_by_time_without_pairs(spark):
    """The largest part at each period, ties by input and part, without a join of periods and departures."""
    spec, idle, gone = _on_disk(spark, 2)
    log = phases.disk_probes(spec, idle, 25, choice="largest")
    want = set()
    for at in range(25, 25 * 91, 25):
        held = {}
        for i, p, t in gone:
            if t <= at:
                held.setdefault((i, p), []).append(t)
        if held:
            i, p = min(held, key=lambda x: (-len(held[x]), x))
            want.add((i, p, at, max(held[i, p])))
    assert {tuple(r) for r in log.collect()} == want
    assert "NestedLoop" not in log._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("first", [False, True])
def test_first_probe_equals_the_filtered_log(spark, first):
    """Any log, its stamps in no order: the search finds what a scan of the log finds, and rows carry no log."""
    r = random.Random(5)
    _, plain = random_spec(spark, 11, n=20)
    spec = residency.residency(plain, "fifo", quota=4, parts=2)
    rows = [(f"s{r.randrange(3)}", r.randrange(2), at, at - r.randrange(200), at - 200 - r.randrange(300)) for at in r.sample(range(50, 600), 120)]
    log = spark.createDataFrame(rows, phases.LOG + ", first_dep_us long")
    log = log if first else log.drop("first_dep_us")
    got = phases.three_phase(spec, log)
    scan = phases.with_logs(exact.joined(spec), spec.names, log)
    scan = scan.withColumn("d", F.array_min(F.concat(*[phases.probe_times(spec.names, n) for n in spec.names]))).filter(~phases.in_memory(spec.names))
    keys = [f"{n}_seq" for n in spec.names]
    want = {tuple(x) for x in scan.filter("d is not null").select(*keys, "d").collect()}
    assert want and {tuple(x) for x in got.filter("phase = 'D'").select(*keys, "emit_us").collect()} == want
    assert "collect_list" not in got._jdf.queryExecution().optimizedPlan().toString()


def test_overloaded_processor_counts_beyond_a_long(spark):
    """Work of 36 arrivals at 10**18 ns: the sums pass 2**63, the curve's buckets do not."""
    plain, spec = random_spec(spark, 21)
    done = service.served(spec, tree.flat(spec.names), (10**18, 0, 0))
    arrivals_ = sorted((arr, name, seq) for name, rows in plain.items() for seq, arr, _ in rows)
    want = {(name, seq): 1000 * arrivals_[0][0] + (i + 1) * 10**18 for i, (_, name, seq) in enumerate(arrivals_)}
    assert {(r["input"], r["seq"]): int(r["completion"]) for r in done.collect()} == want
    made = {(r["input"], r["seq"]): r["results"] for r in done.collect()}
    per = sorted((want[x] // 10**9 * 10**6, n) for x, n in made.items() if n)
    got = [tuple(r) for r in service.served_curve(done).orderBy("bucket_us").collect()]
    assert got == [(b, n, sum(y for _, y in per[: i + 1])) for i, (b, n) in enumerate(per)]


@pytest.mark.parametrize("plan", [tree.flat(("s0", "s1", "s2")), tree.left_deep(("s0", "s1", "s2")), tree.right_deep(("s0", "s1", "s2"))])
def test_counted_plans_put_out_what_they_build(spark, plan):
    _, spec = random_spec(spark, 33, n=15)
    want = sorted((r[0], r[1], r[2]) for r in tree.execute(spec, plan).groupBy("s0_k", "emit_us").count().collect())
    for chunk_us in (7, 10**9):
        assert sorted(tuple(r) for r in tree.counted(spec, plan, chunk_us).collect()) == want


def test_live_results_leave_a_key_in_pieces():
    """216,000 results of one key: all of them, several frames, state kept for the next batch."""
    import pandas as pd

    from nway.streaming.live import StarProcessor

    class State(list):
        def exists(self):
            return len(self) > 0

        def get(self):
            return iter(self)

        def put(self, rows):
            self[:] = rows

    star, n = StarProcessor(3), 60
    star.sides = [State() for _ in range(3)]
    rows = pd.DataFrame([(i, q, 3 * q + i) for i in range(3) for q in range(n)], columns=["input", "seq", "arr_us"])
    pieces = [*star.handleInputRows((7,), iter([rows[rows.seq < 20]]), None), *star.handleInputRows((7,), iter([rows[rows.seq >= 20]]), None)]
    got = pd.concat(pieces)
    assert len(pieces) > 2 and len(got) == n**3 == len(got.drop_duplicates())
    assert (got["emit_us"] == got.apply(lambda r: max(3 * r[f"seq{i}"] + i for i in range(3)), axis=1)).all() and set(got["key"]) == {7}
    assert [len(s) for s in star.sides] == [n] * 3


@pytest.mark.parametrize("name", ["c06_expected", "c07_transmitted", "c08_cost", "c09_rate", "c10_saturation", "c12_store_discard", "m12_pairwise_loss", "m12_redundancy_checks", "m19_example", "w06_rebuild_case"])
def test_models_and_cases_read_given_tables(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con, d = duckdb.connect(), "/root/testdata/sf0.001"
    for table in ("events", "orders", "customer", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{d}/{table}.parquet'")
    got = live_catalogue.QUERIES[name](spark, d)
    assert got.inputFiles()
    assert sorted(tuple(r) for r in got.collect()) == sorted(con.execute(live_catalogue.ORACLES[name]).fetchall())


class Held(list):
    """A list state outside Spark."""

    def exists(self):
        return len(self) > 0

    def get(self):
        return iter(self)

    def put(self, rows):
        self[:] = rows


@pytest.mark.parametrize("rows", [True, False])
def test_results_of_one_arrival_leave_in_bounded_pieces(rows):
    """360,000 results of one arrival: no frame, and no line of lists, holds them all."""
    import pandas as pd

    from nway.streaming.live import StarProcessor

    star, n = StarProcessor(3) if rows else StarProcessor(3, rows=False), 600
    star.sides = [Held() for _ in range(3)]
    new = pd.DataFrame([(i, q, q) for i in range(2) for q in range(n)] + [(2, 7, n)], columns=["input", "seq", "arr_us"])
    pieces = list(star.handleInputRows((5,), iter([new]), None))
    assert max(len(p) for p in pieces) < 120_000
    if not rows:
        lines = [line for p in pieces for line in p.itertuples(index=False)]
        assert len(lines) > 1 and all(len(x.seq0) * len(x.seq1) * len(x.seq2) < 20_000 for x in lines)
        pieces = [pd.DataFrame([(x.key, *c, x.emit_us) for c in product(x.seq0, x.seq1, x.seq2)], columns=p.columns) for p in pieces for x in p.itertuples(index=False)]
    got = pd.concat(pieces)
    assert len(got) == n * n == len(got.drop_duplicates())
    assert set(got["key"]) == {5} and set(got["seq2"]) == {7} and set(got["emit_us"]) == {n}


def test_lines_are_the_product_in_order(monkeypatch):
    import numpy as np

    from nway.streaming import live

    monkeypatch.setattr(live, "_LINE", 5)
    for sizes in ((1, 7, 3), (7, 1, 3), (2, 2, 1), (1, 1, 11), (11, 1, 1), (4, 6, 2, 9), (1, 1)):
        lists = [np.arange(n) for n in sizes]
        lines = list(live._lines(lists))
        assert all(np.prod([len(x) for x in line]) <= 5 for line in lines)
        assert [tuple(map(int, c)) for line in lines for c in product(*line)] == list(product(*map(range, sizes)))
