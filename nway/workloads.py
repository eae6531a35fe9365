"""The experiment workloads on the given tables: specs with arrival stamps, and their plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nway.plans import tree
from nway.plans.spec import JoinSpec, WindowPred
from nway.plans.tree import PlanNode
from nway.sources.tables import fixed, load, numbered, phased


def _rows(spark: SparkSession, sf_dir: str, table: str) -> int:
    return load(spark, sf_dir, table).count()


def twin(seq, n: int):
    """Another permutation of 0..n-1 (7919 is prime to the table sizes)."""
    return F.pmod(seq * 7919, F.lit(n))


def fluctuating(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Key-to-key three-way join; the third input is fast, slow, fast."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"))
    n = _rows(spark, sf_dir, "orders")
    half = F.col("k") < n // 2
    s1 = o.filter(half).select(F.col("k").alias("seq"), fixed(F.col("k"), 5000).alias("arr_us"), "k")
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k")).filter(half).distinct()
    s2 = numbered(lines, "k").withColumn("arr_us", fixed(F.col("seq"), 5000))
    s3 = o.withColumn("seq", twin(F.col("k"), n)).withColumn("arr_us", phased(F.col("seq"), n, (1000, 5500, 1000)))
    return JoinSpec({"a": s1, "b": s2, "c": s3}, (("a.k", "b.k"), ("b.k", "c.k")))


def inflating(spark: SparkSession, sf_dir: str, gaps: tuple[int, int, int] = (20000, 20000, 5000), values: int = 1000) -> JoinSpec:
    """Three-way star on an attribute with few values; more results than inputs."""
    e, o = load(spark, sf_dir, "events"), load(spark, sf_dir, "orders")
    n = _rows(spark, sf_dir, "events")
    s1 = e.select(F.col("event_id").alias("seq"), fixed(F.col("event_id"), gaps[0]).alias("arr_us"), (F.col("event_id") % values).alias("k"))
    s2 = o.select(F.col("o_orderkey").alias("seq"), fixed(F.col("o_orderkey"), gaps[1]).alias("arr_us"), (F.col("o_orderkey") % values).alias("k"))
    t = twin(F.col("event_id"), n)
    s3 = e.select(t.alias("seq"), fixed(t, gaps[2]).alias("arr_us"), (F.col("event_id") % values).alias("k"))
    return JoinSpec({"a": s1, "b": s2, "c": s3}, (("a.k", "b.k"), ("b.k", "c.k")))


def windowed(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Three large inputs on one key; a member is at most 1 % of all rows away from the middle one's."""
    li = load(spark, sf_dir, "lineitem")
    keep = ["l_returnflag", "l_partkey"]
    rows = numbered(li, "l_shipdate", *[c for c in li.columns if c != "l_shipdate"]).select("seq", *keep)
    h = _rows(spark, sf_dir, "lineitem") // 100
    part = lambda flag: rows.filter(F.col("l_returnflag") == flag).select("seq", fixed(F.col("seq"), 1000).alias("arr_us"), F.col("l_partkey").alias("k"))
    return JoinSpec({"a": part("A"), "b": part("R"), "c": part("N")}, (("a.k", "b.k"), ("b.k", "c.k")), (WindowPred("a", "b", h), WindowPred("b", "c", h)))


def clicks(spark: SparkSession, sf_dir: str, hours: int = 6) -> JoinSpec:
    """Views, clicks and purchases of a user within hours of each other, on event time."""
    e = load(spark, sf_dir, "events")
    part = lambda kind: e.filter(F.col("event_type") == kind).select(F.col("event_id").alias("seq"), F.unix_micros(F.col("ts").cast("timestamp")).alias("arr_us"), F.col("user_id").alias("k"))
    h = hours * 3_600_000_000
    return JoinSpec({"click": part("click"), "view": part("view"), "purchase": part("purchase")}, (("click.k", "view.k"), ("view.k", "purchase.k")), (WindowPred("click", "view", h, "time"), WindowPred("view", "purchase", h, "time")))


def bridged_stars(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Two three-way stars, linked by the order key."""
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"))
    o = load(spark, sf_dir, "orders")
    nc, no = _rows(spark, sf_dir, "customer"), _rows(spark, sf_dir, "orders")
    s1 = c.select(F.col("k").alias("seq"), fixed(F.col("k"), 1000).alias("arr_us"), "k")
    s2 = o.select(F.col("o_orderkey").alias("seq"), fixed(F.col("o_orderkey"), 5000).alias("arr_us"), F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("bridge"))
    t = twin(F.col("o_orderkey"), no)
    s3 = o.select(t.alias("seq"), fixed(t, 5000).alias("arr_us"), (F.col("o_orderkey") % nc).alias("k"))
    p = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"))
    s4 = p.select(F.col("k").alias("seq"), fixed(F.col("k"), 1000).alias("arr_us"), "k")
    li = load(spark, sf_dir, "lineitem")
    rest = [x for x in li.columns if x not in ("l_orderkey", "l_linenumber")]

    def line(down: bool) -> DataFrame:
        order = [F.col(x).desc() if down else F.col(x) for x in ("l_linenumber", *rest)]
        one = li.withColumn("r", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*order))).filter("r = 1").select("l_orderkey", "l_partkey")
        return numbered(one, "l_orderkey").select("seq", fixed(F.col("seq"), 5000).alias("arr_us"), F.col("l_partkey").alias("k"), F.col("l_orderkey").alias("bridge"))

    return JoinSpec({"a": s1, "b": s2, "c": s3, "d": s4, "e": line(False), "f": line(True)}, (("a.k", "b.k"), ("b.k", "c.k"), ("d.k", "e.k"), ("e.k", "f.k"), ("b.bridge", "e.bridge")))


def six_way(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Lines with their orders, parts, suppliers, customers and nations; lines arrive fastest."""
    t = lambda name: load(spark, sf_dir, name)
    own = lambda df, key, gap, *more: df.select(F.col(key).cast("long").alias("seq"), fixed(F.col(key).cast("long"), gap).alias("arr_us"), F.col(key).cast("long").alias(key), *more)
    li = t("lineitem")
    lines = numbered(li, "l_shipdate", *[c for c in li.columns if c != "l_shipdate"]).select("seq", fixed(F.col("seq"), 1000).alias("arr_us"), "l_orderkey", "l_partkey", "l_suppkey")
    return JoinSpec(
        {
            "lineitem": lines, "orders": own(t("orders"), "o_orderkey", 4000, "o_custkey"), "part": own(t("part"), "p_partkey", 20000),
            "supplier": own(t("supplier"), "s_suppkey", 50000), "customer": own(t("customer"), "c_custkey", 30000, F.col("c_nationkey").cast("long").alias("c_nationkey")), "nation": own(t("nation"), "n_nationkey", 100000),
        },
        (("lineitem.l_orderkey", "orders.o_orderkey"), ("lineitem.l_partkey", "part.p_partkey"), ("lineitem.l_suppkey", "supplier.s_suppkey"), ("orders.o_custkey", "customer.c_custkey"), ("customer.c_nationkey", "nation.n_nationkey")),
    )


def six_way_plans() -> dict[str, PlanNode]:
    n = tree.node
    return {
        "left_deep": tree.left_deep(["lineitem", "orders", "part", "supplier", "customer", "nation"]),
        "bushy": n(n(n("orders", "customer"), "nation"), n(n("lineitem", "part"), "supplier")),
        "two_threes": n(n("orders", "customer", "nation"), n("lineitem", "part", "supplier")),
        "four_two_two": n(n(n("lineitem", "orders", "part", "supplier"), "customer"), "nation"),
        "flat": tree.flat(["lineitem", "orders", "part", "supplier", "customer", "nation"]),
    }


def documents_star(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Documents and their labels; keys need not be stream numbers."""
    d = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("seq"), fixed(F.col("doc_id"), 1000).alias("arr_us"), F.col("doc_id").alias("k"))
    g = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("seq"), fixed(F.col("doc_id"), 700).alias("arr_us"), F.col("doc_id").alias("k"), "quality")
    return JoinSpec({"d": d, "g": g}, (("d.k", "g.k"),))


def copies(spark: SparkSession, sf_dir: str) -> JoinSpec:
    """Documents with equal text: a string key on both sides."""
    d = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("seq"), fixed(F.col("doc_id"), 1000).alias("arr_us"), "text")
    return JoinSpec({"x": d, "y": d}, (("x.text", "y.text"),))


def conversations_star(spark: SparkSession, sf_dir: str) -> JoinSpec:
    c = load(spark, sf_dir, "conversations")
    part = lambda role: c.filter(F.col("role") == role).select((F.col("conv_id") * 1000 + F.col("turn")).alias("seq"), fixed(F.col("conv_id") * 1000 + F.col("turn"), 10).alias("arr_us"), F.col("conv_id").alias("k"))
    return JoinSpec({"u": part("user"), "v": part("assistant"), "w": part("system")}, (("u.k", "v.k"), ("v.k", "w.k")))


def twins(spark: SparkSession, sf_dir: str, k: int, values: int = 100) -> JoinSpec:
    """k equal-rate streams over one balanced key."""
    e, n = load(spark, sf_dir, "events"), _rows(spark, sf_dir, "events")
    out = {}
    for i in range(k):
        seq = F.pmod(F.col("event_id") * 7919 + 13 * i, F.lit(n)) if i else F.col("event_id")
        out[f"s{i}"] = e.select(seq.alias("seq"), fixed(seq, 1000).alias("arr_us"), (F.col("event_id") % values).alias("k"))
    return JoinSpec(out, tuple((f"s{i}.k", f"s{i + 1}.k") for i in range(k - 1)))


#: The worked example's rows (value, arrival), two tuples of memory an input.
EXAMPLE = {
    "s1": (("d", 5), ("g", 8), ("b", 9), ("d", 10)),
    "s2": (("d", 3), ("c", 6), ("b", 7), ("f", 14)),
    "s3": (("h", 11), ("f", 15), ("b", 16), ("d", 17)),
}
EXAMPLE_LOG = [("s2", 0, 18, 14)]


def _each(keys: DataFrame, rows: list[tuple], schema: str) -> DataFrame:
    """rows (seq, ...) of every key (0, 1, ...) at the same times, numbered place by place; `many`: the keys."""
    many = keys.agg(F.count("key").alias("many"))
    places = F.broadcast(keys.sparkSession.createDataFrame(rows, schema).crossJoin(many))
    return keys.crossJoin(places).withColumn("seq", F.col("seq") * F.col("many") + F.col("key"))


def example(spark: SparkSession, keys: DataFrame | None = None) -> JoinSpec:
    """The worked example, of every key if some are given: one partition, oldest leaves first."""
    from nway.operators.residency import fifo

    out, n = {}, 1 if keys is None else keys.count()
    for name, rows in EXAMPLE.items():
        plain = [(i, t, v, 0) for i, (v, t) in enumerate(rows)], "seq long, arr_us long, k string, part int"
        df = spark.createDataFrame(*plain) if keys is None else _each(keys, *plain).withColumn("k", F.concat_ws("-", "k", "key")).drop("key")
        out[name] = fifo(df, 2 * n)
    return JoinSpec(out, (("s1.k", "s2.k"), ("s2.k", "s3.k")))


def rebuild_case(spark: SparkSession, keys: DataFrame) -> JoinSpec:
    """Pairs of the first two inputs are rebuilt for every arrival of theirs until the third comes; of every key."""
    rows = lambda times: _each(keys, list(enumerate(times)), "seq long, arr_us long").withColumnRenamed("key", "k").drop("many")
    return JoinSpec({"a": rows([1, 3, 5, 7]), "b": rows([2, 4, 6, 8]), "c": rows([9])}, (("a.k", "b.k"), ("b.k", "c.k")))
