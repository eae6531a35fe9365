"""Queries of the streaming surface and of the remaining relational surface; registered beside the catalogue's."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from nway.catalogue import ORACLES, QUERIES, query
from nway.functions import sqlsurface
from nway.sources.tables import load
from nway.streaming import live

_ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
_KINDS = ("click", "view", "purchase")
_GROUP = 131_072  # rows of a row group: where rows take less than a byte each, Parquet's writer sums up what it holds after every row


def _folder(spark: SparkSession, name: str) -> str:
    """A new folder below spark.checkpoint.dir; beside the warehouse only where that is unset (tests)."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/.recovery"
    return f"{at.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def _events(spark: SparkSession, path: str, **options) -> DataFrame:
    """The events as a stream, with an event time that watermarks accept.

    The path ends in a pattern, as a stream takes a single file by a pattern only.
    """
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).options(**options).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def _run(stream: DataFrame, name: str, mode: str, keys: tuple[str, ...] = ()) -> DataFrame:
    """Runs over what is available into written batches; in update mode the last row of each key counts."""
    spark = stream.sparkSession
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", _ROCKS)
    at = _folder(spark, name)
    numbers = [StructField("batch", LongType())] if keys else []

    def keep(batch: DataFrame, number: int) -> None:  # a batch that is repeated replaces its own folder
        batch = batch.withColumns({f.name: F.lit(number).cast(f.dataType) for f in numbers})
        batch.write.mode("overwrite").option("parquet.block.row.count.limit", _GROUP).parquet(f"{at}/out/number={number}")

    stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}/log").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(StructType([*stream.schema, *numbers])).option("recursiveFileLookup", "true").parquet(f"{at}/out")
    if not keys:
        return rows
    rest = [c for c in stream.columns if c not in keys]
    return rows.groupBy(*keys).agg(*[F.max_by(c, "batch").alias(c) for c in rest])


# ---- M18, B2: the live operator and Spark's own tree ----
def _sides(stream: DataFrame, key: str, arr, *more: str) -> list[DataFrame]:
    return [stream.filter(F.col("event_type") == kind).select(F.col("event_id").alias("seq"), arr.alias("arr_us"), F.expr(key).alias("key"), *more) for kind in _KINDS]


def _typed(columns: str) -> str:
    return ", ".join(f"{n} AS (SELECT {columns} FROM events WHERE event_type = '{kind}')" for n, kind in zip("abc", _KINDS, strict=True))


_LIVE = "a.seq AS seq0, b.seq AS seq1, c.seq AS seq2"


@query("s_live_star", f"WITH {_typed('event_id AS seq, 1000 * event_id AS arr, event_id % 1000 AS k')} SELECT a.k AS key, {_LIVE}, greatest(a.arr, b.arr, c.arr) AS emit_us FROM a JOIN b ON a.k = b.k JOIN c ON a.k = c.k")
def _(spark, d):
    sides = _sides(_events(spark, f"{d}/events.parque[t]"), "event_id % 1000", F.col("event_id") * 1000)
    return _run(live.live_star_join(sides), "live-star", "append")


@query("s_live_window", f"WITH {_typed('event_id AS seq, 60000000 * event_id AS arr, user_id AS k')} SELECT a.k AS key, {_LIVE}, greatest(a.arr, b.arr, c.arr) AS emit_us FROM a JOIN b ON a.k = b.k JOIN c ON a.k = c.k WHERE greatest(a.arr, b.arr, c.arr) - least(a.arr, b.arr, c.arr) <= 21600000000")
def _(spark, d):
    sides = _sides(_events(spark, f"{d}/events.parque[t]"), "user_id", F.col("event_id") * 60_000_000)
    return _run(live.live_star_join(sides, 6 * 3600 * 1_000_000), "live-window", "append")


@query("s_native_tree", f"WITH {_typed('event_id AS seq, ts, user_id AS k')} SELECT a.k AS key, {_LIVE} FROM a JOIN b ON a.k = b.k AND b.ts BETWEEN a.ts - INTERVAL 6 HOUR AND a.ts + INTERVAL 6 HOUR JOIN c ON b.k = c.k AND c.ts BETWEEN b.ts - INTERVAL 6 HOUR AND b.ts + INTERVAL 6 HOUR")
def _(spark, d):
    # each side is a source of its own: Spark moves the event time of one source only along one branch
    sides = [_sides(_events(spark, f"{d}/events.parque[t]"), "user_id", F.col("event_id"), "ts")[i] for i in range(3)]
    return _run(live.native_tree(sides, "6 hours"), "native-tree", "append")


# ---- windows over streams, late rows, repeated rows ----
_START = "date_format(w.start, 'yyyy-MM-dd HH:mm:ss') AS start"
_HOUR = "strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start"


@query("s_tumbling", f"SELECT event_type, {_HOUR}, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    counts = _events(spark, f"{d}/events.parque[t]").withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return _run(counts.selectExpr("event_type", _START, "n"), "tumbling", "update", ("event_type", "start"))


@query("s_sliding", "SELECT strftime(time_bucket(INTERVAL 15 MINUTE, ts) - to_minutes(15 * i), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, unnest(range(4)) AS u(i) GROUP BY ALL")
def _(spark, d):
    counts = _events(spark, f"{d}/events.parque[t]").withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"))
    return _run(counts.selectExpr(_START, "n"), "sliding", "update", ("start",))


@query("s_session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS nth FROM g), c AS (SELECT user_id, min(ts) AS first, max(ts) AS last, count(*) AS n FROM s GROUP BY user_id, nth)
SELECT user_id, strftime(first, '%Y-%m-%d %H:%M:%S') AS start, n FROM c WHERE last + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def _(spark, d):
    # append mode: a session is final, and given out, once the watermark has passed its end
    counts = _events(spark, f"{d}/events.parque[t]").withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return _run(counts.selectExpr("user_id", _START, "n"), "session", "append")


@query("s_late", f"WITH m AS (SELECT count(*) // 2 AS half FROM events) SELECT {_HOUR}, count(*) AS n FROM events, m WHERE event_id >= half OR date_trunc('hour', ts) + INTERVAL 1 HOUR > (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY ALL")
def _(spark, d):
    events, at = load(spark, d, "events"), _folder(spark, "late-in")
    n = events.count()
    # newest first: the watermark of the first batch drops rows from the third on
    for low, high in ((n * 3 // 4, n), (n // 2, n * 3 // 4), (0, n // 2)):
        rows = events.filter((F.col("event_id") >= low) & (F.col("event_id") < high))
        rows.coalesce(1).write.mode("append").parquet(at)
    counts = _events(spark, at, maxFilesPerTrigger=1).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return _run(counts.selectExpr(_START, "n"), "late", "update", ("start",))


@query("s_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def _(spark, d):
    return _run(_events(spark, f"{d}/events.parque[t]").select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]), "dedup", "append")


# ---- relational surface ----
@query("o_range", "SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON b.event_id BETWEEN a.event_id + 1 AND a.event_id + 3 WHERE a.event_type = 'click' AND b.event_type = 'view'")
def _(spark, d):
    # a band of 3 by buckets of 4: each left row visits its own and the next bucket
    e = load(spark, d, "events").select("event_id", "event_type")
    left = e.filter("event_type = 'click'").select(F.col("event_id").alias("x"), F.explode(F.array(F.expr("event_id div 4"), F.expr("event_id div 4 + 1"))).alias("cell"))
    right = e.filter("event_type = 'view'").select(F.col("event_id").alias("y"), F.expr("event_id div 4").alias("cell"))
    return left.join(right, "cell").filter("y between x + 1 and x + 3").select("x", "y")


@query("o_gsets", "SELECT coalesce(event_type, '*') AS event_type, coalesce(user_id, -1) AS user_id, grouping(event_type)::BIGINT AS g, count(*) AS n FROM events GROUP BY GROUPING SETS ((events.event_type), (events.user_id), ())")
def _(spark, d):
    e = load(spark, d, "events")
    return e.groupingSets([["event_type"], ["user_id"], []], "event_type", "user_id").agg(F.grouping("event_type").cast("long").alias("g"), F.count("*").alias("n")).fillna({"event_type": "*", "user_id": -1})


@query("o_maps", "SELECT user_id, max(n)::BIGINT AS most, count(*)::BIGINT AS kinds, coalesce(max(CASE WHEN event_type = 'click' THEN n END), 0)::BIGINT AS clicks FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id")
def _(spark, d):
    counts = load(spark, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return counts.select("user_id", F.array_max(F.map_values("m")).alias("most"), F.size("m").cast("long").alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).cast("long").alias("clicks"))


@query("o_udf", "SELECT user_id, (count(*) FILTER (event_type = 'click') * count(*) FILTER (event_type = 'view'))::BIGINT AS outputs FROM events GROUP BY user_id")
def _(spark, d):
    sqlsurface.register(spark)
    load(spark, d, "events").createOrReplaceTempView("v_events")
    return spark.sql("SELECT user_id, star_outputs(c, v) AS outputs FROM (SELECT user_id, count_if(event_type = 'click') AS c, count_if(event_type = 'view') AS v FROM v_events GROUP BY user_id)")


@query("o_udtf", "SELECT n_nationkey, i AS seq, (sum(1 + (i * 48271 + n_nationkey) % 1999) OVER (PARTITION BY n_nationkey ORDER BY i))::BIGINT AS arr_us FROM nation, unnest(range(200)) AS u(i)")
def _(spark, d):
    sqlsurface.register(spark)
    load(spark, d, "nation").createOrReplaceTempView("v_nation")
    return spark.sql("SELECT n_nationkey, p.seq, p.arr_us FROM v_nation, LATERAL arrival_process(200, 1000, n_nationkey) AS p")


@query("o_sql_join", "SELECT o_orderkey AS o_seq, c_custkey AS c_seq FROM orders JOIN customer ON o_custkey = c_custkey")
def _(spark, d):
    for name in ("orders", "customer"):
        load(spark, d, name).createOrReplaceTempView(f"v_{name}")
    spec = {"inputs": {"o": "SELECT o_orderkey AS seq, o_orderkey AS arr_us, o_custkey AS k FROM v_orders", "c": "SELECT c_custkey AS seq, c_custkey AS arr_us, c_custkey AS k FROM v_customer"}, "equi": [["o.k", "c.k"]]}
    return sqlsurface.sql_join(spark, json.dumps(spec)).select("o_seq", "c_seq")


@query("o_subquery", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey < 3)")
def _(spark, d):
    for name in ("orders", "customer", "nation"):
        load(spark, d, name).createOrReplaceTempView(f"v_{name}")
    return spark.sql("SELECT c_custkey FROM v_customer c WHERE EXISTS (SELECT 1 FROM v_orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM v_orders)) AND c_nationkey IN (SELECT n_nationkey FROM v_nation WHERE n_regionkey < 3)")


__all__ = ["ORACLES", "QUERIES"]
