"""Session helpers of the training-data operators: recovery tables, row numbers and size-checked joins."""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only if it was written out and measured below this many bytes.
BROADCAST_BYTES = 24 << 20
#: Held while an operator runs its own jobs: shuffle files go when a query ends, not when the
#: driver collects garbage, and a Python worker gets batches of so many bytes at most.
_HELD = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxBytesPerBatch": str(16 << 20)}


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; one beside the warehouse only where it is unset (tests)."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        at = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/.recovery"
    return at.rstrip("/")


@contextmanager
def settings_held(spark: SparkSession) -> Iterator[None]:
    """Within it the settings above hold; then the session's own come back."""
    before = {k: spark.conf.get(k, None) for k in _HELD}
    for k, v in _HELD.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


class Workspace:
    """Recovery tables of one operator call: each cuts lineage and is dropped after its last reader.

    They are managed tables of a database in the shared folder, so that DROP TABLE removes
    their files. Tables that a returned, not yet executed frame reads stay.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self._tables = spark, {}
        folder = f"{shared_folder(spark)}/recovery"
        self.database = "recovery_" + hashlib.md5(folder.encode()).hexdigest()[:8]
        spark.sql(f"CREATE DATABASE IF NOT EXISTS {self.database} LOCATION '{folder}'")

    def write(self, name: str, df: DataFrame, bucket_by: str | None = None, buckets: int = 0) -> DataFrame:
        """df, written and read again; tables bucketed alike are joined on that column without an exchange.

        A frame that is bucketed should be partitioned by that column already, or each task writes a file a bucket.
        """
        table = f"{self.database}.{name}_{uuid.uuid4().hex}"
        writer = df.write.format("parquet").option("compression", "zstd")
        with settings_held(self.spark):
            (writer.bucketBy(buckets, bucket_by) if bucket_by else writer).saveAsTable(table)
        self._tables.setdefault(name, []).append(table)
        return self.spark.table(table)

    def drop(self, *names: str) -> None:
        for name in names:
            for table in self._tables.pop(name, []):
                self.spark.sql(f"DROP TABLE IF EXISTS {table} PURGE")

    def rename(self, name: str, other: str) -> None:
        """From now on the tables written as `name` are dropped as `other`."""
        self._tables.setdefault(other, []).extend(self._tables.pop(name, []))

    def close(self) -> None:
        self.drop(*list(self._tables))

    def first(self, df: DataFrame):
        """The first row of a small result."""
        with settings_held(self.spark):
            return df.first()

    def rows(self, df: DataFrame) -> list:
        """All rows of a result of bounded size."""
        with settings_held(self.spark):
            return df.collect()


def join_measured(large: DataFrame, small: DataFrame, key: str | list[str], how: str = "inner", row_bytes: int = 32) -> DataFrame:
    """Joins with a written side: broadcast if its measured size is below the bound, else by shuffle.

    `row_bytes` must bound a row of the side (rows of fixed width).
    """
    if small.count() * row_bytes <= BROADCAST_BYTES:
        return large.join(F.broadcast(small), key, how)
    return large.join(small, key, how)


def fresh(docs: DataFrame, name: str) -> str:
    """A column name that docs has not, whatever the case."""
    taken = {c.lower() for c in docs.columns}
    while name in taken:
        name += "_"
    return name


def identified(space: Workspace, docs: DataFrame, key: str) -> tuple[DataFrame, str]:
    """docs with a column that tells rows apart and orders them as their ids do, and its name.

    Unique ids without nulls serve themselves. Otherwise rows are sorted by id (null
    first), then by their content, and written with the numbers of that order; the sort
    splits a hot id by the content's hash.
    """
    name, known = fresh(docs, "row_number"), F.col(key).cast("long")
    same = docs.select(known.alias("k")).groupBy("k").agg(F.count("*").alias("n")).filter("n > 1 or k is null")
    if not space.rows(same.limit(1)):
        return docs.withColumn(name, known), name
    plain = [c for c in docs.columns if not docs.schema[c].dataType.typeName().startswith(("map", "variant"))]
    width = max(docs.sparkSession.sparkContext.defaultParallelism, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ranged = docs.withColumn(name, F.xxhash64(*plain)).repartitionByRange(width, known.asc_nulls_first(), name).sortWithinPartitions(known.asc_nulls_first(), name)
    return space.write("rows", ranged.withColumn(name, F.monotonically_increasing_id())), name


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
